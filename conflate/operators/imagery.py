"""Feature points on imagery: localised template matching and the vector-median filter."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def template_scores(patches: DataFrame, templates: DataFrame, key: str = "vec_id", name: str = "label") -> DataFrame:
    """Normalised correlation of every patch with every template: ``key, name, score``; pixels meet by an equi-join on their place."""
    t = F.broadcast(templates.select(name, "px", "py", F.col("v").alias("tv")))
    return patches.join(t, ["px", "py"]).groupBy(key, name).agg(F.corr("v", "tv").alias("score"))


def cross_template(points: DataFrame, reach: int = 4, width: int = 0, use_direction: bool = True) -> DataFrame:
    """Template pixels ``s_id, i, j`` of each intersection: its roads as strokes of a given half-width from the centre.

    Without directions the template is a plain square of the same reach.
    """
    side = F.explode(F.sequence(F.lit(-width), F.lit(width)))
    if not use_direction:
        grid = points.select("s_id", F.explode(F.sequence(F.lit(-reach), F.lit(reach))).alias("i"))
        return grid.select("s_id", "i", F.explode(F.sequence(F.lit(-reach), F.lit(reach))).alias("j"))
    arm = points.select("s_id", F.explode("bearings").alias("b")).withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(reach))))
    angle = F.radians(F.col("b") * 15.0 + 7.5)
    line = arm.select("s_id", F.round(F.cos(angle) * F.col("r")).cast("int").alias("i"), F.round(F.sin(angle) * F.col("r")).cast("int").alias("j"))
    if width:
        line = line.withColumn("wi", side).withColumn("wj", side).select("s_id", (F.col("i") + F.col("wi")).alias("i"), (F.col("j") + F.col("wj")).alias("j"))
    return line.distinct()


def match_template(points: DataFrame, pixels: DataFrame, template: DataFrame, radius: int | None = 3) -> DataFrame:
    """Best place of each point's template within ``radius`` pixels of where the vector data has it: ``s_id, dx, dy, score``.

    ``points(s_id, px, py)``, ink ``pixels(px, py)``. The score is the share of template pixels that are inked; ties go to the
    smaller offset. ``radius`` None searches the whole image: the baseline, which pairs every point with every pixel.
    """
    if radius is None:
        places = points.crossJoin(pixels.select(F.col("px").alias("qx"), F.col("py").alias("qy"))).select("s_id", (F.col("qx") - F.col("px")).alias("dx"), (F.col("qy") - F.col("py")).alias("dy"), "px", "py")
    else:
        span = F.explode(F.sequence(F.lit(-radius), F.lit(radius)))
        places = points.select("s_id", "px", "py", span.alias("dx")).withColumn("dy", span)
    size = template.groupBy("s_id").agg(F.count("*").alias("size"))
    want = places.join(template, "s_id").select("s_id", "dx", "dy", (F.col("px") + F.col("dx") + F.col("i")).alias("px"), (F.col("py") + F.col("dy") + F.col("j")).alias("py"))
    hit = want.join(pixels, ["px", "py"]).groupBy("s_id", "dx", "dy").agg(F.count("*").alias("ink")).join(size, "s_id")
    off = F.col("dx") * F.col("dx") + F.col("dy") * F.col("dy")
    best = hit.groupBy("s_id").agg(F.min(F.struct((-F.col("ink")).alias("a"), off.alias("b"), "dx", "dy", "size")).alias("m"))
    return best.select("s_id", "m.dx", "m.dy", F.round(-F.col("m.a") / F.col("m.size"), 6).alias("score"))


def median_costs(disp: DataFrame, key: list[str]) -> DataFrame:
    """Add ``cost``: a vector's summed distance, |dx| + |dy|, to all vectors of its key.

    With the values in order, the sum is made of running sums, so a key of n vectors costs a sort and not n squared pairs.
    """
    def total(c: str):
        up = Window.partitionBy(*key).orderBy(c, "v_id").rowsBetween(Window.unboundedPreceding, 0)
        everyone = Window.partitionBy(*key)
        rank, run = F.count("*").over(up), F.sum(c).over(up)
        return F.col(c) * (2 * rank - F.count("*").over(everyone)) - 2 * run + F.sum(c).over(everyone)

    return disp.withColumn("cost_x", total("dx")).withColumn("cost_y", total("dy")).withColumn("cost", F.col("cost_x") + F.col("cost_y")).drop("cost_x", "cost_y")


def vector_median(disp: DataFrame, key: list[str]) -> DataFrame:
    """The vector of each key with the least summed distance to the others; ties to the smallest id: ``key, v_id, dx, dy, cost``."""
    best = median_costs(disp, key).groupBy(*key).agg(F.min(F.struct("cost", "v_id", "dx", "dy")).alias("m"))
    return best.select(*key, "m.v_id", "m.dx", "m.dy", "m.cost")


def vector_median_filter(disp: DataFrame, key: list[str], keep: float = 0.5, max_dev: int | None = None) -> DataFrame:
    """Keep the share of vectors nearest to their key's median vector, or those within ``max_dev`` of it."""
    med = F.broadcast(vector_median(disp, key).select(*key, F.col("dx").alias("mx"), F.col("dy").alias("my")))
    dev = disp.join(med, key).withColumn("dev", F.abs(F.col("dx") - F.col("mx")) + F.abs(F.col("dy") - F.col("my"))).drop("mx", "my")
    if max_dev is not None:
        return dev.where(F.col("dev") <= max_dev)
    w = Window.partitionBy(*key)
    rank = F.row_number().over(w.orderBy("dev", "v_id"))
    return dev.withColumn("r", rank).withColumn("n", F.count("*").over(w)).where(F.col("r") <= F.ceil(F.col("n") * keep)).drop("r", "n")
