"""Measures: precision and recall of pairs, and how well warped roads lie on the reference."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import cell, same_axis


def ratio(a: Column, b: Column, digits: int = 6) -> Column:
    """Rounded quotient; null where the denominator is zero."""
    return F.round(F.try_divide(a.cast("double"), b.cast("double")), digits)


def pair_pr(ret: DataFrame, rel: DataFrame, maps: DataFrame) -> DataFrame:
    """Per map of ``maps(map_id, ..)``: returned, relevant and correct pairs, precision and recall.

    A map without returned pairs has null precision and recall zero.
    """
    key = ["map_id", "m_id", "s_id"]
    n = lambda df, name: df.groupBy("map_id").agg(F.count("*").alias(name))
    ret, rel = ret.select(*key).distinct(), rel.select(*key).distinct()
    out = maps
    for df, name in ((ret, "returned"), (rel, "relevant"), (ret.join(rel, key, "left_semi"), "correct")):
        out = out.join(n(df, name), "map_id", "left").withColumn(name, F.coalesce(name, F.lit(0)).cast("long"))
    return out.withColumn("precision", ratio(F.col("correct"), F.col("returned"))).withColumn("recall", ratio(F.col("correct"), F.col("relevant")))


def accepted(pr: DataFrame, least_p: float = 0.8, least_r: float = 0.7) -> DataFrame:
    """Maps whose pattern is found: precision and recall above their bounds."""
    return pr.withColumn("accepted", F.coalesce((F.col("precision") > least_p) & (F.col("recall") > least_r), F.lit(False)))


def success_rate(pr: DataFrame) -> DataFrame:
    """Number and share of maps found."""
    return accepted(pr).agg(
        F.count("*").alias("maps"), F.sum(F.col("accepted").cast("int")).cast("long").alias("found"),
    ).withColumn("rate", ratio(F.col("found"), F.col("maps")))


def grouped_pr(pr: DataFrame) -> DataFrame:
    """Mean precision and recall over maps by service, by area and over all, in one pass of grouping sets."""
    s, a = F.col("service"), F.col("area")
    mean = lambda c: F.round(F.avg(c), 6).alias(c)
    return pr.groupingSets([[s], [a], []], s, a).agg(F.grouping_id().cast("int").alias("level"), F.count("*").alias("maps"), mean("precision"), mean("recall"))


def split_segments(df: DataFrame, max_len: int, keys: tuple[str, ...] = ("seg_id",)) -> DataFrame:
    """Cut segments into pieces whose longer side extent is at most ``max_len``: ``keys, piece, ax, ay, bx, by``."""
    n = F.greatest(F.lit(1), F.ceil(F.greatest(F.abs(F.col("bx") - F.col("ax")), F.abs(F.col("by") - F.col("ay"))) / max_len))
    at = lambda a, b, i: (F.col(a) + F.floor((F.col(b) - F.col(a)) * i / F.col("n"))).cast("long")
    cut = df.withColumn("n", n).withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)))
    return cut.select(
        *keys, F.col("piece"), at("ax", "bx", F.col("piece")).alias("ax"), at("ay", "by", F.col("piece")).alias("ay"),
        at("ax", "bx", F.col("piece") + 1).alias("bx"), at("ay", "by", F.col("piece") + 1).alias("by"),
    )


def _distance2(px, py, ax, ay, bx, by) -> Column:
    """Squared distance from a point to a segment, in doubles."""
    px, py, ax, ay, bx, by = (F.col(c).cast("double") if isinstance(c, str) else c for c in (px, py, ax, ay, bx, by))
    dx, dy = bx - ax, by - ay
    len2 = dx * dx + dy * dy
    t = F.when(len2 == 0, F.lit(0.0)).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), ((px - ax) * dx + (py - ay) * dy) / len2)))
    ex, ey = px - (ax + t * dx), py - (ay + t * dy)
    return ex * ex + ey * ey


def _cells_of_box(df: DataFrame, grow: int, size: int) -> DataFrame:
    """Put each segment in every cell its grown bounding box touches."""
    lo = lambda a, b: cell(F.least(a, b) - grow, size)
    hi = lambda a, b: cell(F.greatest(a, b) + grow, size)
    return df.withColumn("cx", F.explode(F.sequence(lo("ax", "bx"), hi("ax", "bx")))).withColumn("cy", F.explode(F.sequence(lo("ay", "by"), hi("ay", "by"))))


def road_matches(a: DataFrame, b: DataFrame, half_width: int, size: int = 60_000) -> DataFrame:
    """Pieces of ``a`` whose middle lies within ``half_width`` of a segment of ``b`` that runs along the same axis.

    The buffer test is an equi-join on grid cells; the result is a left semi join, so a piece counts once.
    """
    mid = a.withColumn("mx", F.floor((F.col("ax") + F.col("bx")) / 2)).withColumn("my", F.floor((F.col("ay") + F.col("by")) / 2))
    mid = mid.withColumn("cx", cell("mx", size)).withColumn("cy", cell("my", size))
    near = _cells_of_box(b.select("ax", "ay", "bx", "by"), half_width, size).select(
        F.col("ax").alias("qx"), F.col("ay").alias("qy"), F.col("bx").alias("rx"), F.col("by").alias("ry"), F.col("cx").alias("dx"), F.col("cy").alias("dy"),
    )
    hit = (
        (F.col("cx") == F.col("dx")) & (F.col("cy") == F.col("dy"))
        & (_distance2("mx", "my", "qx", "qy", "rx", "ry") <= float(half_width) ** 2)
        & same_axis(F.col("bx") - F.col("ax"), F.col("by") - F.col("ay"), F.col("rx") - F.col("qx"), F.col("ry") - F.col("qy"), 333)
    )
    return mid.join(near, hit, "left_semi").select(*a.columns)


def length() -> Column:
    return F.hypot((F.col("bx") - F.col("ax")).cast("double"), (F.col("by") - F.col("ay")).cast("double"))


def matched_share(all_pieces: DataFrame, matched: DataFrame, name: str) -> DataFrame:
    """Length of the matched pieces over the length of all: completeness on the reference side, correctness on the other."""
    a = all_pieces.agg(F.sum(length()).alias("l"))
    m = matched.agg(F.coalesce(F.sum(length()), F.lit(0.0)).alias("k"))
    return a.crossJoin(F.broadcast(m)).select(F.lit(name).alias("measure"), F.round(F.try_divide("k", "l"), 4).alias("value"))


def nearest_road(pieces: DataFrame, roads: DataFrame, reach: int, keys: tuple[str, ...], size: int = 60_000) -> DataFrame:
    """Distance in millimetres from each piece's middle to the nearest road within reach; null beyond."""
    mid = pieces.withColumn("mx", F.floor((F.col("ax") + F.col("bx")) / 2)).withColumn("my", F.floor((F.col("ay") + F.col("by")) / 2))
    mid = mid.select(*keys, "mx", "my", cell("mx", size).alias("cx"), cell("my", size).alias("cy"))
    at = _cells_of_box(roads.select("ax", "ay", "bx", "by"), reach, size)
    d = mid.join(at, ["cx", "cy"]).withColumn("d2", _distance2("mx", "my", "ax", "ay", "bx", "by")).where(F.col("d2") <= float(reach) ** 2)
    best = d.groupBy(*keys).agg(F.min("d2").alias("d2"))
    return pieces.select(*keys).join(best, list(keys), "left").select(*keys, F.ceil(F.sqrt("d2")).cast("long").alias("dist_mm"))


def positional(dist: DataFrame, step: int = 3600, bins: int = 9) -> DataFrame:
    """Cumulative share of pieces within each buffer half-width, and of those beyond the last: ``x_mm, pieces, share``.

    The beyond row has ``x_mm`` null.
    """
    x = F.when(F.col("dist_mm") <= step * bins, F.greatest(F.lit(1), F.ceil(F.col("dist_mm") / step)) * step)
    steps = dist.sparkSession.range(1, bins + 1).select((F.col("id") * step).alias("x_mm"))
    n = dist.select(x.alias("x_mm")).groupBy("x_mm").agg(F.count("*").alias("c"))
    total = F.broadcast(dist.agg(F.count("*").alias("total")))
    run = F.sum(F.coalesce("c", F.lit(0))).over(Window.orderBy("x_mm"))
    inside = steps.join(n, "x_mm", "left").select("x_mm", run.alias("pieces"))
    beyond = dist.where(x.isNull()).agg(F.count("*").alias("pieces")).select(F.lit(None).cast("long").alias("x_mm"), "pieces")
    return inside.union(beyond).crossJoin(total).select("x_mm", "pieces", ratio(F.col("pieces"), F.col("total"), 4).alias("share"))


def positional_length(pieces: DataFrame, roads: DataFrame, step: int = 3600, bins: int = 9, keys: tuple[str, ...] = ("seg_id", "piece")) -> DataFrame:
    """Cumulative share of road length within each buffer half-width, and of that beyond the last (``x_mm`` null): ``x_mm, share``."""
    reach = step * bins + step
    far = pieces.select(*keys, length().alias("len")).join(nearest_road(pieces, roads, reach, keys), list(keys))
    steps = pieces.sparkSession.range(1, bins + 1).select((F.col("id") * step).alias("x_mm"))
    sums = far.agg(F.sum("len").alias("total"), *[F.coalesce(F.sum(F.when(F.col("dist_mm") <= step * b, F.col("len"))), F.lit(0.0)).alias(f"w{b}") for b in range(1, bins + 1)])
    at = F.element_at(F.array(*[f"w{b}" for b in range(1, bins + 1)]), (F.col("x_mm") / step).cast("int"))
    inside = steps.crossJoin(F.broadcast(sums)).select("x_mm", F.round(F.try_divide(at, "total"), 4).alias("share"))
    return inside.union(sums.select(F.lit(None).cast("long"), F.round(F.try_divide(F.col("total") - F.col(f"w{bins}"), "total"), 4)))


def improvement(before: DataFrame, after: DataFrame) -> DataFrame:
    """``measure, before, after, factor`` joined on the measure's name, also where one side lacks it."""
    b, a = before.select("measure", F.col("value").alias("before")), after.select("measure", F.col("value").alias("after"))
    return b.join(a, "measure", "full").withColumn("factor", F.round(F.try_divide("after", "before"), 4))


def amplified(px: Column, mpp_from: Column, mpp_to: Column) -> Column:
    """Pixels on the finer image that an error of ``px`` source pixels becomes."""
    return F.round(px * mpp_from / mpp_to, 4)


def detection_pr(found: DataFrame, truth: DataFrame, tol: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Precision and recall of found points: one is right within ``tol`` of a true point, a true one is found within ``tol``."""
    from conflate.functions.exprs import around

    spread = truth.select(*keys, F.col("t_id"), F.col("x").alias("ux"), F.col("y").alias("uy"), F.explode(around()).alias("o")).select(
        *keys, "t_id", "ux", "uy", (cell("ux", tol) + F.col("o.i")).alias("cx"), (cell("uy", tol) + F.col("o.j")).alias("cy")
    )
    hits = found.withColumn("cx", cell("x", tol)).withColumn("cy", cell("y", tol)).join(spread, [*keys, "cx", "cy"]).where(
        (F.col("x") - F.col("ux")) * (F.col("x") - F.col("ux")) + (F.col("y") - F.col("uy")) * (F.col("y") - F.col("uy")) <= tol * tol
    )
    h = hits.groupBy(*keys).agg(F.count_distinct("f_id").alias("right"), F.count_distinct("t_id").alias("seen"))
    f = found.groupBy(*keys).agg(F.count("*").alias("found"))
    t = truth.groupBy(*keys).agg(F.count("*").alias("truth"))
    all_ = f.join(t, list(keys)).join(h, list(keys), "left") if keys else f.crossJoin(t).crossJoin(h)
    return all_.select(
        *keys, "found", "truth", F.coalesce("right", F.lit(0)).alias("right"), F.coalesce("seen", F.lit(0)).alias("seen"),
        ratio(F.coalesce("right", F.lit(0)), F.col("found")).alias("precision"), ratio(F.coalesce("seen", F.lit(0)), F.col("truth")).alias("recall"),
    )
