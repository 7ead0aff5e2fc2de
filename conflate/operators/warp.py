"""Piecewise-affine rubber sheeting."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import cell, in_triangle


def coefficients(tri: DataFrame) -> DataFrame:
    """Add ``a, b, c, d, e, f``: u = a x + b y + c and v = d x + e y + f on each triangle, by Cramer's rule."""
    X, Y = [F.col(f"x{i}").cast("double") for i in range(3)], [F.col(f"y{i}").cast("double") for i in range(3)]
    det = (X[1] - X[0]) * (Y[2] - Y[0]) - (X[2] - X[0]) * (Y[1] - Y[0])

    def plane(w: str):
        W = [F.col(f"{w}{i}").cast("double") for i in range(3)]
        p = ((W[1] - W[0]) * (Y[2] - Y[0]) - (W[2] - W[0]) * (Y[1] - Y[0])) / det
        q = ((W[2] - W[0]) * (X[1] - X[0]) - (W[1] - W[0]) * (X[2] - X[0])) / det
        return p, q, W[0] - p * X[0] - q * Y[0]

    (a, b, c), (d, e, f) = plane("u"), plane("v")
    return tri.where("x0 <> x1 or y0 <> y1").withColumns({"a": a, "b": b, "c": c, "d": d, "e": e, "f": f})


def locate(points: DataFrame, tri: DataFrame, key: list[str], size: int = 240_000) -> DataFrame:
    """Join each point to the lowest-numbered triangle that holds it.

    Triangles are put into the grid cells their boxes touch; points meet them by an equi-join on the cell. Points outside
    all triangles are left out.
    """
    lo = lambda c: cell(F.least(*[f"{c}{i}" for i in range(3)]), size)
    hi = lambda c: cell(F.greatest(*[f"{c}{i}" for i in range(3)]), size)
    spread = tri.withColumn("cx", F.explode(F.sequence(lo("x"), hi("x")))).withColumn("cy", F.explode(F.sequence(lo("y"), hi("y"))))
    at = points.withColumn("cx", cell("x", size)).withColumn("cy", cell("y", size))
    hit = at.join(spread, [*key, "cx", "cy"]).where(in_triangle("x0", "y0", "x1", "y1", "x2", "y2", "x", "y"))
    best = hit.groupBy(*points.columns).agg(F.min(F.struct("tri_id", "a", "b", "c", "d", "e", "f")).alias("t"))
    return best.select(*points.columns, "t.*")


def warp_points(points: DataFrame, tri: DataFrame, key: list[str]) -> DataFrame:
    """Move points ``(key, id.., x, y)`` by their triangle's transformation: adds ``tri_id, wx, wy`` in whole units; outside points are left out."""
    x, y = F.col("x"), F.col("y")
    return locate(points, tri, key).select(
        *points.columns, "tri_id", F.round(F.col("a") * x + F.col("b") * y + F.col("c")).cast("long").alias("wx"), F.round(F.col("d") * x + F.col("e") * y + F.col("f")).cast("long").alias("wy")
    )


def warp_segments(segments: DataFrame, tri: DataFrame, key: list[str], outside: str = "drop", fallback: DataFrame | None = None) -> DataFrame:
    """Move both ends of ``segments(key, seg_id, ax, ay, bx, by)``.

    Ends outside the control points' hull drop the segment; ``outside="extrapolate"`` moves them by the global affine
    transformation in ``fallback`` (one row of ``a..f``).
    """
    ends = F.explode(F.array(F.struct(F.lit(0).alias("end"), F.col("ax").alias("x"), F.col("ay").alias("y")), F.struct(F.lit(1).alias("end"), F.col("bx").alias("x"), F.col("by").alias("y"))))
    pts = segments.select(*key, "seg_id", ends.alias("p")).select(*key, "seg_id", "p.*")
    moved = warp_points(pts, tri, key)
    if outside == "extrapolate":
        rest = pts.join(moved, [*key, "seg_id", "end"], "left_anti").crossJoin(F.broadcast(fallback))
        put = rest.select(*pts.columns, F.lit(-1).alias("tri_id"), F.round(F.col("a") * F.col("x") + F.col("b") * F.col("y") + F.col("c")).cast("long").alias("wx"),
                          F.round(F.col("d") * F.col("x") + F.col("e") * F.col("y") + F.col("f")).cast("long").alias("wy"))
        moved = moved.unionByName(put)
    both = moved.groupBy(*key, "seg_id").agg(
        F.count("*").alias("n"), *[F.max(F.when(F.col("end") == e, F.col(w))).alias(o) for e, w, o in ((0, "wx", "ax"), (0, "wy", "ay"), (1, "wx", "bx"), (1, "wy", "by"))]
    )
    return both.where("n = 2").drop("n")


def global_affine(pairs: DataFrame) -> DataFrame:
    """One least-squares affine transformation over all pairs ``(x, y, u, v)``: ``a..f``; sums are exact, the solution closed form.

    Squares of millimetres over a hundred thousand points exceed 64 bits, so sums are decimals.
    """
    whole = lambda c: F.col(c).cast("decimal(18,0)")
    s = pairs.agg(
        F.count("*").cast("double").alias("n"),
        *[F.sum(whole(p) if q is None else whole(p) * whole(q)).cast("double").alias("s" + p + (q or "")) for p, q in
          (("x", None), ("y", None), ("u", None), ("v", None), ("x", "x"), ("x", "y"), ("y", "y"), ("x", "u"), ("y", "u"), ("x", "v"), ("y", "v"))],
    )
    c = lambda p, q: F.col("s" + p + q) - F.col("s" + p) * F.col("s" + q) / F.col("n")
    det = c("x", "x") * c("y", "y") - c("x", "y") * c("x", "y")
    out = {}
    for w, (p, q, r) in (("u", "abc"), ("v", "def")):
        out[p] = (c("x", w) * c("y", "y") - c("y", w) * c("x", "y")) / det
        out[q] = (c("y", w) * c("x", "x") - c("x", w) * c("x", "y")) / det
        out[r] = F.col("s" + w) / F.col("n") - out[p] * F.col("sx") / F.col("n") - out[q] * F.col("sy") / F.col("n")
    return s.select(*[v.alias(k) for k, v in out.items()])


def rescale(points: DataFrame, key: list[str], size: int) -> DataFrame:
    """Stretch each key's points so that their box becomes ``size`` in both directions: adds ``rx, ry``."""
    box = points.groupBy(*key).agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"))
    to = lambda c: F.floor((F.col(c) - F.col(f"{c}0")) * size / F.greatest(F.col(f"{c}1") - F.col(f"{c}0"), F.lit(1))).cast("long")
    return points.join(F.broadcast(box), key).select(*points.columns, to("x").alias("rx"), to("y").alias("ry"))


def overlay(target: DataFrame, source: DataFrame, coef: DataFrame, opacity: float = 0.5) -> DataFrame:
    """Blend source pixels into target pixels ``(img_id, px, py, v)``: each target pixel fetches its nearest source pixel.

    ``coef(img_id, a..f)`` maps target to source pixels. Target pixels whose source lies outside keep their value.
    """
    return _blend(target.join(coef, "img_id"), source, opacity)


def overlay_triangles(target: DataFrame, source: DataFrame, tri: DataFrame, opacity: float = 0.5, size: int = 240) -> DataFrame:
    """As ``overlay``, with one transformation for each triangle: ``tri`` has ``img_id``, corners in target pixels and coefficients.

    Target pixels outside all triangles keep their value.
    """
    at = target.select("img_id", F.col("px").cast("long").alias("x"), F.col("py").cast("long").alias("y"), "v")
    inside = locate(at, tri, ["img_id"], size).withColumnsRenamed({"x": "px", "y": "py"})
    rest = target.join(inside.select("img_id", "px", "py"), ["img_id", "px", "py"], "left_anti").select("img_id", "px", "py", "v")
    return _blend(inside, source, opacity).union(rest)


def _blend(want: DataFrame, source: DataFrame, opacity: float) -> DataFrame:
    want = want.withColumn("qx", F.floor(F.col("a") * F.col("px") + F.col("b") * F.col("py") + F.col("c") + 0.5)).withColumn(
        "qy", F.floor(F.col("d") * F.col("px") + F.col("e") * F.col("py") + F.col("f") + 0.5)
    )
    src = source.select("img_id", F.col("px").cast("long").alias("qx"), F.col("py").cast("long").alias("qy"), F.col("v").alias("w"))
    blend = F.when(F.col("w").isNull(), F.col("v")).otherwise(F.col("v") * (1 - opacity) + F.col("w") * opacity)
    return want.join(src, ["img_id", "qx", "qy"], "left").select("img_id", "px", "py", blend.alias("v"))


def swap_sides(pairs: DataFrame) -> DataFrame:
    """Control points with the image as the side that is deformed: what was (x, y) becomes (u, v)."""
    swap = {"x": "u", "y": "v", "u": "x", "v": "y"}
    return pairs.select(*[F.col(swap[c]).alias(c) if c in swap else F.col(c) for c in pairs.columns])
