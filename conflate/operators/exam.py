"""Score candidate transformations: how many map points land near an image point."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import around, cell


def landed(cands: DataFrame, m: DataFrame, place: tuple[Column, Column], keys: list[str]) -> DataFrame:
    """Every map point under every candidate of its map: ``keys, m_id, x, y`` in millimetres.

    ``m`` (some 60 points a map) is broadcast while it is small; the optimiser shuffles by map_id otherwise.
    """
    return cands.join(m, "map_id").select(*keys, "m_id", place[0].alias("x"), place[1].alias("y"))


def near(moved: DataFrame, s: DataFrame, delta: int, keys: list[str]) -> DataFrame:
    """All (moved point, image point) within delta: ``keys, m_id, s_id, d2``.

    The distance join is an equi-join on grid cells of side delta. The image points are put in
    their nine neighbouring cells, and exact distance decides; there is no nested loop. The copies are never broadcast: the planner's
    guess of their size leaves out that each point is nine, and a compressed file says little of its rows.
    """
    spread = s.select("s_id", F.col("x").alias("ix"), F.col("y").alias("iy"), F.explode(around()).alias("o")).select(
        "s_id", "ix", "iy", (cell("ix", delta) + F.col("o.i")).alias("cx"), (cell("iy", delta) + F.col("o.j")).alias("cy")
    ).hint("merge")
    at = moved.withColumn("cx", cell("x", delta)).withColumn("cy", cell("y", delta))
    d2 = (F.col("x") - F.col("ix")) * (F.col("x") - F.col("ix")) + (F.col("y") - F.col("iy")) * (F.col("y") - F.col("iy"))
    return at.join(spread, ["cx", "cy"]).withColumn("d2", d2).where(F.col("d2") <= delta * delta).select(*keys, "m_id", "s_id", "d2")


def score(cands: DataFrame, m: DataFrame, s: DataFrame, delta: int, place: tuple[Column, Column], keys: list[str]) -> DataFrame:
    """Per candidate: ``n_m`` map points that land within delta, ``n_s`` distinct image points hit, ``sse`` of nearest squares."""
    hits = near(landed(cands, m, place, keys), s, delta, keys)
    per_m = hits.groupBy(*keys, "m_id").agg(F.min(F.struct("d2", "s_id")).alias("n"))
    return per_m.groupBy(*keys).agg(
        F.count("*").alias("n_m"), F.count_distinct("n.s_id").alias("n_s"), F.sum("n.d2").alias("sse")
    )


def accept(scored: DataFrame, sizes: DataFrame, alpha: float, count_mode: str = "one_to_one", strict: bool = False) -> DataFrame:
    """Candidates that bring a share of at least alpha (more than alpha, if strict) of the map's points near the image.

    ``one_to_one`` counts the smaller of matched map points and hit image points, which rejects transformations that
    shrink the map onto a few image points; ``paper`` counts map points alone. ``sizes`` has ``map_id, m_size``.
    """
    if not 0 < alpha <= 1:
        raise ValueError("alpha is a share in (0, 1]")
    n = F.least("n_m", "n_s") if count_mode == "one_to_one" else F.col("n_m")
    due = F.col("m_size") * F.lit(round(alpha * 1_000_000)).cast("long")
    got = F.col("matched") * 1_000_000
    return scored.join(F.broadcast(sizes), "map_id").withColumn("matched", n).where(got > due if strict else got >= due)
