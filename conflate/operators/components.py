"""Connected components of an edge list by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conflate.plans.materialize import discard, materialize


def _large_star(e: DataFrame) -> DataFrame:
    """Link every larger neighbour of a node to the smallest node of its neighbourhood."""
    both = e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    low = both.groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("m"))
    return (
        both.where("dst > src").join(low, "src").where("dst <> m")
        .select(F.col("dst").alias("src"), F.col("m").alias("dst")).distinct()
    )


def _small_star(e: DataFrame) -> DataFrame:
    """Link a node and its smaller neighbours to the smallest of them; edges run from larger to smaller."""
    low = e.groupBy("src").agg(F.min("dst").alias("m"))
    moved = e.join(low, "src").where("dst <> m").select(F.col("dst").alias("src"), F.col("m").alias("dst"))
    return moved.union(low.select("src", F.col("m").alias("dst"))).distinct()


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 50) -> DataFrame:
    """Label each node that has a link with the smallest node it can reach.

    Returns ``(node, component)``. Self-links and null ends are ignored, so a node that
    only links to itself is absent: callers coalesce to the node itself. Each round is a pair of
    shuffles over the edges and writes its result to the shared folder, so rounds
    never recompute each other; the number of rounds grows with the logarithm of
    the largest component. Edge counts never grow.
    """
    e = edges.select(
        F.greatest(src, dst).alias("src"), F.least(src, dst).alias("dst")
    ).where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst))).distinct()
    e = materialize(e, "edges")
    sign = None
    for _ in range(max_rounds):
        nxt = materialize(_small_star(_large_star(e)), "edges")
        now = nxt.agg(
            F.count("*"), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)")),
            F.sum(F.xxhash64("dst", "src").cast("decimal(38,0)")),
        ).first()
        discard(e)
        e = nxt
        if tuple(now) == sign:
            return e.select(F.col("src").alias("node"), F.col("dst").alias("component"))
        sign = tuple(now)
    raise RuntimeError("components did not settle")
