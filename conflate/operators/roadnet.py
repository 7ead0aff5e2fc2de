"""Intersections of a road network."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import sector


def branches(segments: DataFrame) -> DataFrame:
    """Each segment seen from both its ends: ``s_id, dx, dy, bearing`` (a 15-degree sector)."""
    ends = F.explode(F.array(
        F.struct(F.col("a").alias("s_id"), (F.col("bx") - F.col("ax")).alias("dx"), (F.col("by") - F.col("ay")).alias("dy")),
        F.struct(F.col("b").alias("s_id"), (F.col("ax") - F.col("bx")).alias("dx"), (F.col("ay") - F.col("by")).alias("dy")),
    ))
    e = segments.select(ends.alias("e")).select("e.*").where("dx <> 0 or dy <> 0")
    return e.withColumn("bearing", sector("dx", "dy"))


def intersections(segments: DataFrame, min_degree: int = 3) -> DataFrame:
    """Points where ``min_degree`` roads or more meet: ``s_id, degree, bearings`` (sorted sectors) ``, mask``.

    One shuffle on the end point, with partial aggregation. Segments of no length are left out.
    """
    return branches(segments).groupBy("s_id").agg(
        F.count("*").cast("int").alias("degree"), F.sort_array(F.collect_list("bearing")).alias("bearings"),
        F.bit_or(F.expr("shiftleft(1L, bearing)")).alias("mask"),
    ).where(F.col("degree") >= min_degree)
