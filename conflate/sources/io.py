"""Reading and writing of points: Parquet by cell, CSV, GeoJSON, WKB."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def load(spark: SparkSession, sf_dir: str, name: str, schema: StructType | str | None = None) -> DataFrame:
    reader = spark.read if schema is None else spark.read.schema(schema)
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def save_points(cells: DataFrame, path: str, digits: int = 2, deepest: int | None = None) -> None:
    """Store points by cell: a folder for each cell prefix, rows sorted by code within files, so that a range of codes reads few row groups."""
    prefix = F.floor(F.col("code") / (4 ** max(0, (deepest or digits) - digits))).cast("long")
    cells.withColumn("prefix", prefix).repartitionByRange("prefix", "code").sortWithinPartitions("prefix", "code").write.mode("overwrite").partitionBy("prefix").parquet(path)


def load_cells(spark: SparkSession, path: str, lo: int, hi: int, digits: int = 2, deepest: int | None = None) -> DataFrame:
    """Points whose code lies in lo..hi; folders and row groups outside are not read."""
    scale = 4 ** max(0, (deepest or digits) - digits)
    return spark.read.parquet(path).where(F.col("prefix").between(lo // scale, hi // scale) & F.col("code").between(lo, hi)).drop("prefix")


def geojson(points: DataFrame, id_col: str = "s_id") -> DataFrame:
    """One GeoJSON feature a point."""
    feature = F.concat(F.lit('{"type":"Feature","id":'), F.col(id_col), F.lit(',"geometry":{"type":"Point","coordinates":['), F.col("x"), F.lit(","), F.col("y"), F.lit("]}}"))
    return points.select(id_col, feature.alias("feature"))


def read_geojson(lines: DataFrame, col: str = "feature") -> DataFrame:
    """Points of GeoJSON features: ``id, x, y``."""
    f = F.from_json(col, "id long, geometry struct<coordinates: array<long>>")
    return lines.select(f.alias("f")).select("f.id", F.col("f.geometry.coordinates")[0].alias("x"), F.col("f.geometry.coordinates")[1].alias("y"))


def read_points_csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("s_id long, x long, y long, degree int").option("header", True).csv(path)


def to_wkb(points: DataFrame) -> DataFrame:
    """Well-known binary of each point, for export."""

    def pack(frames: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for xs, ys in frames:
            yield pd.Series([struct.pack("<BIdd", 1, 1, x, y) for x, y in zip(xs, ys, strict=True)], dtype=object)

    return points.withColumn("wkb", F.pandas_udf(pack, "binary")("x", "y"))
