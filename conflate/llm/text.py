"""Shared text rules: words, sizes, hashes, table access."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Read one table of a data folder through Spark."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_count(col: str | Column) -> Column:
    """Words of a text; null counts as none. A word starts wherever a non-blank follows a blank or the start."""
    c = F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))
    blanks = "\t\n\u000b\f\r"
    flat = F.translate(c, blanks, " " * len(blanks))
    squeezed = F.trim(flat)
    return F.when(squeezed == "", F.lit(0)).otherwise(
        F.size(F.split(squeezed, " +"))
    ).cast("long")


def words_of(text: str | None) -> list[bytes]:
    """Lower-case A-Z, then split at ASCII blanks; other letters keep their case."""
    return (text or "").encode("utf-8", "replace").lower().split()


def pack_u32(a: np.ndarray) -> bytes:
    return np.ascontiguousarray(a, dtype="<u4").tobytes()
