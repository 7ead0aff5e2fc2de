"""Rasters as rows of pixels."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import cell


def from_text(texts: DataFrame, key: str, text: str = "text") -> DataFrame:
    """Ink pixels ``key, py, px`` of a character raster: line number and column of every character but the blank."""
    lines = texts.select(key, F.posexplode(F.split(F.col(text), "\n")).alias("py", "line"))
    # the blanks are turned to nothing by position: one row for each character, kept where it leaves ink
    chars = lines.select(key, "py", F.posexplode(F.split("line", "")).alias("px", "ch"))
    return chars.where("ch <> '' and ch <> ' '").select(key, "py", "px")


def from_patch(rows: DataFrame, key: str = "vec_id", values: str = "embedding", width: int = 8) -> DataFrame:
    """Pixels ``key, px, py, v`` of a square patch stored row by row."""
    p = rows.select(key, F.posexplode(values).alias("i", "v"))
    return p.select(key, (F.col("i") % width).cast("int").alias("px"), F.floor(F.col("i") / width).cast("int").alias("py"), F.col("v").cast("double").alias("v"))


def draw(segments: DataFrame, size: int = 10_000) -> DataFrame:
    """Distinct pixels ``px, py`` that segments run through, one sample a pixel of the longer side."""
    n = F.greatest(F.abs(F.col("bx") - F.col("ax")), F.abs(F.col("by") - F.col("ay")))
    at = segments.withColumn("n", F.floor(n / size) + 1).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n"))))
    x, y = (F.col(a) + F.floor((F.col(b) - F.col(a)) * F.col("i") / F.col("n")) for a, b in (("ax", "bx"), ("ay", "by")))
    return at.select(cell(x, size).alias("px"), cell(y, size).alias("py")).distinct()


def blobs(nodes: DataFrame, size: int = 10_000) -> DataFrame:
    """Small text-like blocks of 3 x 2 pixels beside every seventh node."""
    off = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in range(3) for j in range(2)]))
    return nodes.where("k % 7 = 0").select((cell("x", size) + 5).alias("px"), (cell("y", size) + 4).alias("py"), off.alias("o")).select(
        (F.col("px") + F.col("o.i")).alias("px"), (F.col("py") + F.col("o.j")).alias("py")
    ).distinct()


def to_pgm(pixels: DataFrame, key: str, width: int, height: int) -> DataFrame:
    """Text images: ``key, pgm`` in the plain grey-map format, for rasters of ``key, px, py, v`` with v in 0..255."""
    body = F.array_join(F.transform(F.sequence(F.lit(0), F.lit(width * height - 1)), lambda i: F.coalesce(F.try_element_at(F.col("m"), i), F.lit("0"))), " ")
    m = pixels.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct((F.col("py") * width + F.col("px")).cast("int"), F.col("v").cast("int").cast("string")))).alias("m"))
    return m.select(key, F.concat(F.lit(f"P2\n{width} {height}\n255\n"), body).alias("pgm"))
