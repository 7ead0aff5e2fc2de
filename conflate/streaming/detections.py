"""Windows, duplicates, stream-static joins and voting over arriving detections. Each works on a batch as on a stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.functions.exprs import cell

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def replay(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream, a few files at a time."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def windowed(events: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", gap: str = "30 minutes", by: tuple[str, ...] = ("event_type",), delay: str | None = None) -> DataFrame:
    """Detections per window: ``start, by.., n, total`` (value in hundredths). ``delay`` sets the watermark; later rows are dropped by the engine."""
    e = events.withWatermark("ts", delay) if delay else events
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    out = e.groupBy(w.alias("w"), *by).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))
    return out.select(F.col("w.start").alias("start"), *by, "n", "total")


def dedupe(events: DataFrame, keys: tuple[str, ...] = ("user_id", "event_type"), delay: str = "2 hours") -> DataFrame:
    """First row of each key within the watermark."""
    e = events.withWatermark("ts", delay)
    return e.dropDuplicatesWithinWatermark(list(keys)) if events.isStreaming else e.dropDuplicates(list(keys))


def with_nodes(events: DataFrame, points: DataFrame) -> DataFrame:
    """Detections joined to the static intersection they belong to."""
    return events.join(F.broadcast(points), F.col("user_id") == F.col("s_id"))


def vote_stream(m: DataFrame, s: DataFrame, alpha: float, delta: int, m_size: int) -> DataFrame:
    """Shift cells with voters from enough of a map's points, as the points arrive; the state is one counter set a cell."""
    every = m.crossJoin(F.broadcast(s.select("s_id", "x", "y"))).select("map_id", "m_id", cell(F.col("x") - F.col("gx"), delta).alias("cx"), cell(F.col("y") - F.col("gy"), delta).alias("cy"))
    seen = every.groupBy("map_id", "cx", "cy").agg(F.size(F.collect_set("m_id")).alias("voters"))
    return seen.where(F.col("voters") * 1_000_000 >= F.lit(m_size) * F.lit(round(alpha * 1_000_000)))
