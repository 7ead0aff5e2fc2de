"""Deal rows into shards of equal bytes by histogram sort."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import table
from conflate.plans.materialize import materialize

RADIX_BITS = 12
KEY_BITS = 60


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.shiftrightunsigned(F.xxhash64(text), 64 - KEY_BITS).alias("key"),
        F.monotonically_increasing_id().alias("uid"),
    )


def find_splitters(rows: DataFrame, goals: list[int], tolerance: int) -> list[int]:
    """Keys such that the bytes of rows with a smaller key come within ``tolerance`` of each goal.

    ``goals`` are ascending byte positions. Each round probes the 4096 equal parts of every
    key interval that still holds an unsettled goal, counting exact bytes below each
    probe in one aggregation whose result is bounded by goals x 4096 rows. A goal settles when
    the nearer end of its interval is within tolerance or the interval is a single key.
    """
    # goal -> (first key of its interval, bytes below that key)
    at = {g: (0, 0) for g in goals}
    done: dict[int, int] = {}
    bits = KEY_BITS
    while bits > 0 and len(done) < len(at):
        shift = bits - RADIX_BITS
        starts = sorted({at[g][0] >> bits for g in at if g not in done})
        counts = (
            rows.where(F.shiftrightunsigned("key", bits).isin(starts))
            .groupBy(F.shiftrightunsigned("key", shift).alias("part")).agg(F.sum("size").alias("b"))
            .orderBy("part").collect()
        )
        for g in [g for g in at if g not in done]:
            first, below = at[g]
            for r in counts:
                if r["part"] >> RADIX_BITS != first >> bits:
                    continue
                lo = r["part"] << shift
                if below + r["b"] < g:
                    below += r["b"]
                    continue
                at[g] = (lo, below)
                under, over = g - below, below + r["b"] - g
                if min(under, over) <= tolerance or shift == 0:
                    done[g] = lo if under <= over else lo + (1 << shift)
                break
            else:
                done[g] = (first >> bits) + 1 << bits
        bits = shift
    return [done[g] for g in goals]


def histogram_shards(docs: DataFrame, n_shards: int = 24, tolerance: float = 0.002, per_slot_group: int = 50_000) -> DataFrame:
    """Assign ``shard`` and a gapless ``slot`` to every row so that shards have near equal bytes.

    Returns ``doc_id, size, text_crc32, shard, slot``. Size is the UTF-8 length plus 8; a
    null text is empty. Rows are ordered by a hash of their text, so equal texts share a
    shard, always: a group is never split. A text whose copies hold over 1/16 of a shard is placed on its own, on the
    lightest shard, before the rest is cut (at most 16 x ``n_shards`` such texts); one that exceeds a
    whole shard makes its shard larger than the others, which share the rest evenly. The splitters come from exact byte histograms;
    the rows then move once. An empty table gives an empty result.
    """
    spark = docs.sparkSession
    rows = materialize(_keyed(docs), "keyed")
    total, n_rows = rows.agg(F.sum("size"), F.count("*")).first()
    total, sub = total or 0, max(1, n_rows // (n_shards * per_slot_group))
    share = total / n_shards
    heavy = rows.groupBy("key").agg(F.sum("size").alias("b")).where(F.col("b") > share / 16).collect() if total else []
    loads = [0.0] * n_shards
    placed: list[tuple[int, int]] = []
    for r in sorted(heavy, key=lambda r: (-r["b"], r["key"])):
        i = min(range(n_shards), key=lambda x: (loads[x], x))
        loads[i] += r["b"]
        placed.append((r["key"], i))
    light = rows.join(F.broadcast(spark.createDataFrame([(r["key"],) for r in heavy], "key long")), "key", "left_anti")
    rest = total - sum(loads)
    want = [max(0.0, share - x) for x in loads]
    scale = rest / sum(want) if sum(want) else 0
    goals, run = [], 0.0
    for x in want[:-1]:
        run += x * scale
        goals.append(round(run))
    cuts = find_splitters(light, sorted(set(goals)), int(share * tolerance)) if rest > 0 else [0]
    at = dict(zip(sorted(set(goals)), cuts, strict=False))
    ends = [at.get(g, 0) for g in goals]
    shard_light = sum((F.when(F.col("key") >= e, 1).otherwise(0) for e in ends), F.lit(0)).cast("int")
    heavy_at = F.broadcast(spark.createDataFrame(placed, "key long, heavy_shard int"))
    dealt = rows.join(heavy_at, "key", "left").select(
        "doc_id", "size", "text_crc32", "uid", F.coalesce("heavy_shard", shard_light).alias("shard"),
        F.pmod(F.xxhash64("doc_id", "uid"), F.lit(sub)).alias("sub"),
    )
    counts = dealt.groupBy("shard", "sub").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("sub").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "sub", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    order = Window.partitionBy("shard", "sub").orderBy("uid")
    return (
        dealt.join(starts, ["shard", "sub"])
        .select("doc_id", "size", "text_crc32", "shard", (F.col("start") + F.row_number().over(order) - 1).alias("slot"))
    )


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = histogram_shards(table(spark, sf_dir, "documents"))
    return out.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )
