"""Exact duplicate removal with a split between frequent and ordinary digests."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import table
from conflate.plans.materialize import materialize


def misra_gries(batches: Iterator[list], k: int) -> dict:
    """Frequent-item summary with at most ``k`` counters.

    Every item with more than n/(k+1) of the n occurrences has a counter. A batch is
    added whole and then the (k+1)-th largest counter is taken off all, which is the
    mergeable form of the summary and has the same guarantee.
    """
    counters: Counter = Counter()
    for batch in batches:
        counters.update(batch)
        _shrink(counters, k)
    return dict(counters)


def _shrink(counters: Counter, k: int) -> None:
    if len(counters) > k:
        cut = sorted(counters.values(), reverse=True)[k]
        for item in [i for i, c in counters.items() if c <= cut]:
            del counters[item]
        for item in counters:
            counters[item] -= cut


def frequent_digests(digests: DataFrame, k: int = 256) -> list[bytes]:
    """At most ``k`` candidate digests; each one with more than n/(k+1) rows is among them.

    One summary of ``k`` counters a task, merged by digest in Spark: the driver receives
    the largest ``k`` and the (k+1)-th value only.
    """

    def summarise(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s = misra_gries((list(f["digest"]) for f in frames), k)
        yield pd.DataFrame({"digest": list(s), "n": list(s.values())})

    merged = digests.select("digest").mapInPandas(summarise, "digest binary, n long")
    top = merged.groupBy("digest").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "digest").limit(k).collect()
    return [bytes(r["digest"]) for r in top]


def _winners(digests: DataFrame, k: int, min_rows: int) -> DataFrame:
    """Exact winner and size of the frequent digests: at most ``k`` rows, so safe to broadcast."""
    spark = digests.sparkSession
    found = spark.createDataFrame([(bytearray(d),) for d in frequent_digests(digests, k)], "digest binary")
    checked = (
        digests.join(F.broadcast(found), "digest")
        .groupBy("digest")
        .agg(F.max(F.struct("doc_id", "uid")).alias("w"), F.count("*").alias("group_size"))
        .where(F.col("group_size") >= min_rows)
        .collect()
    )
    rows = [(bytearray(r["digest"]), r["w"]["doc_id"], r["w"]["uid"], r["group_size"]) for r in checked]
    return spark.createDataFrame(rows, "digest binary, w_doc long, w_uid long, w_size long")


def exact_duplicates(docs: DataFrame, k: int = 256, min_rows: int = 8, normalise: Column | None = None) -> DataFrame:
    """Resolve every row's group of equal texts.

    Returns ``doc_id, keep_id, group_size, kept, text_sha256`` for each input row. A null
    text counts as empty. The row with the largest ``doc_id`` of a group stays; a null id sorts
    lowest; among rows that repeat the same id and text exactly one stays. Other columns are ignored.
    The texts are read once: what is written and shuffled is the 32-byte digest and the id.
    Frequent digests (found by Misra-Gries, then counted exactly) are resolved on the map side against
    a broadcast of at most ``k`` rows; groups left for the shuffle hold under 1/(k+1) of the rows.
    """
    text = F.coalesce(F.col("text"), F.lit("")) if normalise is None else normalise
    digests = materialize(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(text, 256)).alias("digest"),
            F.monotonically_increasing_id().alias("uid"),
        ), "digests",
    )
    tagged = digests.join(F.broadcast(_winners(digests, k, min_rows)), "digest", "left")
    heavy = tagged.where("w_uid is not null").select(
        "doc_id", F.col("w_doc").alias("keep_id"), F.col("w_size").alias("group_size"),
        (F.col("uid") == F.col("w_uid")).alias("kept"), "digest",
    )
    w = Window.partitionBy("digest")
    last = F.max(F.struct("doc_id", "uid")).over(w)
    light = tagged.where("w_uid is null").select("doc_id", "uid", "digest").select(
        "doc_id", last["doc_id"].alias("keep_id"), F.count("*").over(w).alias("group_size"),
        (F.col("uid") == last["uid"]).alias("kept"), "digest",
    )
    return heavy.union(light).select(
        "doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256")
    )


def drop_exact_duplicates(docs: DataFrame, k: int = 256) -> DataFrame:
    """Keep one whole row of each group of equal texts, with all columns of ``docs``.

    Rows of frequent digests that are not the winner go on the map side; what is
    left takes one ordinary shuffle by digest, in which the largest ``doc_id`` stays.
    """
    key = F.unhex(F.sha2(F.coalesce(F.col("text"), F.lit("")), 256))
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), key.alias("digest"))
    digests = materialize(rows.select("doc_id", "digest", F.lit(0).cast("long").alias("uid")), "digests")
    winners = _winners(digests, k, 8).select("digest", F.col("w_doc").alias("keep"), F.lit(True).alias("found"))
    left = rows.join(F.broadcast(winners), "digest", "left").where("found is null or doc_id <=> keep")
    w = Window.partitionBy("digest").orderBy(F.col("doc_id").desc_nulls_last())
    light = left.where("found is null or keep is not null").withColumn("rank", F.row_number().over(w)).where("rank = 1").select("row.*")
    # A frequent text that has null ids only is met by partial aggregation, as it has no winner by id.
    nameless = left.where("found and keep is null").groupBy("digest").agg(F.first("row").alias("row")).select("row.*")
    return light.union(nameless)


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_duplicates(table(spark, sf_dir, "documents"))


OP7_SQL = """
select doc_id, max(doc_id) over g as keep_id, count(*) over g as group_size,
       doc_id = max(doc_id) over g as kept, sha256(coalesce(text, '')) as text_sha256
from documents
window g as (partition by coalesce(text, ''))
"""
