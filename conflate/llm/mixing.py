"""Mix sources to target weights: exact block quotas split among shards down a hypergeometric tree."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import table, word_count
from conflate.plans.materialize import materialize

GROUP = 256  # sources that share a branch of the driver's tree, about
MAX_GROUPS = 65_536
SOURCE = ["nameless", "name"]  # a source's key: null sources sort last and collide with no name


def level_of(sources: DataFrame, share: float, most: float) -> float:
    """Words due for each unit of weight: targets are weight x level, but no more than ``most`` x size.

    The level rises as the excess of full sources is shared again; a round is one aggregation over ``sources(size, weight)``.
    """
    level = 0.0
    while True:
        full = F.col("size") * most < F.col("weight") * level
        size, taken, weight = sources.where("size > 0").agg(F.sum("size"), F.sum(F.when(full, F.col("size") * most)), F.sum(F.when(~full, F.col("weight")))).first()
        if not weight:
            return float("inf")
        now = (share * size - (taken or 0)) / weight
        if now <= level:
            return level
        level = now


def split_tree(quotas: np.ndarray, n_shards: int, seed: list[int], sums: np.ndarray | None = None) -> np.ndarray:
    """Deal block quotas to shards: rows are shards, columns sources, column sums are the quotas.

    A node of the tree holds a run of shards and the blocks due to them. Its left half gets
    its exact share of the blocks, drawn without replacement, so the mix of sources in it is
    multivariate hypergeometric; the right half gets the rest. ``sums`` gives the blocks of each shard where they are settled already.
    """
    out = np.zeros((n_shards, len(quotas)), dtype=np.int64)

    def descend(lo: int, hi: int, q: np.ndarray) -> None:
        if hi - lo == 1:
            out[lo] = q
            return
        mid = (lo + hi) // 2
        n = int(q.sum()) * (mid - lo) // (hi - lo) if sums is None else int(sums[lo:mid].sum())
        rng = np.random.default_rng([*seed, lo, hi])
        left = rng.multivariate_hypergeometric(q, n, method="marginals") if q.sum() else q * 0
        descend(lo, mid, left)
        descend(mid, hi, q - left)

    descend(0, n_shards, np.asarray(quotas, dtype=np.int64))
    return out


def _key() -> list[Column]:
    return [F.col("source").isNull().alias("nameless"), F.coalesce("source", F.lit("")).alias("name")]


def _place(n_blocks: int, seed: int) -> list[Column]:
    h = F.xxhash64(F.lit(seed), F.xxhash64("doc_id", "text"))
    return [h.alias("h"), F.pmod(h, F.lit(n_blocks)).cast("int").alias("block")]


@dataclass
class Mix:
    """A settled mix.

    ``sources`` holds sizes, targets and, where a block is cut, how far its rows go and which row closes the gap; ``blocks`` each
    block's draws with their shards.
    """

    sources: DataFrame
    blocks: DataFrame
    n_blocks: int
    seed: int

    def decide(self, placed: DataFrame) -> DataFrame:
        """Add ``source_size, target`` and ``shards``, the shards that take the row: one entry for each time it is taken.

        Both sides joined are as large as the sources and their blocks, and broadcast by Spark only while that is small.
        """
        none = F.array().cast("array<int>")
        drawn = F.transform(F.filter("draws", lambda d: ~d["edge"] | (F.col("h") <= F.col("cut"))), lambda d: d["shard"])
        closing = F.when(F.col("h") == F.col("close"), F.array("edge_shard"))
        own = self.sources.select(*SOURCE, F.col("size").alias("source_size"), "target", "cut", "close", "edge_shard")
        return (
            placed.join(own, SOURCE).join(self.blocks, [*SOURCE, "block"], "left")
            .withColumn("shards", F.concat(F.coalesce(drawn, none), F.coalesce(closing, none))).drop("cut", "close", "edge_shard", "draws")
        )


def _ranked(sources: DataFrame) -> DataFrame:
    """Add ``place``, each source's place in the order of names: by ranges, so no task sorts them all."""
    rows = materialize(sources.repartitionByRange(*SOURCE).withColumn("pid", F.spark_partition_id()), "sources")
    before, offsets = 0, []
    for pid, n in sorted((r["pid"], r["count"]) for r in rows.groupBy("pid").count().collect()):
        offsets.append((pid, before))
        before += n
    first = sources.sparkSession.createDataFrame(offsets, "pid int, before long")
    place = F.row_number().over(Window.partitionBy("pid").orderBy(*SOURCE)) - 1 + F.col("before")
    return rows.join(F.broadcast(first), "pid").withColumn("place", place).drop("pid", "before")


def _dealt(draws: DataFrame, n_shards: int, seed: int) -> DataFrame:
    """Add each draw's shard.

    The driver's tree deals the quotas of at most ``MAX_GROUPS`` groups of sources; each group's own tree deals its sources
    within what its shards are due, and a shard takes a run of each source's permuted blocks.
    """
    spark = draws.sparkSession
    n_groups = max(1, min(MAX_GROUPS, draws.select(*SOURCE).distinct().count() // GROUP))
    group = F.pmod(F.xxhash64(*SOURCE, F.lit(seed)), F.lit(n_groups)).cast("int")
    grouped = materialize(draws.withColumn("grp", group), "draws")
    counts = dict(sorted((r["grp"], r["count"]) for r in grouped.groupBy("grp").count().collect()))
    whole = split_tree(np.array(list(counts.values()), dtype=np.int64), n_shards, [seed])
    due = spark.createDataFrame([(g, whole[:, k].tolist()) for k, g in enumerate(counts)], "grp int, due array<long>")

    def deal(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values([*SOURCE, "draw", "turn"], ignore_index=True)
        of = f.groupby(SOURCE, sort=False).ngroup().to_numpy()
        quotas = np.bincount(of)
        ends = np.cumsum(split_tree(quotas, n_shards, [seed, int(f["grp"].iloc[0])], np.asarray(f["due"].iloc[0])), axis=0)
        rank = np.arange(len(f)) - np.repeat(np.cumsum(quotas) - quotas, quotas)
        f["shard"] = np.concatenate([np.searchsorted(ends[:, k], r, side="right") for k, r in enumerate(np.split(rank, np.cumsum(quotas)[:-1]))])
        return f[[*SOURCE, "block", "draw", "due_words", "shard"]]

    return grouped.join(F.broadcast(due), "grp").groupBy("grp").applyInPandas(deal, "nameless boolean, name string, block int, draw int, due_words long, shard int")


def settle(docs: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, most: float = 2.0, n_blocks: int = 256, n_shards: int = 16, seed: int = 7) -> tuple[Mix, DataFrame]:
    """Settle how often each row is taken, and into which shards, so that sources meet their targets; returns the mix and the sized rows.

    Weights repeat over the sources in code-point order, a null source last. A source is cut into
    ``n_blocks`` blocks by a hash of id and text, which are drawn in a permuted order, whole and again from the start, until its
    target. The tree deals the draws to shards. Only inside the last block are rows chosen one by one in hash order, up to the last row that
    fits, and then the untaken row whose size is nearest to what is still due closes the gap if that brings the
    source nearer; that row goes where the last block goes. No text moves, and sources may be any number. Rows that repeat the
    same id and text are treated alike. A null or blank text has size 0 and goes with its block. The
    same input always gives the same mix. An empty table gives an empty mix.
    """
    rows = materialize(docs.select("doc_id", word_count("text").alias("size"), *_key(), *_place(n_blocks, seed)), "sizes")
    blocks = materialize(rows.groupBy(*SOURCE, "block").agg(F.sum("size").alias("words")), "blocks")
    ranked = _ranked(blocks.groupBy(*SOURCE).agg(F.sum("words").alias("size")))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("place") % len(weights)).cast("int") + 1)
    weighed = materialize(ranked.withColumn("weight", weight), "weighed")
    level = level_of(weighed, share, most)
    sources = weighed.withColumn("target", F.when(F.col("size") > 0, F.least(F.col("size") * most, F.col("weight") * level)).otherwise(0.0))

    turn = F.xxhash64(*SOURCE, "block", F.lit(seed))
    order = Window.partitionBy(*SOURCE).orderBy("turn", "block")
    each = blocks.where("words > 0").withColumn("turn", turn).withColumn("run", F.sum("words").over(order) - F.col("words"))
    each = each.withColumn("draw", F.explode(F.sequence(F.lit(0), F.lit(int(np.ceil(most)) - 1)))).join(sources, SOURCE)
    each = each.withColumn("run", F.col("run") + F.col("draw") * F.col("size")).where("run < target - 0.5")
    due = F.when(F.col("run") + F.col("words") > F.col("target") + 0.5, F.round(F.col("target") - F.col("run")).cast("long"))
    dealt = materialize(_dealt(each.select(*SOURCE, "block", "draw", "turn", due.alias("due_words")), n_shards, seed), "dealt")

    edge = dealt.where("due_words is not null").select(*SOURCE, "block", "due_words", F.col("draw").alias("pass"), F.col("shard").alias("edge_shard"))
    sofar = F.sum("size").over(Window.partitionBy(*SOURCE).orderBy("h").rangeBetween(Window.unboundedPreceding, 0))
    fit = rows.join(edge, [*SOURCE, "block"]).withColumn("sofar", sofar).where("sofar <= due_words").groupBy(*SOURCE).agg(F.max("h").alias("cut"), F.max("sofar").alias("got"))
    cuts = materialize(edge.join(fit, SOURCE, "left").withColumn("gap", F.col("due_words") - F.coalesce("got", F.lit(0))).select(*SOURCE, "pass", "edge_shard", "cut", "gap"), "cuts")
    draws = F.sort_array(F.collect_list(F.struct("draw", "shard", F.col("due_words").isNotNull().alias("edge"))))
    half = sources.join(cuts, SOURCE, "left")
    mix = Mix(half.withColumn("close", F.lit(None).cast("long")), materialize(dealt.groupBy(*SOURCE, "block").agg(draws.alias("draws")), "draws"), n_blocks, seed)
    off = F.abs(F.col("size") - F.col("gap"))
    closing = (
        mix.decide(rows).join(cuts.select(*SOURCE, "pass", "gap"), SOURCE).where((F.size("shards") <= F.col("pass")) & (off < F.col("gap")))
        .groupBy(*SOURCE).agg(F.min(F.struct(off.alias("off"), F.col("h"))).alias("c")).select(*SOURCE, F.col("c.h").alias("close"))
    )
    mix.sources = materialize(half.join(closing, SOURCE, "left"), "settled")
    return mix, rows


def mixed_rows(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: ``row``, a whole row of ``docs``, as often as the mix takes it, with ``shard`` and ``order``.

    Map-only after the mix is settled, while sources are few enough to broadcast. A shard takes a run of each source's permuted blocks, as the tree
    dealt them; sorting a shard's rows on ``order`` shuffles them.
    """
    mix, _ = settle(docs, **options)
    placed = docs.select(F.struct(*docs.columns).alias("row"), *_key(), *_place(mix.n_blocks, mix.seed))
    each = mix.decide(placed).select("row", "h", F.posexplode("shards").alias("draw", "shard"))
    return each.select("row", "shard", F.xxhash64(F.lit(mix.seed + 1), "h", "draw").alias("order"))


def write_shards(docs: DataFrame, path: str, **options) -> None:
    """Write the mix as one folder a shard, shuffled within: one exchange, split further by hash where a shard is large.

    Folders are ``shard=0``, ``shard=1`` and so on; a column of that name in ``docs`` is written as ``shard_of_row``.
    """
    rows = mixed_rows(docs, **options).repartition(F.col("shard"), F.pmod("order", F.lit(8))).sortWithinPartitions("shard", "order")
    own = [F.col(f"row.`{c}`").alias("shard_of_row" if c.lower() == "shard" else c) for c in docs.columns]
    rows.select("shard", *own).write.partitionBy("shard").parquet(path)


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``taken`` adds a row's words over the shards that take it; ``shards`` names them."""
    mix, rows = settle(table(spark, sf_dir, "documents"))
    return mix.decide(rows).select("doc_id", "size", "source_size", "target", (F.col("size") * F.size("shards")).alias("taken"), "shards")
