"""Quality classifier: a byte-level convolutional network in numpy."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.llm.text import table

SAMPLE_PER_CLASS = 1200
SAMPLE_BYTES = 1 << 20  # of a text that is learned from, at most; every text of any length is scored whole
WIDTH = 6  # bytes under a filter
CHUNK, STEP = 1024, 960  # chunks overlap by 64 bytes


@dataclass
class ConvNet:
    """``taps[j, byte, filter]`` is the weight of a byte at offset j of a filter; pooled responses meet in ``out``."""

    taps: np.ndarray
    bias: np.ndarray
    out: np.ndarray
    offset: float

    @classmethod
    def fresh(cls, n_filters: int, seed: int) -> ConvNet:
        rng = np.random.default_rng(seed)
        taps = rng.normal(0, 0.15, (WIDTH, 256, n_filters)).astype(np.float32)
        return cls(taps, np.zeros(n_filters, np.float32), rng.normal(0, 0.1, 2 * n_filters).astype(np.float32), 0.0)

    def pairs(self) -> np.ndarray:
        """Weights of two neighbouring bytes at once: half as many lookups."""
        return (self.taps[0::2, :, None, :] + self.taps[1::2, None, :, :]).reshape(WIDTH // 2, 65536, -1)


def chunks_of(data: bytes) -> list[np.ndarray]:
    """Overlapping chunks that cover the whole text; a short text is padded with zero bytes to one filter width."""
    a = np.frombuffer(data, dtype=np.uint8)
    if len(a) < WIDTH:
        a = np.pad(a, (0, WIDTH - len(a)))
    return [a[i : i + CHUNK] for i in range(0, max(1, len(a) - (CHUNK - STEP)), STEP)]


def respond(net: ConvNet, pairs: np.ndarray, chunk: np.ndarray) -> np.ndarray:
    """Filter responses at every position of a chunk (positions x filters)."""
    two = chunk[:-1].astype(np.int64) * 256 + chunk[1:]
    n = len(chunk) - WIDTH + 1
    z = np.take(pairs[0], two[:n], axis=0)
    for j in range(1, WIDTH // 2):
        z += np.take(pairs[j], two[2 * j : 2 * j + n], axis=0)
    return z


def pooled(net: ConvNet, pairs: np.ndarray, data: bytes) -> np.ndarray:
    """Rectified maxima over the text, and the mean over chunks of each chunk's maxima."""
    tops = np.stack([respond(net, pairs, c).max(axis=0) for c in chunks_of(data)])
    tops = np.maximum(tops + net.bias, 0)
    return np.concatenate([tops.max(axis=0), tops.mean(axis=0)])


def probability(net: ConvNet, pairs: np.ndarray, data: bytes) -> float:
    return float(1 / (1 + np.exp(-(pooled(net, pairs, data) @ net.out + net.offset))))


def fit(texts: list[bytes], labels: list[int], prior: float | None = None, n_filters: int = 16, epochs: int = 8, rate: float = 0.01, decay: float = 1e-3, batch: int = 32, seed: int = 11) -> ConvNet:
    """Train with Adam on whole texts; ``prior`` is the share of label 1 to which the output is calibrated."""
    net = ConvNet.fresh(n_filters, seed)
    y = np.array(labels, dtype=float)
    if len(y) == 0 or y.min() == y.max():
        net.out[:] = 0
        net.offset = 0.0 if len(y) == 0 else float(np.where(y[0] > 0.5, 3.0, -3.0))
        return net
    params = [net.taps, net.bias, net.out, np.zeros(1, np.float32)]
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    rng, t = np.random.default_rng(seed + 1), 0
    cut = [chunks_of(x) for x in texts]
    for epoch in range(epochs):
        order = rng.permutation(len(y))
        for at in range(0, len(order), batch):
            ids = order[at : at + batch]
            grads = [np.zeros_like(p) for p in params]
            pairs = net.pairs()
            for i in ids:
                where, tops = [], []
                for c in cut[i]:
                    z = respond(net, pairs, c)
                    k = z.argmax(axis=0)
                    where.append(k)
                    tops.append(z[k, np.arange(n_filters)])
                tops = np.stack(tops) + net.bias
                live = np.maximum(tops, 0)
                best, cols = live.argmax(axis=0), np.arange(n_filters)
                feats = np.concatenate([live[best, cols], live.mean(axis=0)])
                err = 1 / (1 + np.exp(-(feats @ net.out + params[3][0]))) - y[i]
                err /= len(ids)
                grads[2] += err * feats
                grads[3] += err
                back = np.repeat((err * net.out[n_filters:] / len(live))[None], len(live), axis=0)
                back[best, cols] += err * net.out[:n_filters]
                back *= tops > 0
                grads[1] += back.sum(axis=0)
                for c, k, g in zip(cut[i], where, back, strict=True):
                    for j in range(WIDTH):
                        grads[0][j, c[k + j], cols] += g
            t += 1
            step = rate * (1 if epoch < epochs - 3 else 0.3)
            for p, g, a, b in zip(params, grads, m, v, strict=True):
                a += 0.1 * (g - a)
                b += 0.001 * (g * g - b)
                p -= step * (a / (1 - 0.9**t) / (np.sqrt(b / (1 - 0.999**t)) + 1e-8) + decay * p)
    net.offset = float(params[3][0])
    if prior is not None:
        share, prior = y.mean(), min(max(prior, 0.01), 0.99)
        net.offset += float(np.log(prior / (1 - prior)) - np.log(share / (1 - share)))
    return net


def fold(col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 3; a null id counts as 0."""
    return F.coalesce(F.crc32(F.col(col).cast("string").cast("binary")) % 3, F.lit(0))


def train_quality(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE_PER_CLASS) -> ConvNet:
    """Fit on at most ``per_class`` labelled documents of each class, taken in hash order outside the held-out fold.

    Texts over ``SAMPLE_BYTES`` are not learned from, and of rows that repeat an id the first by text is, so at most
    2 x ``per_class`` texts of that size reach the driver. The share of each class among all such labels calibrates the output. Null labels are ignored.
    """
    known = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (fold() != 1)).select("doc_id", "quality")
    counts = {r["quality"]: r["count"] for r in known.groupBy("quality").count().collect()}
    picks = None
    for q in (0, 1):
        p = known.where(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        picks = p if picks is None else picks.union(p)
    chosen = picks.collect()
    ids = docs.sparkSession.createDataFrame([(r["doc_id"], r["quality"]) for r in chosen], "doc_id long, quality int").dropDuplicates(["doc_id"])
    sized = docs.select("doc_id", "text").where(F.coalesce(F.octet_length("text"), F.lit(0)) <= SAMPLE_BYTES)
    rows = sized.join(F.broadcast(ids), "doc_id").groupBy("doc_id", "quality").agg(F.min("text").alias("text")).collect()
    rows = sorted(rows, key=lambda r: (r["doc_id"], r["text"] or ""))
    total = sum(counts.values())
    return fit(
        [(r["text"] or "").encode("utf-8", "replace") for r in rows], [r["quality"] for r in rows],
        counts.get(1, 0) / total if total else None,
    )


def with_score(docs: DataFrame, net: ConvNet, text: str = "text", name: str = "score") -> DataFrame:
    """Add the probability that the label is 1, from the whole text alone; map-only. Null is scored as empty."""
    pairs_of = net.pairs

    def run(series: Iterator[pd.Series]) -> Iterator[pd.Series]:
        pairs = pairs_of()
        for s in series:
            yield pd.Series([probability(net, pairs, (t or "").encode("utf-8", "replace")) for t in s], dtype="float64")

    return docs.withColumn(name, F.pandas_udf(run, "double")(F.col(text)))


def score_quality(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE_PER_CLASS) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every row.

    Empty and null texts get the network's answer to zero bytes. With no labels every score is 0.5.
    Repeated rows score alike; columns other than id and text are never read for a score.
    """
    net = train_quality(docs, labels, per_class)
    scored = with_score(docs.select("doc_id", "text"), net)
    return scored.select(
        "doc_id", (fold() == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted")
    )


def keep_good(docs: DataFrame, labels: DataFrame, least: float = 0.5) -> DataFrame:
    """Rows of ``docs`` that score ``least`` or more, with all their columns."""
    cols = docs.columns
    scored = with_score(docs, train_quality(docs, labels), name="__score")
    return scored.where(F.col("__score") >= least).select(*cols)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
