"""Language-model scoring by a hierarchical Pitman-Yor model over whole-corpus counts.

A token is drawn from the restaurant of its context, the whole word before it (a text's first token follows an end). All context
restaurants share one parent, the restaurant of words alone, whose dishes come from a uniform base. Restaurants, dishes and
counts all grow with the corpus: counts live in buckets by context, the parent's dishes in buckets by word, and a sweep of the
sampler is one exchange of packed table counts between the two. Nothing that grows with the vocabulary reaches the driver.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.llm.text import table, words_of
from conflate.plans.materialize import discard, materialize

END_KEY = np.uint64(xxhash.xxh64_intdigest(b"", 0))
SMALL = 64  # customers of a dish up to which its tables are drawn from their exact conditional
SINGLY = 1024  # and up to which further customers are seated one by one
PARTS = 65_536  # parts of split contexts, at most
STATE, TABLES, HEAVY = -1, -1, -2  # marks of rows that are not messages

_squeeze, _expand = zstandard.ZstdCompressor(level=1), zstandard.ZstdDecompressor()


def squeeze(a: np.ndarray, dtype: str = "<u4") -> bytes:
    """An array as compressed byte planes: high bytes of small numbers cost next to nothing."""
    raw = np.ascontiguousarray(a, dtype=dtype)
    return _squeeze.compress(np.ascontiguousarray(raw.view(np.uint8).reshape(len(raw), raw.itemsize).T).tobytes())


def expand(b: bytes, dtype: str = "<u4") -> np.ndarray:
    size = np.dtype(dtype).itemsize
    planes = np.frombuffer(_expand.decompress(b), np.uint8).reshape(size, -1)
    out = np.ascontiguousarray(planes.T).view(dtype).ravel()
    return out.astype(np.int64) if dtype in ("<u4", "<i8") else out


def squeeze_sorted(a: np.ndarray) -> bytes:
    """Ascending numbers by their steps."""
    return squeeze(np.diff(a, prepend=0), "<u8")


def expand_sorted(b: bytes) -> np.ndarray:
    return np.cumsum(expand(b, "<u8").astype(np.int64))


@dataclass
class Totals:
    """What the sampler knows of the whole corpus; no part of it grows with the vocabulary but ``heavy``, of at most PARTS entries."""

    words: int  # V
    tokens: int  # N
    d1: float
    d0: float
    theta1: float = 0.1
    theta0: float = 1.0
    customers: float = 0.0  # of the parent
    tables: float = 0.0

    def parent(self, cu: np.ndarray, tu: np.ndarray) -> np.ndarray:
        """Probability of words of ``cu`` customers at ``tu`` tables in the parent."""
        return (np.maximum(cu - self.d0 * tu, 0) + self.base) / (self.theta0 + self.customers)

    @property
    def base(self) -> float:
        """Weight of a new table for one word of the uniform base."""
        return (self.theta0 + self.d0 * self.tables) / (self.words + 1)


def log_stirling(d: float, most: int = SMALL) -> np.ndarray:
    """Logarithms of the generalised Stirling numbers S_d(c, t) for c, t up to ``most``."""
    s = np.full((most + 1, most + 2), -np.inf)
    s[1, 1] = 0
    with np.errstate(divide="ignore"):
        for c in range(1, most):
            t = np.arange(1, c + 2)
            s[c + 1, t] = np.logaddexp(s[c, t - 1], np.log((c - d * t).clip(0)) + s[c, t])
    return s[:, : most + 1]


def seat(c: np.ndarray, a: np.ndarray, d: float, stirling: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """Numbers of tables for dishes with ``c`` customers when a new table weighs ``a``.

    Up to 64 customers the number is drawn from its exact conditional, proportional to a^t S_d(c, t). Further
    customers take their seats one by one up to 1024, and beyond that in runs of a 64th of those already there, over which the odds of a
    new table change by less than that.
    """
    t = (c > 0).astype(np.int64)
    logs = np.log(np.maximum(a, 1e-300))
    start = np.minimum(c, SMALL)
    few = np.nonzero(start > 1)[0]
    few = few[np.argsort(start[few], kind="stable")]
    cuts = np.searchsorted(start[few], np.arange(2, SMALL + 2))
    for n, lo, hi in zip(range(2, SMALL + 1), cuts, cuts[1:], strict=False):
        ks = np.arange(1, n + 1)
        for at in range(lo, hi, 65536):
            r = few[at : min(hi, at + 65536)]
            w = logs[r][:, None] * ks + stirling[n, 1 : n + 1]
            w = np.exp(w - w.max(axis=1, keepdims=True)).cumsum(axis=1)
            t[r] = 1 + (w < (rng.random(len(r)) * w[:, -1])[:, None]).sum(axis=1)
    big = np.nonzero(c > SMALL)[0]
    big = big[np.argsort(c[big], kind="stable")]
    left, n = c[big], SMALL
    while len(big):
        m = np.minimum(left - n, 1 if n < SINGLY else n // 64)
        t[big] += rng.binomial(m, a[big] / (a[big] + np.maximum(n - d * t[big], 1e-9)))
        n += 1 if n < SINGLY else n // 64
        done = int(np.searchsorted(left, n, side="right"))
        big, left = big[done:], left[done:]
    return t


def chunk_table(docs: DataFrame, learn: Column, chunk_bytes: int) -> DataFrame:
    """Texts as packed word numbers, about ``chunk_bytes`` of text to a row: each word is hashed once a chunk.

    Words go by their 64-bit hash: of a billion words two share one with a probability of 0.03.
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        task, made = TaskContext.get().partitionId(), 0
        vocab: defaultdict[bytes, int] = defaultdict(count().__next__)
        ids, learns, lens, toks, size = [], [], [], [], 0

        def flush() -> pd.DataFrame:
            nonlocal made, vocab, ids, learns, lens, toks, size
            row = {
                "chunk": (task << 32) + made, "doc_ids": ids, "learn": np.array(learns, np.uint8).tobytes(), "lens": squeeze(np.array(lens)),
                "toks": squeeze(np.concatenate([np.zeros(0, "<u4"), *toks])),
                "keys": np.fromiter((xxhash.xxh64_intdigest(x, 0) for x in vocab), "<u8", len(vocab)).tobytes(),
            }
            made, size, ids, learns, lens, toks = made + 1, 0, [], [], [], []
            vocab = defaultdict(count().__next__)
            return pd.DataFrame([row])

        for f in frames:
            for i, learn_it, text in zip(f["doc_id"], f["learn"], f["text"], strict=True):
                words = words_of(text)
                toks.append(np.fromiter(map(vocab.__getitem__, words), "<u4", len(words)))
                ids.append(None if pd.isna(i) else int(i))
                learns.append(bool(learn_it))
                lens.append(len(words))
                size += len(text or "") + 8
                if size >= chunk_bytes:
                    yield flush()
        if ids:
            yield flush()

    given = docs.select(F.col("doc_id").cast("long").alias("doc_id"), learn.alias("learn"), "text")
    return given.mapInPandas(run, "chunk long, doc_ids array<long>, learn binary, lens binary, toks binary, keys binary")


@dataclass
class Chunk:
    """A chunk's words in the order of (word bucket, key), the end of text among them, and its tokens as rows of that order."""

    keys: np.ndarray
    bucket: np.ndarray
    word: np.ndarray  # of tokens
    before: np.ndarray  # of tokens: the word before, an end for a text's first
    doc: np.ndarray  # of tokens
    learn: np.ndarray  # of tokens

    @classmethod
    def of(cls, row, n_words: int) -> Chunk:
        lens, toks = expand(row.lens), expand(row.toks)
        keys = np.append(np.frombuffer(row.keys, "<u8"), END_KEY)
        bucket = ((keys >> np.uint64(20)) % np.uint64(n_words)).astype(np.int64)
        order = np.lexsort((keys, bucket))
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        ends = np.cumsum(lens + 1) - 1
        w = np.empty(len(toks) + len(lens), np.int64)
        inner = np.ones(len(w), bool)
        inner[ends] = False
        w[inner], w[ends] = rank[toks], rank[-1]
        before = np.r_[rank[-1], w[:-1]]
        doc = np.repeat(np.arange(len(lens)), lens + 1)
        return cls(keys[order], bucket[order], w, before, doc, np.frombuffer(row.learn, np.uint8).astype(bool)[doc])

    def parts(self, n_words: int) -> Iterator[tuple[int, int, int]]:
        """Word buckets that are not empty, and the rows of each."""
        cuts = np.searchsorted(self.bucket, np.arange(n_words + 1))
        for b in np.nonzero(np.diff(cuts))[0].tolist():
            yield b, int(cuts[b]), int(cuts[b + 1])


def vocabulary(chunks: DataFrame, n_words: int) -> DataFrame:
    """Number the words: ``chunk, wb, rank, n`` tells each chunk the ranks and learned counts of its words of a word bucket.

    In a bucket the most frequent word has rank 0; a row with ``chunk`` STATE holds the counts of all ranks.
    """

    def ask(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for row in f.itertuples():
                c = Chunk.of(row, n_words)
                n = np.bincount(c.word[c.learn], minlength=len(c.keys))
                yield pd.DataFrame([(row.chunk, b, c.keys[x:y].tobytes(), squeeze(n[x:y])) for b, x, y in c.parts(n_words)], columns=["chunk", "wb", "keys", "n"])

    def number(f: pd.DataFrame) -> pd.DataFrame:
        keys = [np.frombuffer(k, "<u8") for k in f["keys"]]
        known, at = np.unique(np.concatenate(keys), return_inverse=True)
        n = np.bincount(at, weights=np.concatenate([expand(x) for x in f["n"]]), minlength=len(known)).astype(np.int64)
        order = np.lexsort((known, -n))
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        ends = np.cumsum([0, *map(len, keys)])
        wb = int(f["wb"].iloc[0])
        rows = [(c, wb, squeeze(rank[at[a:b]]), squeeze(n[at[a:b]])) for c, a, b in zip(f["chunk"], ends, ends[1:], strict=False)]
        return pd.DataFrame([*rows, (STATE, wb, squeeze(np.zeros(0)), squeeze(n[order]))], columns=["chunk", "wb", "rank", "n"])

    asked = chunks.select("chunk", "learn", "lens", "toks", "keys").mapInPandas(ask, "chunk long, wb int, keys binary, n binary")
    return asked.groupBy("wb").applyInPandas(number, "chunk long, wb int, rank binary, n binary")


def summed(rows: DataFrame, what, size: int) -> np.ndarray:
    """Sum ``what(row)``, an array of ``size`` numbers, over all rows: one row a task reaches the driver's aggregate."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros(size)
        for f in frames:
            for row in f.itertuples():
                total += what(row)
        yield pd.DataFrame([total], columns=[f"v{i}" for i in range(size)])

    got = rows.mapInPandas(run, ", ".join(f"v{i} double" for i in range(size)))
    return np.array([x or 0 for x in got.agg(*[F.sum(f"v{i}") for i in range(size)]).first()])


@dataclass
class Numbered:
    """A chunk with corpus-wide word numbers, and its distinct (context, word) pairs in the order of (bucket, context, word)."""

    chunk: Chunk
    n: np.ndarray  # of words: learned count in the corpus
    bucket: np.ndarray  # of pairs
    u: np.ndarray  # of pairs: row of the context among the chunk's words
    w: np.ndarray
    token: np.ndarray  # of tokens: row of its pair
    ids: np.ndarray  # of words

    @classmethod
    def of(cls, row, got: pd.DataFrame, n_words: int, n_buckets: int, cap: int) -> Numbered:
        c = Chunk.of(row, n_words)
        got = got.sort_values("wb")
        ids = np.concatenate([expand(r) * n_words + b for r, b in zip(got["rank"], got["wb"], strict=True)])
        n = np.concatenate([expand(x) for x in got["n"]])
        by = np.argsort(ids)
        rank = np.empty(len(by), np.int64)
        rank[by] = np.arange(len(by))
        code, token = np.unique(rank[c.before] * len(by) + rank[c.word], return_inverse=True)
        u, w = by[code // len(by)], by[code % len(by)]
        bucket = bucket_of(ids[u], ids[w], n[u], n_buckets, cap)
        order = np.argsort(bucket, kind="stable")
        back = np.empty(len(order), np.int64)
        back[order] = np.arange(len(order))
        return cls(c, n, bucket[order], u[order], w[order], back[token], ids)

    def parts(self) -> Iterator[tuple[int, int, int]]:
        cuts = np.flatnonzero(np.diff(self.bucket, prepend=-1))
        for x, y in zip(cuts.tolist(), [*cuts[1:].tolist(), len(self.bucket)], strict=True):
            yield int(self.bucket[x]), x, y


def bucket_of(u: np.ndarray, w: np.ndarray, n: np.ndarray, n_buckets: int, cap: int) -> np.ndarray:
    """The bucket of pairs by context; a context of more than ``cap`` tokens is split by word."""
    scatter = lambda x: ((x.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)
    part = scatter(w) % (1 + n.astype(np.uint64) // np.uint64(cap))
    return ((scatter(u) + part * np.uint64(0x9E3779B1)) % np.uint64(n_buckets)).astype(np.int64)


def group_starts(a: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.r_[True, a[1:] != a[:-1]]) if len(a) else np.zeros(0, np.int64)


def gather(chunks: DataFrame, replies: DataFrame, n_words: int, n_buckets: int, cap: int) -> DataFrame:
    """Pairs and their counts by bucket, one row each, with what every chunk asked of it, as places among the bucket's pairs.

    ``us, sizes, c``: contexts, pairs of each and counts in order; ``words, multi``: the words of pairs seen twice or more, and which of
    them each such pair has; ``chunks, places, at_u``: who asked for which pairs and contexts; ``wb, ranks, ones, twos``: for each word bucket,
    the bucket's words there, with the numbers of pairs seen once, and more often.
    """

    def ask(chunk: pd.DataFrame, got: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(chunk):
            row = next(chunk.itertuples())
            p = Numbered.of(row, got, n_words, n_buckets, cap)
            c = np.bincount(p.token[p.chunk.learn], minlength=len(p.u))
            for b, x, y in p.parts():
                at = group_starts(p.u[x:y])
                out.append((b, row.chunk, squeeze_sorted(p.ids[p.u[x:y][at]]), squeeze(np.diff(at, append=y - x)), squeeze(p.ids[p.w[x:y]], "<u8"), squeeze(c[x:y])))
        return pd.DataFrame(out, columns=["bucket", "chunk", "us", "sizes", "ws", "n"])

    def meet(f: pd.DataFrame) -> pd.DataFrame:
        us, sizes = [expand_sorted(x) for x in f["us"]], [expand(x) for x in f["sizes"]]
        w = np.concatenate([expand(x, "<u8").astype(np.int64) for x in f["ws"]])
        lens = np.array([int(x.sum()) for x in sizes])
        all_u, ui = np.unique(np.concatenate(us), return_inverse=True)
        all_w, wi = np.unique(w, return_inverse=True)
        code, at = np.unique(np.repeat(ui, np.concatenate(sizes)) * len(all_w) + wi, return_inverse=True)
        c = np.bincount(at, weights=np.concatenate([expand(x) for x in f["n"]]), minlength=len(code)).astype(np.int64)
        cu, cw = code // len(all_w), code % len(all_w)
        ones, twos = (np.bincount(cw[x], minlength=len(all_w)) for x in (c == 1, c > 1))
        live = np.nonzero(ones + twos)[0]
        live = live[np.lexsort((all_w[live], all_w[live] % n_words))]
        wb = all_w[live] % n_words
        cuts = np.r_[group_starts(wb), len(wb)]
        pieces = [live[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]
        several = live[twos[live] > 0]
        place = np.empty(len(all_w), np.int64)
        place[several] = np.arange(len(several))
        row = {
            "bucket": int(f["bucket"].iloc[0]), "us": squeeze_sorted(all_u), "sizes": squeeze(np.bincount(cu, minlength=len(all_u))), "c": squeeze(c),
            "words": squeeze(all_w[several], "<u8"), "multi": squeeze(place[cw[c > 1]]), "chunks": list(f["chunk"]),
            "places": [squeeze_sorted(at[b - n : b]) for n, b in zip(lens, np.cumsum(lens), strict=True)],
            "at_u": [squeeze_sorted(ui[b - n : b]) for n, b in zip(map(len, us), np.cumsum([len(x) for x in us]), strict=True)],
            "wb": [int(all_w[p[0]] % n_words) for p in pieces], "ranks": [squeeze_sorted(all_w[p] // n_words) for p in pieces],
            "ones": [squeeze(ones[p]) for p in pieces], "twos": [squeeze(twos[p]) for p in pieces],
        }
        return pd.DataFrame([row])

    asked = chunks.select("chunk", "learn", "lens", "toks", "keys").groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInPandas(ask, "bucket int, chunk long, us binary, sizes binary, ws binary, n binary")
    many = "array<binary>"
    return asked.groupBy("bucket").applyInPandas(meet, f"bucket int, us binary, sizes binary, c binary, words binary, multi binary, chunks array<long>, places {many}, at_u {many}, wb array<int>, ranks {many}, ones {many}, twos {many}")


def parents(buckets: DataFrame) -> DataFrame:
    """The parent's side, one row a word bucket: pairs seen once by rank, and which buckets ask for which ranks with how many pairs seen more often."""

    def run(f: pd.DataFrame) -> pd.DataFrame:
        ranks, ones, twos = [expand_sorted(x) for x in f["ranks"]], [expand(x) for x in f["ones"]], [expand(x) for x in f["twos"]]
        size = 1 + max(int(r[-1]) for r in ranks)
        single = np.bincount(np.concatenate(ranks), weights=np.concatenate(ones), minlength=size)
        return pd.DataFrame([{
            "wb": int(f["wb"].iloc[0]), "single": squeeze(single), "ask": list(f["bucket"]),
            "at": [squeeze_sorted(r[t > 0]) for r, t in zip(ranks, twos, strict=True)], "first": [squeeze(t[t > 0]) for t in twos],
        }])

    sent = buckets.select("bucket", F.explode(F.arrays_zip("wb", "ranks", "ones", "twos")).alias("m")).select("bucket", "m.*")
    return sent.groupBy("wb").applyInPandas(run, "wb int, single binary, ask array<int>, at array<binary>, first array<binary>")


_DISHES = "bucket int, wb int, cu binary, tu binary, customers double, tables double"


def dishes(row, sent: dict[int, bytes], totals: Totals, seed: list[int], first: bool) -> pd.DataFrame:
    """Seat one word bucket's dishes in the parent, given the tables of all restaurants; replies to buckets, and all of it under STATE."""
    single = expand(row.single)
    at = [expand_sorted(x) for x in row.at]
    tables = [expand(x if first else sent[b]) for b, x in zip(row.ask, row.first, strict=True)]
    cu = single + np.bincount(np.concatenate(at), weights=np.concatenate(tables), minlength=len(single)).astype(np.int64)
    tu = (cu > 0).astype(np.int64) if first else seat(cu, np.full(len(cu), totals.base), totals.d0, log_stirling(totals.d0), np.random.default_rng([*seed, row.wb, 1]))
    rows = [(b, row.wb, squeeze(cu[r]), squeeze(tu[r]), 0.0, 0.0) for b, r in zip(row.ask, at, strict=True) if len(r)]
    return pd.DataFrame([*rows, (STATE, row.wb, squeeze(cu), squeeze(tu), float(cu.sum()), float(tu.sum()))], columns=["bucket", "wb", "cu", "tu", "customers", "tables"])


def first_dishes(parent: DataFrame, totals: Totals) -> DataFrame:
    """Every pair at one table, and every word at one of the parent's."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for row in f.itertuples():
                yield dishes(row, {}, totals, [], True)

    return parent.mapInPandas(run, _DISHES)


def next_dishes(parent: DataFrame, seated: DataFrame, totals: Totals, seed: list[int]) -> DataFrame:
    def run(state: pd.DataFrame, sent: pd.DataFrame) -> pd.DataFrame:
        return dishes(next(state.itertuples()), dict(zip(sent["bucket"], sent["t"], strict=True)), totals, seed, False) if len(state) else pd.DataFrame([], columns=["bucket", "wb", "cu", "tu", "customers", "tables"])

    return parent.groupBy("wb").cogroup(seated.where("wb >= 0").groupBy("wb")).applyInPandas(run, _DISHES)


def next_tables(buckets: DataFrame, parent: DataFrame, seated: DataFrame | None, totals: Totals, heavy: dict[int, float], n_words: int, seed: list[int]) -> DataFrame:
    """One sweep over the context restaurants: ``bucket, wb, t``, the tables of each word for the parent.

    A row with ``wb`` TABLES holds the tables of each pair seen twice or more, one with HEAVY those of the contexts of ``heavy``, whose restaurants
    are spread over buckets and whose tables as they stood are given there.
    """
    split = np.array(sorted(heavy), np.int64)

    def run(f: pd.DataFrame, got: pd.DataFrame) -> pd.DataFrame:
        row = next(f.itertuples())
        c, us, sizes, multi = expand(row.c), expand_sorted(row.us), expand(row.sizes), expand(row.multi)
        u = np.repeat(np.arange(len(us)), sizes)
        several = c > 1
        before = got[got["wb"] == TABLES]
        t = np.ones(int(several.sum()), np.int64) if not len(before) else expand(before["t"].iloc[0])
        single = np.bincount(u[c == 1], minlength=len(us))
        tables = (single + np.bincount(u[several], weights=t, minlength=len(us))).astype(float)
        mine = np.isin(us, split)
        tables[mine] = [heavy[x] for x in us[mine].tolist()]
        from_parent = got[got["wb"] >= 0].sort_values("wb")
        out = []
        if len(t):
            cu, tu = (np.concatenate([expand(x) for x in from_parent[n]]) for n in ("cu", "tu"))
            p1 = totals.parent(cu, tu)
            t = seat(c[several], (totals.theta1 + totals.d1 * tables[u[several]]) * p1[multi], totals.d1, log_stirling(totals.d1), np.random.default_rng([*seed, int(row.bucket), 0]))
            of_word = np.bincount(multi, weights=t, minlength=len(cu))
            wb = expand(row.words, "<u8").astype(np.int64) % n_words
            cuts = np.r_[group_starts(wb), len(wb)]
            out = [(row.bucket, int(wb[a]), squeeze(of_word[a:b])) for a, b in zip(cuts, cuts[1:], strict=False)]
        silent = set(row.wb) - {w for _, w, _ in out}
        out += [(row.bucket, w, squeeze(np.zeros(0))) for w in silent]
        out.append((row.bucket, TABLES, squeeze(t)))
        if mine.any():
            now = single + np.bincount(u[several], weights=t, minlength=len(us))
            out.append((row.bucket, HEAVY, squeeze(now[mine]), squeeze_sorted(us[mine])))
        return pd.DataFrame([(*r, None)[:4] for r in out], columns=["bucket", "wb", "t", "us"])

    got = parent.where(f"bucket <> {STATE}").select("bucket", "wb", "cu", "tu", F.lit(None).cast("binary").alias("t"))
    if seated is not None:
        got = got.union(seated.where(f"wb = {TABLES}").select("bucket", "wb", F.lit(None).cast("binary"), F.lit(None).cast("binary"), "t"))
    return buckets.select("bucket", "us", "sizes", "c", "words", "multi", "wb").groupBy("bucket").cogroup(got.groupBy("bucket")).applyInPandas(run, "bucket int, wb int, t binary, us binary")


def heavy_tables(seated: DataFrame) -> dict[int, float]:
    """Tables of the split contexts over all buckets; at most PARTS of them reach the driver."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for row in f.itertuples():
                yield pd.DataFrame({"u": expand_sorted(row.us), "t": expand(row.t)})

    got = seated.where(f"wb = {HEAVY}").mapInPandas(run, "u long, t long").groupBy("u").agg(F.sum("t").alias("t")).collect()
    return {r["u"]: float(r["t"]) for r in got}


def heavy_contexts(replies: DataFrame, n_words: int, cap: int) -> list[int]:
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for row in f.itertuples():
                yield pd.DataFrame({"u": np.flatnonzero(expand(row.n) >= cap) * n_words + row.wb})

    return [r["u"] for r in replies.where(f"chunk = {STATE}").mapInPandas(run, "u long").collect()]


def first_heavy(buckets: DataFrame, contexts: list[int]) -> dict[int, float]:
    """Pairs of each split context, which is as many tables at first."""
    split = np.array(sorted(contexts), np.int64)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for row in f.itertuples():
                us, sizes = expand_sorted(row.us), expand(row.sizes)
                seen = np.bincount(np.repeat(np.arange(len(us)), sizes), weights=expand(row.c) > 0, minlength=len(us))
                mine = np.isin(us, split)
                yield pd.DataFrame({"u": us[mine], "t": seen[mine].astype(np.int64)})

    if not contexts:
        return {}
    got = buckets.select("us", "sizes", "c").mapInPandas(run, "u long, t long").groupBy("u").agg(F.sum("t").alias("t")).collect()
    return {r["u"]: float(r["t"]) for r in got}


def pair_answers(buckets: DataFrame, kept: list[tuple[DataFrame, dict[int, float]]]) -> DataFrame:
    """To each chunk: counts and mean tables of its pairs, and mean tables of its contexts: ``chunk, bucket, c, t, tables``."""
    heavy: dict[int, float] = {}
    for _, h in kept:
        for u, t in h.items():
            heavy[u] = heavy.get(u, 0.0) + t
    n_kept = len(kept)
    split = np.array(sorted(heavy), np.int64)

    def run(f: pd.DataFrame, got: pd.DataFrame) -> pd.DataFrame:
        row = next(f.itertuples())
        c, us = expand(row.c), expand_sorted(row.us)
        t = (c > 0) * n_kept
        t[c > 1] = sum((expand(x) for x in got["t"]), np.zeros(int((c > 1).sum()), np.int64))
        tables = np.bincount(np.repeat(np.arange(len(us)), expand(row.sizes)), weights=t, minlength=len(us)).astype(np.int64)
        mine = np.isin(us, split)
        tables[mine] = [heavy[x] for x in us[mine].tolist()]
        out = []
        for chunk, places, at_u in zip(row.chunks, row.places, row.at_u, strict=True):
            at = expand_sorted(places)
            out.append((chunk, row.bucket, squeeze(c[at]), squeeze(t[at]), squeeze(tables[expand_sorted(at_u)], "<i8")))
        return pd.DataFrame(out, columns=["chunk", "bucket", "c", "t", "tables"])

    given = kept[0][0].where(f"wb = {TABLES}").select("bucket", "t")
    for seated, _ in kept[1:]:
        given = given.union(seated.where(f"wb = {TABLES}").select("bucket", "t"))
    own = buckets.select("bucket", "us", "sizes", "c", "chunks", "places", "at_u")
    return own.groupBy("bucket").cogroup(given.groupBy("bucket")).applyInPandas(run, "chunk long, bucket int, c binary, t binary, tables binary")


def word_answers(replies: DataFrame, kept: list[tuple[DataFrame, Totals]]) -> DataFrame:
    """To each chunk: the mean parent probability of its words: ``chunk, wb, p``."""
    totals = [t for _, t in kept]

    def run(f: pd.DataFrame, got: pd.DataFrame) -> pd.DataFrame:
        sets = {int(k): (expand(cu), expand(tu)) for k, cu, tu in zip(got["sweep"], got["cu"], got["tu"], strict=True)}
        size = 1 + max((int(expand(r).max(initial=0)) for r in f["rank"]), default=0)
        p = np.zeros(size)
        for k, total in enumerate(totals):
            cu, tu = (np.pad(x, (0, max(0, size - len(x))))[:size] for x in sets.get(k, (np.zeros(0), np.zeros(0))))
            p += total.parent(cu, tu) / len(totals)
        return pd.DataFrame([(c, w, squeeze(p[expand(r)], "<f4")) for c, w, r in zip(f["chunk"], f["wb"], f["rank"], strict=True)], columns=["chunk", "wb", "p"])

    given = None
    for k, (d, _) in enumerate(kept):
        one = d.where(f"bucket = {STATE}").select("wb", F.lit(k).alias("sweep"), "cu", "tu")
        given = one if given is None else given.union(one)
    return replies.where(f"chunk <> {STATE}").groupBy("wb").cogroup(given.groupBy("wb")).applyInPandas(run, "chunk long, wb int, p binary")


SCORES = "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score_texts(docs: DataFrame, learn: Column | None = None, sweeps: int = 3, burn: int = 1, seed: int = 5, chunk_bytes: int = 8_000_000) -> DataFrame:
    """Score every text with a model learned from all rows for which ``learn`` holds.

    Returns ``doc_id, n_tokens, n_known, train_tokens, base_score, score`` for each row. Words are split at
    ASCII blanks with A-Z lower-cased and followed by one end token; null and blank texts are that token
    alone. ``score`` is the log10 probability under seatings averaged over the sweeps after ``burn``: the means of a pair's own part, of its
    context's weight for the parent and of the parent's probability; ``base_score`` is the smoothed unigram. Counts come from
    every learned row; with none, all tokens are unknown. Rows with a null or repeated id are scored like any other; an empty
    table gives no rows.

    A sweep seats the dishes of each restaurant anew by Gibbs sampling given all other restaurants as they stood after the sweep
    before. Contexts with a large share of all tokens are split over buckets by the word that follows.
    """
    spark = docs.sparkSession
    chunks = materialize(chunk_table(docs, F.lit(True) if learn is None else learn, chunk_bytes), "chunks")
    n_chunks = chunks.count()
    if not n_chunks:
        return spark.createDataFrame([], SCORES)
    n_buckets, n_words = max(16, n_chunks), max(8, n_chunks // 2)
    replies = materialize(vocabulary(chunks, n_words), "vocabulary")

    def word_totals(row) -> np.ndarray:
        n = expand(row.n)
        return np.array([n.sum(), (n > 0).sum(), 0, 0])

    n, v, _, _ = summed(replies.where(f"chunk = {STATE}"), word_totals, 4)
    cap = max(1_000, int(n) // min(2 * n_buckets, PARTS // 2) + 1)
    buckets = materialize(gather(chunks, replies.where(f"chunk <> {STATE}"), n_words, n_buckets, cap), "buckets")
    parent = materialize(parents(buckets), "parents")

    def pair_totals(row) -> np.ndarray:
        c = expand(row.c)
        return np.array([(c == 1).sum(), (c == 2).sum()])

    discount = lambda a, b: float(np.clip(a / (a + 2 * b) if a + b else 0.5, 0.1, 0.95))
    d1 = discount(*summed(buckets.select("c"), pair_totals, 2))
    start = Totals(int(v), int(n), d1, 0.5)
    made = materialize(first_dishes(parent, start), "dishes")

    def dish_totals(row) -> np.ndarray:
        cu = expand(row.cu)
        return np.array([row.customers, row.tables, (cu == 1).sum(), (cu == 2).sum()])

    def settled(d: DataFrame) -> Totals:
        nonlocal start
        got = summed(d.where(f"bucket = {STATE}"), dish_totals, 4)
        if not start.customers:
            start = Totals(int(v), int(n), d1, discount(got[2], got[3]))
        return Totals(int(v), int(n), d1, start.d0, customers=got[0], tables=got[1])

    totals = settled(made)
    heavy = first_heavy(buckets, heavy_contexts(replies, n_words, cap))
    start.customers = totals.customers
    seated, kept_dishes, kept_tables = None, [], []
    for s in range(1, sweeps + 1):
        last, gone = seated, made
        seated = materialize(next_tables(buckets, made, seated, totals, heavy, n_words, [seed, s]), "tables")
        heavy = heavy_tables(seated) if heavy else {}
        made = materialize(next_dishes(parent, seated, totals, [seed, s]), "dishes")
        totals = settled(made)
        if s > burn:
            kept_tables.append((seated, heavy))
            kept_dishes.append((made, totals))
        discarded = [x for x in (last if s - 1 <= burn else None, gone if s - 1 <= burn else None) if x is not None]
        for x in discarded:
            discard(x)
    words = word_answers(replies, kept_dishes)
    pairs = pair_answers(buckets, kept_tables)
    theta, k = totals.theta1, len(kept_tables)
    none = lambda t: F.lit(None).cast(t)
    answers = replies.where(f"chunk <> {STATE}").select("chunk", F.lit(0).alias("kind"), "wb", none("int").alias("bucket"), "rank", "n", none("binary").alias("p"), none("binary").alias("c"), none("binary").alias("t"), none("binary").alias("tables"))
    answers = answers.union(words.select("chunk", F.lit(1), "wb", none("int"), none("binary"), none("binary"), "p", none("binary"), none("binary"), none("binary")))
    answers = answers.union(pairs.select("chunk", F.lit(2), none("int"), "bucket", none("binary"), none("binary"), none("binary"), "c", "t", "tables"))
    n, v = int(n), int(v)

    def run(chunk: pd.DataFrame, got: pd.DataFrame) -> pd.DataFrame:
        row = next(chunk.itertuples())
        p = Numbered.of(row, got[got["kind"] == 0], n_words, n_buckets, cap)
        p1 = np.concatenate([expand(x, "<f4") for x in got[got["kind"] == 1].sort_values("wb")["p"]]).astype(float)
        of_pairs = got[got["kind"] == 2].sort_values("bucket")
        c, t, tables = (np.concatenate([expand(x, d) for x in of_pairs[name]]) for name, d in (("c", "<u4"), ("t", "<u4"), ("tables", "<i8")))
        at = group_starts(p.u + p.bucket * len(p.n))
        of_u = np.repeat(tables, np.diff(at, append=len(p.u)))
        prob = (np.maximum(c - d1 * t / k, 0) + (theta + d1 * of_u / k) * p1[p.w]) / (theta + p.n[p.u])
        known = p.n[p.chunk.word]
        size = len(row.doc_ids)
        total = lambda x: np.bincount(p.chunk.doc, weights=x, minlength=size)
        return pd.DataFrame({
            "doc_id": pd.array(list(row.doc_ids), dtype="Int64"), "n_tokens": np.bincount(p.chunk.doc, minlength=size), "n_known": total(known > 0).astype(np.int64),
            "train_tokens": n, "base_score": total(np.log10((known + 0.1) / (n + 0.1 * (v + 1)))), "score": total(np.log10(prob)[p.token]),
        })

    return chunks.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInPandas(run, SCORES)


def held_out(col: str = "doc_id") -> Column:
    """crc32 of the id as text is a multiple of 10; a null id is not held out."""
    return F.coalesce(F.crc32(F.col(col).cast("string").cast("binary")) % 10 == 0, F.lit(False))


def op5_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_texts(docs, ~held_out()).select("doc_id", held_out().alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
