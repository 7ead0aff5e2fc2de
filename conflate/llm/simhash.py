"""SimHash near-duplicates: exact tiled comparison of fingerprints by exclusive-or and bit counts."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import table, words_of
from conflate.operators.components import connected_components
from conflate.plans.materialize import batches_of, discard, materialize

TILE_ROWS = 1_000_000
SHORT = 64  # distinct shingles of a text up to which candidates are found exactly
SET_ROWS = 512  # texts of a group that are compared by their shingle sets at once
SET_TILES = 12
SET_GRAMS = 4_000_000  # shingles in a tile of sets
ORDER_TEXTS, ORDER_GRAMS = 20_000, 200_000  # texts that shingles are counted in, and counts kept, to put rare shingles first
TEXT_ROWS = 1000  # texts that are sent to Python at once
ORDER_SLICES, ORDER_BATCH = 64, 500_000  # rows that a task's counts are packed into, and shingles it counts at a time
LARGE = 4096  # holders of a first shingle up to which their fingerprints meet in the shingle's task


def shingle_hashes(words: list[bytes], width: int, seed: int = 42) -> np.ndarray:
    """XXH64 of each run of ``width`` words joined by a blank, repeats included; fewer words: one run of all; none: no run."""
    n = len(words)
    if n == 0:
        return np.zeros(0, dtype=np.uint64)
    joined = b" ".join(words)
    if n <= width:
        return np.array([xxhash.xxh64_intdigest(joined, seed)], dtype=np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=n) + 1) - 1
    begins = [0, *(ends[: n - width] + 1).tolist()]
    h = xxhash.xxh64_intdigest
    return np.fromiter((h(joined[a:b], seed) for a, b in zip(begins, ends[width - 1 :].tolist(), strict=True)), dtype=np.uint64, count=n - width + 1)


def majority_bits(hashes: np.ndarray) -> int:
    """The 64-bit word whose bits are set in over half of the hashes; zero for none."""
    if len(hashes) == 0:
        return 0
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    bits = np.packbits(ones * 2 > len(hashes))
    return int.from_bytes(bits.tobytes(), "big")


def _remix(h: np.ndarray, k: int) -> np.ndarray:
    """A second independent word of a hash (a 64-bit finaliser), so texts are hashed once however wide the fingerprint."""
    with np.errstate(over="ignore"):
        x = h + np.uint64(0x9E3779B97F4A7C15) * np.uint64(k)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def first_grams(h: np.ndarray, grams: np.ndarray, counts: np.ndarray, least: float) -> np.ndarray:
    """The first of a text's distinct shingles, so many that any two texts of a similarity of ``least`` share one.

    The order is by the counts of ``grams`` (sorted), shingles that are not among them first; any one order loses no pair.
    """
    seen = np.zeros(len(h), np.int64)
    if len(grams):
        at = np.minimum(np.searchsorted(grams, h), len(grams) - 1)
        seen = np.where(grams[at] == h, counts[at], 0)
    return h[np.lexsort((h, seen))][: len(h) - math.ceil(least * len(h) - 1e-9) + 1]


def fingerprints(
    docs: DataFrame, width: int = 3, n_words: int = 1, carry: tuple[str, ...] = ("doc_id",), sets: bool = False, short: float = 0, least: float = 0.8,
    order: tuple[np.ndarray, np.ndarray] | None = None,
) -> DataFrame:
    """``carry`` columns plus ``f0..`` (signed 64-bit words of the fingerprint) of every text; map-only.

    ``f0`` has the bits set in over half of the shingles' XXH64. Further words vote over a
    mixed form of the same hashes. Null and blank texts have fingerprint zero. With ``sets`` a repeated shingle votes
    once, and there are also ``size``, the number of distinct shingles, and ``prefix``: of texts with up to ``short`` of them, the
    smallest hashes, so many that two texts of a similarity of ``least`` share one. With ``order``, frequent shingles and their counts,
    there is also ``firsts``, the ``first_grams`` of every text as bytes.
    """
    names = [f"f{k}" for k in range(n_words)]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            cols, size, prefix, firsts = {n: [] for n in names}, [], [], []
            for t in f["__text"]:
                h = shingle_hashes(words_of(t), width)
                if sets:
                    h = np.unique(h)
                    size.append(len(h))
                    some = len(h) - math.ceil(least * len(h) - 1e-9) + 1 if 0 < len(h) <= short else 0
                    prefix.append(h[:some].view(np.int64))
                    if order is not None:
                        firsts.append(first_grams(h.view(np.int64), *order, least).astype("<i8").tobytes())
                for k, n in enumerate(names):
                    cols[n].append(majority_bits(h if k == 0 else _remix(h, k)))
            out = f[list(carry)].copy()
            for n in names:
                out[n] = np.array(cols[n], dtype=np.uint64).view(np.int64)
            if sets:
                out["size"], out["prefix"] = size, prefix
                if order is not None:
                    out["firsts"] = firsts
            yield out

    given = docs.select(*carry, F.col("text").alias("__text"))
    schema = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry] + [f"{n} long" for n in names] + ["size int", "prefix array<long>"] * sets + ["firsts binary"] * (sets and order is not None))
    return given.mapInPandas(run, schema)


def tile_layout(counts: dict[int, int], tile_rows: int, least_tiles: int) -> tuple[dict[int, tuple[int, int]], list[tuple[int, int]]]:
    """Cut population-count classes into tiles.

    Returns the first tile and number of tiles of each class, and each tile's (low, high)
    population count; small neighbouring classes share a tile.
    """
    total = sum(counts.values())
    room = max(1, min(tile_rows, -(-total // least_tiles)))
    where: dict[int, tuple[int, int]] = {}
    spans: list[tuple[int, int]] = []
    filled = room + 1
    for p in sorted(counts):
        n = counts[p]
        if n > room:
            k = -(-n // room)
            where[p] = (len(spans), k)
            spans += [(p, p)] * k
            filled = room + 1
        elif filled + n <= room:
            where[p] = (len(spans) - 1, 1)
            spans[-1] = (spans[-1][0], p)
            filled += n
        else:
            where[p] = (len(spans), 1)
            spans.append((p, p))
            filled = n
    return where, spans


def tile_pairs(spans: list[tuple[int, int]], radius: int) -> list[tuple[int, int]]:
    """Pairs of tiles (each with itself too) whose population counts come within the radius."""
    return [
        (i, j) for i in range(len(spans)) for j in range(i, len(spans))
        if max(spans[i][0], spans[j][0]) - min(spans[i][1], spans[j][1]) <= radius
    ]


def compare_tiles(a: np.ndarray, b: np.ndarray, radius: int, same: bool, step: int = 512) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of rows of ``a`` and ``b`` (n x words, uint64) within ``radius`` bits, tile by tile.

    Rows are sorted by population count, so a block of ``a`` meets only the run of ``b``
    whose counts come within the radius. Of several words, one must differ in at most its even share
    of the radius, so pairs that fail this word by word are never compared in full.
    """
    pa, pb = np.bitwise_count(a).sum(axis=1, dtype=np.int64), np.bitwise_count(b).sum(axis=1, dtype=np.int64)
    oa, ob = np.argsort(pa, kind="stable"), np.argsort(pb, kind="stable")
    sa, sb, ca, cb = a[oa], b[ob], pa[oa], pb[ob]
    columns = [np.ascontiguousarray(c) for c in sb.T]
    part = radius // a.shape[1]
    for lo in range(0, len(sa), step):
        block, hi = sa[lo : lo + step], min(lo + step, len(sa))
        left = int(np.searchsorted(cb, ca[lo] - radius, "left"))
        right = int(np.searchsorted(cb, ca[hi - 1] + radius, "right"))
        if same:
            left = max(left, lo)
        for at in range(left, right, 2048):
            end = min(at + 2048, right)
            close = np.bitwise_count(block[:, 0, None] ^ columns[0][None, at:end]) <= part
            for k in range(1, len(columns)):
                close |= np.bitwise_count(block[:, k, None] ^ columns[k][None, at:end]) <= part
            i, j = np.nonzero(close)
            if len(i) and a.shape[1] > 1:
                near = np.bitwise_count(block[i] ^ sb[at + j]).sum(axis=1) <= radius
                i, j = i[near], j[near]
            i, j = oa[lo + i], ob[at + j]
            if same:
                keep = i != j
                i, j = i[keep], j[keep]
            if len(i):
                yield i, j


class _Forest:
    """Union-find over row numbers; the links that joined two trees are kept."""

    def __init__(self, n: int) -> None:
        self.up = np.arange(n)
        self.links: list[tuple[int, int]] = []

    def root(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def roots(self) -> np.ndarray:
        while True:
            top = self.up[self.up]
            if np.array_equal(top, self.up):
                return top
            self.up = top

    def apart(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        r = self.roots()
        return r[i] != r[j]

    def add(self, i: np.ndarray, j: np.ndarray) -> None:
        """Join the ends of many links; those inside one tree cost no loop."""
        for at in range(0, len(i), 4096):
            r, x, y = self.roots(), i[at : at + 4096], j[at : at + 4096]
            apart = r[x] != r[y]
            for p, q in zip(x[apart].tolist(), y[apart].tolist(), strict=True):
                a, b = self.root(p), self.root(q)
                if a != b:
                    self.up[max(a, b)] = min(a, b)
                    self.links.append((p, q))


def near_links(prints: DataFrame, radius: int, n_words: int = 1, tile_rows: int = TILE_ROWS, least_tiles: int = 16) -> DataFrame:
    """Links between rows of ``prints(node, f0.., pop)`` whose fingerprints differ in at most ``radius`` bits.

    Exact: rows are dealt into tiles by population count, and every tile pair that could
    hold a link is compared in full by one task. A row is sent once for each tile pair it takes part in:
    a fixed number of times until tiles reach ``tile_rows`` rows. A task returns only links that join two of
    its trees, which preserves components.
    """
    spark = prints.sparkSession
    names = [f"f{k}" for k in range(n_words)]
    counts = {r["pop"]: r["n"] for r in prints.groupBy("pop").agg(F.count("*").alias("n")).collect()}
    where, spans = tile_layout(counts, tile_rows, least_tiles)
    pairs = tile_pairs(spans, radius)
    of_tile: dict[int, list[int]] = {t: [] for t in range(len(spans))}
    for k, (i, j) in enumerate(pairs):
        of_tile[i].append(k)
        if j != i:
            of_tile[j].append(k)
    first = spark.createDataFrame([(p, t, n) for p, (t, n) in where.items()], "pop int, tile0 int, parts int")
    roles = spark.createDataFrame([(t, k, pairs[k][0] == t, pairs[k][0] == pairs[k][1]) for t, ks in of_tile.items() for k in ks], "tile int, pair int, is_left boolean, same boolean")
    dealt = (
        prints.join(F.broadcast(first), "pop")
        .withColumn("tile", F.col("tile0") + F.pmod(F.xxhash64(*names), F.col("parts")).cast("int"))
        .join(F.broadcast(roles), "tile").select("pair", "is_left", "same", "node", *names)
    )
    n_parts = max(1, len(pairs))

    def compare(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got = [f for f in frames if len(f)]
        if not got:
            return
        whole = pd.concat(got, ignore_index=True)
        for _, f in whole.groupby("pair", sort=False):
            yield from one_pair(f)

    def one_pair(f: pd.DataFrame) -> Iterator[pd.DataFrame]:
        left = f["is_left"].to_numpy()
        node = f["node"].to_numpy()
        bits = np.ascontiguousarray(f[names].to_numpy(dtype=np.int64)).view(np.uint64)
        same = bool(f["same"].iloc[0])
        ia, ib = (np.arange(len(f)),) * 2 if same else (np.nonzero(left)[0], np.nonzero(~left)[0])
        tree = _Forest(len(f))
        for i, j in compare_tiles(bits[ia], bits[ib], radius, same):
            tree.add(ia[i], ib[j])
        links = tree.links
        if links:
            x, y = np.array(links).T
            yield pd.DataFrame({"src": node[x], "dst": node[y]})

    kind = prints.schema["node"].dataType.simpleString()
    placed = dealt.repartition(n_parts, "pair")
    return placed.mapInPandas(compare, f"src {kind}, dst {kind}")


def links_among(e: np.ndarray, names: list[str], radius: int, large: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Links between holders of one ``gram`` within ``radius`` bits, two arrays of nodes, and the nodes in groups of over ``large`` holders, left to tiles.

    ``e`` has ``gram, node`` and the words of the fingerprint. Only links that join two trees are returned, which preserves components.
    """
    e = e[np.argsort(e["gram"], kind="stable")]
    size = np.diff(np.r_[np.flatnonzero(np.r_[True, e["gram"][1:] != e["gram"][:-1]]), len(e)])
    hot = np.unique(e["node"][np.repeat(size > large, size)])
    some = (size > 1) & (size <= large)
    e, size = e[np.repeat(some, size)], size[some]
    node, at = np.unique(e["node"], return_inverse=True)
    bits = np.stack([e[n] for n in names], axis=1)
    tree, ends = _Forest(len(node)), np.cumsum(size)
    end, i, d = np.repeat(ends, size), np.flatnonzero(np.repeat(size <= 64, size)), 1
    while len(i := i[i + d < end[i]]):
        near = i[np.bitwise_count(bits[i] ^ bits[i + d]).sum(axis=1) <= radius]
        tree.add(at[near], at[near + d])
        d += 1
    for b, n in zip((ends - size)[size > 64].tolist(), size[size > 64].tolist(), strict=True):
        of, part = at[b : b + n], bits[b : b + n]
        root = tree.roots()[of]
        if (root != root[0]).any():
            for x, y in compare_tiles(part, part, radius, True):
                tree.add(of[x], of[y])
    x, y = np.array(tree.links, np.int64).reshape(-1, 2).T
    return node[x], node[y], hot


def met_links(prints: DataFrame, radius: int, n_words: int, large: int) -> DataFrame:
    """Links between rows of ``prints(node, f0.., firsts)`` that share a first shingle and differ in at most ``radius`` bits.

    Returns ``src, dst, large``. Each text goes to its first shingles, packed by task, and meets their other holders, so the work grows with
    the texts and not with their pairs. Holders of a shingle that more than ``large`` texts have first are not compared but named, as ``src``
    of a row with ``large``: they are for ``near_links``. Shingles go by their slice and 32 bits more; where two clash, texts are compared in vain.
    """
    names = [f"f{k}" for k in range(n_words)]
    kind = np.dtype([("gram", "<u4"), ("node", "<i8"), *[(n, "<u8") for n in names]])
    total = prints.agg(F.sum(F.length("firsts"))).first()[0] or 0
    slices = max(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-total // (8 * ORDER_BATCH)))

    def deal(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got: list[pd.DataFrame] = []
        size = 0

        def pack() -> pd.DataFrame:
            f = pd.concat(got, ignore_index=True)
            grams = np.frombuffer(b"".join(f["firsts"]), "<u8")
            to = ((grams >> np.uint64(32)) % np.uint64(slices)).astype(np.int64)
            order = np.argsort(to, kind="stable")
            row = np.repeat(np.arange(len(f)), f["firsts"].map(len).to_numpy() // 8)[order]
            e = np.empty(len(order), kind)
            e["gram"] = (grams & np.uint64(0xFFFFFFFF))[order]
            for n in ("node", *names):
                e[n] = f[n].to_numpy(np.int64).view(kind[n])[row]
            k, starts = np.unique(to[order], return_index=True)
            return pd.DataFrame({"slice": k, "met": [x.tobytes() for x in np.split(e, starts[1:])]})

        for f in frames:
            got.append(f)
            size += int(f["firsts"].map(len).sum()) // 8
            if size > ORDER_BATCH:
                yield pack()
                got, size = [], 0
        if size:
            yield pack()

    def compare(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts: dict[int, list[bytes]] = {}
        for f in frames:
            for k, b in zip(f["slice"], f["met"], strict=True):
                parts.setdefault(k, []).append(b)
        for k in list(parts):
            src, dst, hot = links_among(np.frombuffer(b"".join(parts.pop(k)), kind), names, radius, large)
            yield pd.DataFrame({"src": np.r_[src, hot], "dst": np.r_[dst, hot], "large": np.arange(len(src) + len(hot)) >= len(src)})

    dealt = prints.select("node", *names, "firsts").mapInPandas(deal, "slice int, met binary")
    return dealt.repartition(slices, "slice").mapInPandas(compare, "src long, dst long, large boolean")


def simhash_components(docs: DataFrame, width: int = 3, radius: int = 2) -> DataFrame:
    """Fingerprint and component of every row.

    Returns ``doc_id, fingerprint, component_id``. Rows whose fingerprints differ in at most
    ``radius`` bits are linked; a component is all rows reachable, named by its smallest
    ``doc_id``. Null and blank texts have fingerprint zero and link like any other. Repeated
    rows share a fingerprint and hence a component; a null id belongs to its fingerprint's
    component. Comparison is between distinct fingerprints, so copies cost nothing.
    """
    prints = materialize(fingerprints(docs, width), "prints")
    distinct = materialize(
        prints.groupBy("f0").agg(F.min("doc_id").alias("least")).withColumn("node", F.col("f0")).withColumn("pop", F.bit_count("f0").cast("int")), "distinct",
    )
    links = near_links(distinct, radius)
    labels = connected_components(links)
    named = distinct.join(labels, "node", "left").select("f0", "least", F.coalesce("component", "node").alias("c"))
    least = named.groupBy("c").agg(F.min("least").alias("component_id"))
    by_print = named.join(least, "c").select("f0", "component_id")
    return prints.join(by_print, "f0").select("doc_id", F.lower(F.lpad(F.hex("f0"), 16, "0")).alias("fingerprint"), "component_id")


def overlaps(a: list[np.ndarray], b: list[np.ndarray], step: int = 4096) -> np.ndarray:
    """Number of common elements of each set of ``a`` with each of ``b``; sets are arrays of distinct hashes."""
    out = np.zeros((len(a), len(b)), np.float32)
    ta, tb = np.concatenate(a), np.concatenate(b)
    ra, rb = np.repeat(np.arange(len(a)), [len(x) for x in a]), np.repeat(np.arange(len(b)), [len(x) for x in b])
    both = np.intersect1d(ta, tb)
    ia, ib = np.searchsorted(both, ta), np.searchsorted(both, tb)
    if not len(both):
        return out
    ha, hb = both[np.minimum(ia, len(both) - 1)] == ta, both[np.minimum(ib, len(both) - 1)] == tb
    ia, ra, ib, rb = ia[ha], ra[ha], ib[hb], rb[hb]
    for lo in range(0, len(both), step):
        n = min(step, len(both) - lo)
        x, y = np.zeros((len(a), n), np.float32), np.zeros((len(b), n), np.float32)
        now = (ia >= lo) & (ia < lo + n)
        x[ra[now], ia[now] - lo] = 1
        now = (ib >= lo) & (ib < lo + n)
        y[rb[now], ib[now] - lo] = 1
        out += x @ y.T
    return out


def packed_counts(docs: DataFrame, width: int) -> DataFrame:
    """``slice, grams, counts``: in how many texts a task has seen each shingle, packed into ``ORDER_SLICES`` rows by the hash.

    A task counts before it sends, so there is no row for a shingle of a text, however many texts are alike.
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got: list[np.ndarray] = []
        size = 0

        def pack() -> pd.DataFrame:
            grams, counts = np.unique(np.concatenate(got), return_counts=True)
            ends = np.searchsorted(grams, (np.arange(1, ORDER_SLICES, dtype=np.uint64) << np.uint64(64 - (ORDER_SLICES - 1).bit_length())))
            parts = zip(np.split(grams, ends), np.split(counts, ends), strict=True)
            return pd.DataFrame([(k, g.astype("<u8").tobytes(), c.astype("<u4").tobytes()) for k, (g, c) in enumerate(parts) if len(g)], columns=["slice", "grams", "counts"])

        for f in frames:
            for t in f["text"]:
                got.append(np.unique(shingle_hashes(words_of(t), width)))
                size += len(got[-1])
                if size > ORDER_BATCH:
                    yield pack()
                    got, size = [], 0
        if size:
            yield pack()

    return docs.select("text").mapInPandas(run, "slice int, grams binary, counts binary")


def frequent_grams(packed: DataFrame, most: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of three texts or more of ``packed_counts``, sorted, with their counts; at most about ``most``, the most frequent of each slice."""
    each = -(-2 * (most or ORDER_GRAMS) // ORDER_SLICES)

    def add(f: pd.DataFrame) -> pd.DataFrame:
        g, c = (np.concatenate([np.frombuffer(x, kind) for x in f[name]]) for name, kind in (("grams", "<u8"), ("counts", "<u4")))
        grams, at = np.unique(g, return_inverse=True)
        counts = np.bincount(at, c).astype(np.int64)
        top = np.lexsort((grams, -counts))[:each]
        top = np.sort(top[counts[top] > 2])
        return pd.DataFrame({"grams": [grams[top].astype("<u8").tobytes()], "counts": [counts[top].astype("<u4").tobytes()]})

    rows = packed.groupBy("slice").applyInPandas(add, "grams binary, counts binary").collect()
    grams, counts = (np.concatenate([np.frombuffer(r[k], kind) for r in rows] or [np.zeros(0, kind)]) for k, kind in (("grams", "<u8"), ("counts", "<u4")))
    top = np.lexsort((grams, -counts.astype(np.int64)))[: most or ORDER_GRAMS]
    grams, counts = grams[top].astype(np.uint64).view(np.int64), counts[top].astype(np.int64)
    order = np.argsort(grams)
    return grams[order], counts[order]


def finer_groups(docs: DataFrame, groups: DataFrame, width: int, least: float) -> DataFrame:
    """``groups(node, component, size)`` with those over ``SET_ROWS`` texts cut into what their rarest shingles connect.

    Of two texts with a similarity of ``least`` or more each has so many shingles in common with the other that, in any one order of
    shingles, their first ones meet; so no such pair is cut apart, and texts that meet no other leave. The order is by counts in a sample
    of texts, shingles unknown to it first, and decides only how fine the cut is, not what is found: groups held together by a
    few frequent passages fall apart, and no longer grow with all the texts.
    """
    groups = materialize(groups, "groups")
    large = groups.groupBy("component").agg(F.count("*").alias("n")).where(F.col("n") > SET_ROWS).select("component")
    big = materialize(groups.join(F.broadcast(large), "component"), "large")
    n = big.count()
    if not n:
        discard(big)
        return groups

    some = big.where(F.pmod(F.xxhash64("node", F.lit(11)), F.lit(-(-n // ORDER_TEXTS))) == 0).select("node")
    grams, counts = frequent_grams(packed_counts(docs.select("node", "text").join(F.broadcast(some), "node"), width))

    def firsts(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = f[["node", "component"]].copy()
            out["first"] = [first_grams(np.unique(shingle_hashes(words_of(t), width)).view(np.int64), grams, counts, least) for t in f["text"]]
            yield out

    read = docs.select("node", "text").join(big, "node").select("node", "component", "text").mapInPandas(firsts, "node long, component long, first array<long>")
    starts = materialize(read.select("node", "component", F.explode("first").alias("gram")), "starts")
    met = starts.groupBy("component", "gram").agg(F.min("node").alias("dst"), F.max("node").alias("last")).where("dst <> last").drop("last")
    links = starts.join(met, ["component", "gram"]).where("node <> dst").select(F.col("node").alias("src"), "dst").distinct()
    cut = connected_components(links)
    discard(starts)
    cut = cut.union(cut.select(F.col("component").alias("node"), "component")).distinct()
    small = groups.join(F.broadcast(large), "component", "left_anti").select("node", "component", "size")
    return small.union(big.select("node", "size").join(cut, "node").select("node", "component", "size"))


def similar_links(docs: DataFrame, groups: DataFrame, width: int, least: float) -> DataFrame:
    """Links between texts of one group whose shingle sets have a Jaccard similarity of ``least`` or more.

    ``groups(node, component, size)`` holds candidates, with the number of their shingles. All pairs of a group are compared by
    their sets, and only pairs found similar join trees, so the links have the components of all similar pairs of
    the group. A group over ``SET_ROWS`` texts is cut into tiles, and each pair of tiles is compared by itself: as many as
    ``SET_TILES`` tiles at first, more once a tile would exceed what a task can hold.
    """
    spark = docs.sparkSession
    counts = groups.groupBy("component").agg(F.count("*").alias("n"), F.sum("size").alias("grams")).where("n > 1")
    cut = F.greatest(F.least(F.ceil(F.col("n") / SET_ROWS), F.lit(SET_TILES)), F.ceil(F.col("n") / (8 * SET_ROWS)), F.ceil(F.col("grams") / SET_GRAMS))
    placed = materialize(groups.join(counts.withColumn("parts", cut.cast("int")), "component").select("node", "component", "size", "parts"), "placed")
    moved = placed.agg(F.sum(F.col("size") * F.col("parts"))).first()[0] or 0
    n_parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-moved // (SET_GRAMS // 4)))

    def read(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = f[["node", "component", "parts"]].copy()
            out["grams"] = [np.unique(shingle_hashes(words_of(t), width)).astype("<u8").tobytes() for t in f["text"]]
            yield out

    texts = docs.select("node", "text").join(placed, "node").dropDuplicates(["node"]).select("node", "component", "parts", "text")
    sets = texts.mapInPandas(read, "node long, component long, parts int, grams binary")
    tile = F.pmod(F.xxhash64("node", F.lit(7)), F.col("parts")).cast("int")
    dealt = (
        sets.withColumn("tile", tile).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        .select("component", F.least("tile", "other").alias("lo"), F.greatest("tile", "other").alias("hi"), "tile", "node", "grams")
    )

    def compare(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got = [f for f in frames if len(f)]
        if not got:
            return
        src, dst = [], []
        for (_, lo, hi), f in pd.concat(got, ignore_index=True).groupby(["component", "lo", "hi"], sort=False):
            node, tile = f["node"].to_numpy(), f["tile"].to_numpy()
            grams = [np.frombuffer(x, dtype="<u8") for x in f["grams"]]
            left, right = np.nonzero(tile == lo)[0], np.nonzero(tile == hi)[0]
            if not len(left) or not len(right):
                continue
            sizes = np.array([len(x) for x in grams])
            tree = _Forest(len(f))
            for at in range(0, len(left), SET_ROWS):
                some = left[at : at + SET_ROWS]
                both = np.rint(overlaps([grams[i] for i in some], [grams[j] for j in right])).astype(np.int64)
                union = sizes[some][:, None] + sizes[right][None, :] - both
                i, j = np.nonzero(both >= least * np.maximum(1, union))
                i, j = some[i], right[j]
                tree.add(i[i != j], j[i != j])
            src += [node[i] for i, _ in tree.links]
            dst += [node[j] for _, j in tree.links]
        yield pd.DataFrame({"src": np.array(src, np.int64), "dst": np.array(dst, np.int64)})

    return dealt.repartition(n_parts, "component", "lo", "hi").mapInPandas(compare, "src long, dst long")


def drop_near_duplicates(docs: DataFrame, width: int = 5, least: float = 0.8, radius: int = 34, n_words: int = 2) -> DataFrame:
    """Keep one row of each group of near-duplicate texts, with all columns of ``docs``.

    Candidates are pairs whose ``n_words`` x 64-bit fingerprints over distinct ``width``-word shingles differ in
    at most ``radius`` bits, and, where one text has ``SHORT`` shingles or fewer, all pairs that share one of their smallest
    shingle hashes, which no pair of a similarity of ``least`` fails to do. Fingerprints are compared where two texts share one of their
    first shingles, rare ones first (``first_grams``), as all pairs of a similarity of ``least`` do (``met_links``); only texts with a first shingle
    that over ``LARGE`` texts have are compared all with all, in tiles. Counts in a sample of texts make the order; it decides which pairs meet in vain, not
    whether a similar pair meets. Candidates only form groups of texts that candidates connect, large
    ones are cut where no similar pair can be (``finer_groups``), and within a group all pairs are compared by their shingle sets, and those with a similarity of ``least`` or more are linked. So no
    pair that fails the check stands for another. Of each
    component the row with the smallest id stays. Texts that are equal fall
    together first; a null id sorts last.
    """
    cols = docs.columns
    names = [f"f{k}" for k in range(n_words)]
    keyed = docs.withColumn("node", F.xxhash64(F.coalesce(F.col("text"), F.lit(""))))
    with batches_of(docs.sparkSession, TEXT_ROWS):
        some = keyed.where(F.pmod(F.xxhash64("node", F.lit(11)), F.lit(max(1, -(-docs.count() // ORDER_TEXTS)))) == 0)
        order = frequent_grams(packed_counts(some, width))
        prints = materialize(fingerprints(keyed, width, n_words, ("node", "doc_id"), sets=True, short=SHORT / least, least=least, order=order), "prints")
        pop = sum((F.bit_count(n) for n in names), F.lit(0)).cast("int")
        texts = prints.groupBy("node").agg(*[F.first(n).alias(n) for n in (*names, "size", "prefix")], F.min("doc_id").alias("least")).withColumn("pop", pop)
        texts = materialize(texts, "texts")
        # Texts with one and the same fingerprint are one row in the tiles and join its group.
        lead = texts.groupBy(*names, "pop").agg(F.min("node").alias("node"))
        equal = texts.alias("t").join(lead.alias("l"), names).where("t.node <> l.node").select(F.col("t.node").alias("src"), F.col("l.node").alias("dst"))
        starts = texts.select("node", F.explode("prefix").alias("gram"))
        first = starts.groupBy("gram").agg(F.min("node").alias("dst"), F.count("*").alias("n")).where("n > 1")
        shared = starts.join(first, "gram").where("node <> dst").select(F.col("node").alias("src"), "dst").distinct()
        met = materialize(met_links(prints, radius, n_words, LARGE), "met")
        hot = texts.join(met.where("large").select(F.col("src").alias("node")).distinct(), "node").groupBy(*names, "pop").agg(F.min("node").alias("node"))
        near = met.where("not large").select("src", "dst").union(near_links(materialize(hot, "hot"), radius, n_words))
        reached = connected_components(materialize(near.union(equal).union(shared), "links"))
        groups = reached.union(reached.select(F.col("component").alias("node"), "component")).distinct()
        groups = finer_groups(keyed, groups.join(texts.select("node", "size"), "node").select("node", "component", "size"), width, least)
        labels = connected_components(similar_links(keyed, groups, width, least))
    order = F.struct(F.col("least").isNull().alias("no_id"), F.col("least"), F.col("node"))
    named = texts.join(labels, "node", "left").select("node", order.alias("o"), F.coalesce("component", "node").alias("c"))
    stays = named.groupBy("c").agg(F.min("o").alias("o")).select(F.col("o.node").alias("node"), F.col("o.least").alias("least"))
    w = Window.partitionBy("node").orderBy(F.col("doc_id").asc_nulls_last())
    left = keyed.join(stays.select("node"), "node", "left_semi")
    return left.withColumn("__rank", F.row_number().over(w)).where("__rank = 1").select(*cols)


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(table(spark, sf_dir, "documents"))
