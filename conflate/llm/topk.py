"""Exact top-k inner products by dual-tree search over cover trees."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.llm.text import table
from conflate.plans.materialize import materialize

LEAF = 64
SHARD_ROWS = 16_384
QUERY_BLOCK = 65_536
_SLACK = 1e-12


@dataclass
class CoverTree:
    """Nodes over a reordered set of points; a node covers rows ``lo..hi`` within ``radius`` of its centre row.

    Children of a node are centred on points more than half their parent's radius apart, and every point
    joins its nearest centre. Centres are added, farthest point first, until every point lies within half
    the radius or a node has twice as many children as it has leaves' worth of points.
    """

    points: np.ndarray  # float64, in tree order
    order: np.ndarray  # original row of each point
    centre: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    radius: np.ndarray
    norm: np.ndarray  # of the centre
    children: list[list[int]]
    whole: np.ndarray  # integers, in tree order

    @classmethod
    def build(cls, whole: np.ndarray, leaf: int = LEAF) -> CoverTree:
        points = whole.astype(np.float64)
        order = np.arange(len(points))
        centre, los, his, radius, children = [], [], [], [], []

        def add(lo: int, hi: int, c: int) -> int:
            centre.append(c)
            los.append(lo)
            his.append(hi)
            radius.append(float(np.sqrt(((points[order[lo:hi]] - points[c]) ** 2).sum(axis=1).max())))
            children.append([])
            return len(centre) - 1

        stack = [add(0, len(points), 0)] if len(points) else []
        while stack:
            node = stack.pop()
            lo, hi, r = los[node], his[node], radius[node] / 2
            if hi - lo <= leaf or radius[node] == 0:
                continue
            mine = order[lo:hi].copy()
            own = np.full(len(mine), -1)
            gap = np.full(len(mine), np.inf)
            heads: list[int] = []
            at = int(np.nonzero(mine == centre[node])[0][0]) if (mine == centre[node]).any() else 0
            while True:
                d = np.sqrt(((points[mine] - points[mine[at]]) ** 2).sum(axis=1))
                nearer = d < gap
                gap[nearer], own[nearer] = d[nearer], len(heads)
                heads.append(int(mine[at]))
                if gap.max() <= r or len(heads) >= max(2, len(mine) // leaf * 2):
                    break
                at = int(gap.argmax())
            by = np.argsort(own, kind="stable")
            order[lo:hi] = mine[by]
            ends = lo + np.cumsum(np.bincount(own, minlength=len(heads)))
            start = lo
            for k, end in enumerate(ends.tolist()):
                if end > start:
                    child = add(start, end, heads[k])
                    children[node].append(child)
                    stack.append(child)
                start = end
        c = np.array(centre, dtype=np.int64)
        norm = np.sqrt((points[c] ** 2).sum(axis=1)) if len(c) else np.zeros(0)
        return cls(points[order], order, points[c] if len(c) else points, np.array(los), np.array(his), np.array(radius), norm, children, whole[order])


class TopK:
    """Best k (score, id) of each query so far; ties go to the smaller id."""

    def __init__(self, ids: np.ndarray, k: int) -> None:
        self.ids, self.k = ids, k
        self.score = np.full((len(ids), k), np.iinfo(np.int64).min, dtype=np.int64)
        self.found = np.full((len(ids), k), np.iinfo(np.int64).max, dtype=np.int64)
        self.worst = np.full(len(ids), -np.inf)

    def offer(self, lo: int, hi: int, scores: np.ndarray, ids: np.ndarray) -> None:
        """Candidates ``ids`` with ``scores`` (queries lo..hi x candidates)."""
        take = (scores >= self.worst[lo:hi, None]) & (ids[None, :] != self.ids[lo:hi, None])
        for q in np.nonzero(take.any(axis=1))[0].tolist():
            c = np.nonzero(take[q])[0]
            s = np.concatenate([self.score[lo + q], scores[q, c]])
            i = np.concatenate([self.found[lo + q], ids[c]])
            best = np.lexsort((i, -s.astype(object) if s.min() == np.iinfo(np.int64).min else -s))[: self.k]
            self.score[lo + q], self.found[lo + q] = s[best], i[best]
            if self.found[lo + q, -1] != np.iinfo(np.int64).max:
                self.worst[lo + q] = np.nextafter(float(s[best[-1]]), -np.inf)


def inner_products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact inner products of integer rows: in 64 bits, or where those do not do in Python's integers, held to what a long can hold."""
    if _reach(a, b) < 2**62:
        return a @ b.T
    top = np.iinfo(np.int64)
    return np.clip(a.astype(object) @ b.T.astype(object), top.min + 1, top.max).astype(np.int64)


def _reach(a: np.ndarray, b: np.ndarray) -> float:
    return float(np.abs(a.astype(float)).max(initial=0)) * float(np.abs(b.astype(float)).max(initial=0)) * a.shape[1]


def search(queries: CoverTree, data: CoverTree, data_ids: list[np.ndarray], top: TopK) -> int:
    """Offer every candidate that can still matter; returns the number of leaf pairs compared.

    For a query node and a data node with centres c, d and radii r, s no inner product exceeds
    ``c.d + |c| s + |d| r + r s``. The pair is dropped when that is below the worst k-th score in the query node.
    """
    if not len(queries.lo) or not len(data.lo):
        return 0
    compared, small = 0, _reach(queries.whole, data.whole) < 2**53  # sums are exact in floating point
    stack = [(0, 0, np.inf)]
    while stack:
        q, d, bound = stack.pop()
        lo, hi = queries.lo[q], queries.hi[q]
        if bound < top.worst[lo:hi].min():
            continue
        q_leaf, d_leaf = not queries.children[q], not data.children[d]
        if q_leaf and d_leaf:
            compared += 1
            a, b = data.lo[d], data.hi[d]
            scores = np.rint(queries.points[lo:hi] @ data.points[a:b].T).astype(np.int64) if small else inner_products(queries.whole[lo:hi], data.whole[a:b])
            ids = data_ids[d]
            top.offer(lo, hi, np.repeat(scores, ids[1], axis=1) if ids[1] is not None else scores, ids[0])
            continue
        split_q = not q_leaf and (d_leaf or queries.radius[q] > data.radius[d])
        qs = np.array(queries.children[q] if split_q else [q])
        ds = np.array([d] if split_q else data.children[d])
        dot = queries.centre[qs] @ data.centre[ds].T
        qn, qr, dn, dr = queries.norm[qs][:, None], queries.radius[qs][:, None], data.norm[ds], data.radius[ds]
        bounds = (dot + qn * dr + qr * dn + qr * dr + _SLACK * (qn + qr) * (dn + dr) + 1e-6).ravel()
        for x in np.argsort(bounds).tolist():  # the most promising pair is taken next
            stack.append((int(qs[x // len(ds)]), int(ds[x % len(ds)]), float(bounds[x])))
    return compared


def _distinct(vectors: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Distinct vectors, each with its k + 1 smallest ids: of equal scores only those can be among a query's best k."""
    order = np.lexsort((ids, *vectors.T[::-1]))
    v, i = vectors[order], ids[order]
    new = np.r_[True, (v[1:] != v[:-1]).any(axis=1)] if len(v) else np.zeros(0, bool)
    at = np.nonzero(new)[0]
    return v[at], [i[a : min(b, a + k + 1)] for a, b in zip(at, np.r_[at[1:], len(v)], strict=True)]


def integer_vectors(rows: DataFrame, id_col: str = "vec_id", col: str = "embedding", scale: int = 1024) -> DataFrame:
    """``vec_id, v``: floor(scale * x) of every component as long; vectors null or with null or non-finite components are left out."""
    v = F.transform(F.col(col), lambda x: F.floor(x.cast("double") * scale))
    fine = F.col(col).isNotNull() & F.forall(F.col(col), lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return rows.where(fine & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"))


def _matrix(series: pd.Series) -> np.ndarray:
    return np.stack(list(series)).astype(np.int64)


def top_k(rows: DataFrame, is_query: Column, k: int = 10, block: int = QUERY_BLOCK, shard: int = SHARD_ROWS) -> DataFrame:
    """``query_id, rank, vec_id, score`` of the k highest integer inner products of each query, ties to the smaller id.

    Queries are taken in blocks of at most about ``block`` rows, a bounded broadcast; the data is never
    shuffled: each task grows a cover tree over every ``shard`` rows it reads and searches it together
    with the block's own tree, carrying each query's worst kept score from tree to tree. Only the
    tasks' best k meet in a shuffle. Vectors are compared with those of their own length. A query's own id never answers it; of query rows
    that repeat an id the one of the smallest vector asks. Vectors that are null or empty, or hold null or non-finite components, take no
    part. Scores that a long cannot hold are held to its range. An empty table gives no rows.
    """
    spark = rows.sparkSession
    vectors = materialize(integer_vectors(rows).withColumn("q", is_query), "vectors")
    queries = vectors.where("q")
    n = queries.count()
    n_blocks = max(1, -(-n // block))
    found = None
    for b in range(n_blocks):
        part = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)) == b) if n_blocks > 1 else queries
        got = part.groupBy("vec_id").agg(F.min("v").alias("v")).toPandas().sort_values("vec_id")
        by_dim = {d: g for d, g in got.groupby(got["v"].map(len))} if len(got) else {}
        sent = spark.sparkContext.broadcast({d: (g["vec_id"].to_numpy(), _matrix(g["v"])) for d, g in by_dim.items() if d})

        def run(frames: Iterator[pd.DataFrame], sent=sent) -> Iterator[pd.DataFrame]:
            state = {}
            for d, (ids, m) in sent.value.items():
                tree = CoverTree.build(m, leaf=16)
                state[d] = (tree, TopK(ids[tree.order], k))

            def flush(held: list[pd.DataFrame]) -> None:
                f = pd.concat(held, ignore_index=True)
                for d, g in f.groupby(f["v"].map(len)):
                    if d in state:
                        v, ids = _distinct(_matrix(g["v"]), g["vec_id"].to_numpy(), k)
                        tree = CoverTree.build(v)
                        mine = [ids[o] for o in tree.order]
                        of = [(np.concatenate(mine[a:b]), np.array([len(x) for x in mine[a:b]])) if not c else (None, None) for a, b, c in zip(tree.lo, tree.hi, tree.children, strict=True)]
                        search(state[d][0], tree, of, state[d][1])

            held, size = [], 0
            for f in frames:
                for at in range(0, len(f), shard):
                    held.append(f.iloc[at : at + shard])
                    size += len(held[-1])
                    if size >= shard:
                        flush(held)
                        held, size = [], 0
            if held:
                flush(held)
            for _, top in state.values():
                q, r = np.nonzero(top.found != np.iinfo(np.int64).max)
                yield pd.DataFrame({"query_id": top.ids[q], "vec_id": top.found[q, r], "score": top.score[q, r]})

        one = vectors.select("vec_id", "v").mapInPandas(run, "query_id long, vec_id long, score long")
        one = materialize(one, "found") if n_blocks > 1 else one
        found = one if found is None else found.union(one)
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op6_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


OP6_SQL = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)::bigint) as v
  from embeddings
  where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
), s as (
  select q.vec_id as query_id, d.vec_id as vec_id,
         list_sum(list_transform(list_zip(q.v, d.v), lambda p: p[1] * p[2]))::bigint as score
  from v q join v d on q.vec_id <> d.vec_id where q.vec_id % 100 = 0
), r as (
  select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as int) as rank, vec_id, score from s
)
select query_id, rank, vec_id, score from r where rank <= 10
"""
