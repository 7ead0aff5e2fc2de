"""Find the transformation that brings a map's points onto image points."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import around, cell
from conflate.operators import exam
from conflate.operators.prune import Pruners, point_condition, points_alike
from conflate.plans.materialize import materialize

ALPHA = 0.7
DELTA = 30_000
T_KEYS = ["map_id", "tx", "ty"]
TILE = 64  # cells of delta along the side of a tile of shifts


def to_ground(m: DataFrame) -> DataFrame:
    """Map points of known scale in ground millimetres from the map's corner, y up."""
    return m.withColumn("gx", F.floor(F.col("px") * F.col("mpp") / 1000).cast("long")).withColumn("gy", -F.floor(F.col("py") * F.col("mpp") / 1000).cast("long"))


def sizes(m: DataFrame) -> DataFrame:
    return m.groupBy("map_id").agg(F.count("*").alias("m_size"))


def shift_candidates(m: DataFrame, s: DataFrame, pruners: Pruners = Pruners()) -> DataFrame:
    """One shift for each (map point, image point) that the conditions allow: ``map_id, m_id, s_id, tx, ty``."""
    return F.broadcast(m).alias("m").join(s.alias("s"), point_condition(pruners)).select(
        "m.map_id", "m.m_id", "s.s_id", (F.col("s.x") - F.col("m.gx")).alias("tx"), (F.col("s.y") - F.col("m.gy")).alias("ty")
    )


def vote_cells(m: DataFrame, s: DataFrame, delta: int) -> DataFrame:
    """Votes for each cell of shifts: every (map point, image point) names the shift that joins them.

    One aggregation with map-side partial counts; a map point that votes twice in a cell only loosens the bound.
    """
    every = shift_candidates(m, s, Pruners(degree=False, bearings=False))
    return every.groupBy("map_id", cell("tx", delta).alias("cx"), cell("ty", delta).alias("cy")).agg(F.count("*").alias("voters"))


def vote(cands: DataFrame, m: DataFrame, s: DataFrame, alpha: float, delta: int) -> DataFrame:
    """Keep candidates that enough map points could vote for: a lossless filter ahead of the exam.

    If a candidate brings a map point within delta of an image point, the two name a shift within delta of it, which lies in
    one of the nine cells around the candidate's. The sum of these cells' votes is thus at least the number
    of points it matches, and candidates whose sum is below what the exam asks for cannot pass.
    """
    cells = vote_cells(m, s, delta)
    placed = cands.withColumn("cx", cell("tx", delta)).withColumn("cy", cell("ty", delta))
    wanted = placed.select("map_id", "cx", "cy").distinct().withColumn("o", F.explode(around()))
    wanted = wanted.select("map_id", F.col("cx").alias("x0"), F.col("cy").alias("y0"), (F.col("cx") + F.col("o.i")).alias("cx"), (F.col("cy") + F.col("o.j")).alias("cy"))
    full = wanted.join(cells, ["map_id", "cx", "cy"]).groupBy("map_id", F.col("x0").alias("cx"), F.col("y0").alias("cy")).agg(F.sum("voters").alias("voters"))
    full = full.join(F.broadcast(sizes(m)), "map_id").where(F.col("voters") * 1_000_000 >= F.col("m_size") * F.lit(round(alpha * 1_000_000)))
    return placed.join(full.select("map_id", "cx", "cy"), ["map_id", "cx", "cy"], "left_semi").drop("cx", "cy")


def rare_points(m: DataFrame, s: DataFrame, alpha: float, pruners: Pruners = Pruners()) -> DataFrame:
    """The map points with the fewest possible partners, one more than alpha lets a map miss: ``map_id, m_id``.

    An accepted shift matches one of them at least, so to start from these alone loses no place. Partners are counted by kind
    of point, not by pairs.
    """
    cols = ["degree", "mask", *(["label"] if pruners.label else [])]
    kinds = lambda p: p.groupBy(*cols).agg(F.count("*").alias("n"))
    fit = F.broadcast(kinds(m).drop("n")).alias("m").join(kinds(s).alias("s"), point_condition(pruners)).groupBy(*[F.col(f"m.{c}").alias(c) for c in cols]).agg(F.sum("s.n").alias("n"))
    each = m.join(fit, cols, "left").join(F.broadcast(sizes(m)), "map_id")
    r = F.row_number().over(Window.partitionBy("map_id").orderBy(F.coalesce("n", F.lit(0)), "m_id"))
    return each.withColumn("r", r).where(F.col("r") * 1_000_000 <= F.col("m_size") * (1_000_000 - round(alpha * 1_000_000)) + 1_000_000).select("map_id", "m_id")


def tile_candidates(m: DataFrame, s: DataFrame, alpha: float, delta: int, pruners: Pruners = Pruners(), origins: DataFrame | None = None) -> DataFrame:
    """Candidates that bring enough map points within delta of an image point, by tiles of the space of shifts: ``map_id, tx, ty``, each once.

    An image point goes to the tiles in which its shifts to any map's points can lie, a few however many maps there are, so what moves is the image points
    once and not their pairs with maps or map points; the maps (some 60 points each) go to the tasks by the driver. A tile's votes are counted in one small array, together with a border of one cell; candidates
    with votes enough are counted again by exact distances, which lie in the nine cells around them. Candidates start from the map points of
    ``origins(map_id, m_id)``, or from all.
    """
    m = m.withColumn("origin", F.lit(True)) if origins is None else m.join(origins.withColumn("o", F.lit(True)), ["map_id", "m_id"], "left").withColumn("origin", F.coalesce("o", F.lit(False))).drop("o")
    size = TILE * delta
    label = ["label"] if pruners.label else []
    cols = ["degree", "mask", *label]
    maps = [(map_id, {c: f[c].to_numpy() for c in f}) for map_id, f in m.select("map_id", "gx", "gy", "origin", *cols).toPandas().groupby("map_id")]
    sent = s.sparkSession.sparkContext.broadcast(maps)
    ends = {g: (min((int(f[g].min()) for _, f in maps), default=0), max((int(f[g].max()) for _, f in maps), default=0)) for g in ("gx", "gy")}
    reach = lambda c, g: F.explode(F.sequence(cell(F.col(c) - (ends[g][1] + delta), size), cell(F.col(c) - (ends[g][0] - delta), size)))
    placed = s.select("x", "y", *cols).withColumn("u", reach("x", "gx")).withColumn("v", reach("y", "gy"))
    # Dealt by number: next to their size, the work on these rows is large.
    dealt = placed.repartition(int(s.sparkSession.conf.get("spark.sql.shuffle.partitions")), "u", "v")
    points = dealt.groupBy("u", "v").agg(F.collect_list(F.struct("x", "y", *cols)).alias("s"))
    groups = points.select("u", "v", *[F.col(f"s.{c}").alias(f"s_{c}") for c in ("x", "y", *cols)])
    ppm = round(alpha * 1_000_000)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for r, (map_id, m) in product(f.itertuples(), sent.value):
                tx, ty = r.s_x[None, :] - m["gx"][:, None], r.s_y[None, :] - m["gy"][:, None]
                cx, cy = tx // delta - r.u * TILE + 1, ty // delta - r.v * TILE + 1
                near = (cx >= 0) & (cx <= TILE + 1) & (cy >= 0) & (cy <= TILE + 1)
                votes = np.bincount(cx[near] * (TILE + 2) + cy[near], minlength=(TILE + 2) ** 2).reshape(TILE + 2, TILE + 2)
                rows = votes[:-2] + votes[1:-1] + votes[2:]
                nine = rows[:, :-2] + rows[:, 1:-1] + rows[:, 2:]
                own = near & (cx >= 1) & (cx <= TILE) & (cy >= 1) & (cy <= TILE)
                a, b = np.nonzero(own & m["origin"].astype(bool)[:, None])
                enough = nine[cx[a, b] - 1, cy[a, b] - 1] * 1_000_000 >= len(m["gx"]) * ppm
                a, b = a[enough], b[enough]
                fit = points_alike(pruners, {c: m[c][a] for c in cols}, {c: getattr(r, f"s_{c}")[b] for c in cols})
                t = np.unique(np.stack([tx[a[fit], b[fit]], ty[a[fit], b[fit]]], axis=1), axis=0)
                if not len(t):
                    continue
                of = (cx * (TILE + 2) + cy)[near]
                order = np.argsort(of, kind="stable")
                who, px, py = np.nonzero(near)[0][order], tx[near][order], ty[near][order]
                starts = np.searchsorted(of[order], np.arange((TILE + 2) ** 2 + 1))
                home = (t[:, 0] // delta - r.u * TILE + 1) * (TILE + 2) + t[:, 1] // delta - r.v * TILE + 1
                seen = []
                for step in (i * (TILE + 2) + j for i in (-1, 0, 1) for j in (-1, 0, 1)):
                    first, n = starts[home + step], starts[home + step + 1] - starts[home + step]
                    k = np.repeat(np.arange(len(t)), n)
                    at = np.arange(len(k)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)
                    close = (px[at] - t[k, 0]) ** 2 + (py[at] - t[k, 1]) ** 2 <= delta * delta
                    seen.append(k[close] * len(m["gx"]) + who[at[close]])
                n_m = np.bincount(np.unique(np.concatenate(seen)) // len(m["gx"]), minlength=len(t))
                t = t[n_m * 1_000_000 >= len(m["gx"]) * ppm]
                if len(t):
                    yield pd.DataFrame({"map_id": map_id, "tx": t[:, 0], "ty": t[:, 1]})

    return groups.mapInPandas(run, "map_id int, tx long, ty long")


def with_scale(
    m: DataFrame, s: DataFrame, alpha: float = ALPHA, delta: int = DELTA, pruners: Pruners = Pruners(), prefilter: str | None = "tiles", count_mode: str = "one_to_one",
    order: str | None = None,
) -> DataFrame:
    """Accepted shifts of maps whose scale is known: ``map_id, tx, ty, n_m, n_s, sse, matched, m_size``.

    ``prefilter`` counts votes by tiles of shifts, by one aggregation over all pairs (``vote``), or not at all (None); all accept the same.
    ``order="rare_first"`` starts from the map points with the fewest partners only: fewer shifts, no fewer places.
    """
    if order not in (None, "rare_first") or order and prefilter != "tiles":
        raise ValueError("order is None, or rare_first with tiles")
    if prefilter not in ("tiles", "vote", None):
        raise ValueError("prefilter is tiles, vote or None")
    g = to_ground(m)
    if prefilter == "tiles":
        cands = tile_candidates(g, s, alpha, delta, pruners, rare_points(g, s, alpha, pruners) if order else None)
    else:
        cands = shift_candidates(g, s, pruners)
        cands = vote(cands, g, s, alpha, delta) if prefilter else cands
    scored = exam.score(cands.select(*T_KEYS).distinct(), g, s, delta, (F.col("gx") + F.col("tx"), F.col("gy") + F.col("ty")), T_KEYS)
    return exam.accept(scored, sizes(m), alpha, count_mode)


def pick_best(accepted: DataFrame, keys: list[str]) -> DataFrame:
    """The best transformation of each map: most matches, then least squared distance, then smallest values."""
    own = [k for k in keys if k != "map_id"]
    order = F.struct((-F.col("matched")).alias("a"), F.col("sse").alias("b"), *own)
    return accepted.groupBy("map_id").agg(F.min(F.struct(order.alias("o"), "matched", "sse", "m_size", "n_m", "n_s", *own)).alias("best")).select(
        "map_id", *[f"best.{c}" for c in (*own, "matched", "sse", "m_size", "n_m", "n_s")]
    )


def pairs(best: DataFrame, m: DataFrame, s: DataFrame, delta: int, place, pairing: str = "mutual") -> DataFrame:
    """Matched points under the chosen transformation: ``map_id, m_id, s_id, d2``.

    ``mutual`` keeps pairs that are each other's nearest, so the result is one to one; ``nearest`` keeps each map point's nearest.
    """
    hits = exam.near(exam.landed(best, m, place, ["map_id"]), s, delta, ["map_id"])
    by_m = F.row_number().over(Window.partitionBy("map_id", "m_id").orderBy("d2", "s_id"))
    by_s = F.row_number().over(Window.partitionBy("map_id", "s_id").orderBy("d2", "m_id"))
    ranked = hits.withColumn("rm", by_m).withColumn("rs", by_s)
    return ranked.where("rm = 1 and rs = 1" if pairing == "mutual" else "rm = 1").select("map_id", "m_id", "s_id", "d2")


def shift_place() -> tuple:
    return F.col("gx") + F.col("tx"), F.col("gy") + F.col("ty")


def match_known(m: DataFrame, s: DataFrame, alpha: float = ALPHA, delta: int = DELTA, pruners: Pruners = Pruners(), pairing: str = "mutual", prefilter: str | None = "tiles") -> DataFrame:
    """Pairs of every map of known scale with the image points. Both point sets and the best shifts are written once, as each is read more than once."""
    m, s = materialize(m, "map_points"), materialize(s, "image_points")
    best = materialize(pick_best(with_scale(m, s, alpha, delta, pruners, prefilter), T_KEYS), "best")
    return pairs(best, to_ground(m), s, delta, shift_place(), pairing)
