"""Cell pyramid: pairs of image points are taken from small cells first, from larger ones only if those fail."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from math import isqrt

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import apply_scale_shift, idiv, sector_gap
from conflate.operators import exam
from conflate.operators.match import ALPHA, DELTA, match_known, pairs, pick_best, sizes
from conflate.operators.prune import Pruners, box_counts, pair_direction, points_alike
from conflate.plans.materialize import materialize

GRID_CELLS = 1 << 27  # cells of the grid of places near image points, a bit each; coarser where an area would need more
BLOCK_ROWS = 1 << 16  # candidates that are tried at once
MPP_RANGE, ASPECT = (1000, 16000), (0.8, 1.25)  # plausible scales, and of them along x for one along y
PAIR_KEYS = ["map_id", "m1", "m2", "s1", "s2", "sx", "sy", "tx", "ty"]


def depth(points: int, per_cell: int, branching: int = 4) -> int:
    """Deepest level: the largest k with per_cell * branching^k <= points, zero at least; whole numbers only."""
    if per_cell < 1 or branching < 2:
        raise ValueError("per_cell must be positive and branching 2 or more")
    k = 0
    while per_cell * branching ** (k + 1) <= points:
        k += 1
    return k


def depth_column(points: Column, per_cell: Column, branching: int = 4, most_levels: int = 24) -> Column:
    """``depth`` on columns, up to ``most_levels``: how many levels hold no more cells than points allow."""
    return sum(((per_cell.cast("decimal(20,0)") * F.lit(branching**k) <= points).cast("int") for k in range(1, most_levels + 1)), F.lit(0))


def side(branching: int) -> int:
    """Cells along one side of a parent; the branching must be a square."""
    g = isqrt(branching)
    if g * g != branching or g < 2:
        raise ValueError("branching must be a square: 4, 9, 16")
    return g


@dataclass(frozen=True)
class Frame:
    """The square that the pyramid divides."""

    x0: int
    y0: int
    extent: int

    @classmethod
    def around(cls, points: DataFrame) -> Frame:
        r = points.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        if r[0] is None:
            return cls(0, 0, 1)
        return cls(r[0], r[1], max(r[2] - r[0], r[3] - r[1]) + 1)


def cell_code(x, y, frame: Frame, level: int, g: int = 2) -> Column:
    """Number of the level's half-open cell; the digits in base g^2 name the path from the top, so a parent is a whole quotient."""
    n = g**level
    col = idiv((F.col(x) if isinstance(x, str) else x) - frame.x0, 1) * n
    row = idiv((F.col(y) if isinstance(y, str) else y) - frame.y0, 1) * n
    col, row = idiv(col, frame.extent), idiv(row, frame.extent)
    code = F.lit(0).cast("long")
    for i in range(level):
        digit = idiv(row, g**i) % g * g + idiv(col, g**i) % g
        code = code + digit * (g * g) ** i
    return code


def build(points: DataFrame, per_cell: int = 10, branching: int = 4, most_levels: int = 24) -> tuple[DataFrame, int, Frame]:
    """Points with the code of their deepest cell; a level l code is that divided by branching^(depth - l).

    The depth supposes an even spread. Where points keep to a small part of the frame, so that the cells that have any hold many times more,
    it grows until they do not.
    """
    frame, n, g = Frame.around(points), points.count(), side(branching)
    k = depth(n, per_cell, branching)
    while k < most_levels and n > 1.5 * branching * per_cell * points.select(cell_code("x", "y", frame, k, g).alias("c")).distinct().count():
        k += 1
    return points.withColumn("code", cell_code("x", "y", frame, k, g)), k, frame


def pairs_at(cells: DataFrame, deepest: int, level: int, branching: int = 4, new_only: bool = True) -> DataFrame:
    """Ordered pairs of distinct points in one cell of a level; with ``new_only`` without those of one cell a level deeper."""
    at = cells.withColumn("cell", idiv("code", branching ** (deepest - level)))
    if level < deepest:
        at = at.withColumn("child", idiv("code", branching ** (deepest - level - 1)))
    else:
        at = at.withColumn("child", F.lit(None).cast("long"))
    cols = ["cell", "child", "s_id", "x", "y", "degree", "mask"]
    a = at.select("cell", *[F.col(c).alias(f"{c}1") for c in cols[1:]])
    b = at.select("cell", *[F.col(c).alias(f"{c}2") for c in cols[1:]])
    both = a.join(b, "cell").where("s_id1 <> s_id2")
    if new_only and level < deepest:
        both = both.where("child1 <> child2")
    return both.withColumnRenamed("s_id1", "s1").withColumnRenamed("s_id2", "s2")


def map_pairs(m: DataFrame) -> DataFrame:
    """Unordered pairs of a map's points, y turned up; some 1600 for 57 points."""
    cols = ["m_id", "px", "py", "degree", "mask"]
    a = m.select("map_id", *[F.col(c).alias(f"{c}1") for c in cols], "mpp")
    b = m.select("map_id", *[F.col(c).alias(f"{c}2") for c in cols])
    return a.join(b, "map_id").where("m_id1 < m_id2").select(
        "map_id", F.col("m_id1").alias("m1"), F.col("m_id2").alias("m2"), F.col("px1").alias("mx1"), (-F.col("py1")).alias("my1"), F.col("px2").alias("mx2"),
        (-F.col("py2")).alias("my2"), F.col("mpp"), F.col("degree1").alias("md1"), F.col("degree2").alias("md2"), F.col("mask1").alias("mk1"), F.col("mask2").alias("mk2"),
    )


def solve(joined: DataFrame, mpp_range: tuple[int, int] | None = MPP_RANGE, aspect: tuple[float, float] | None = ASPECT, upright: bool = True) -> DataFrame:
    """Scale and shift from two point pairs: two equations in each coordinate.

    Pairs that share a coordinate on the map give no scale and are left out, as are mirrored (with ``upright``), implausible or uneven scales.
    Scales are millimetres of ground for a thousandth of a pixel, so a thousand of them are the millimetres a pixel.
    """
    out = joined.where("mx1 <> mx2 and my1 <> my2").withColumn("sx", (F.col("x2") - F.col("x1")) / (F.col("mx2") - F.col("mx1"))).withColumn(
        "sy", (F.col("y2") - F.col("y1")) / (F.col("my2") - F.col("my1"))
    ).where("sx > 0 and sy > 0" if upright else "sx <> 0 and sy <> 0")
    if mpp_range:
        lo, hi = (v / 1000 for v in mpp_range)
        out = out.where(F.col("sx").between(lo, hi) & F.col("sy").between(lo, hi))
    if aspect:
        out = out.where((F.col("sx") >= F.col("sy") * aspect[0]) & (F.col("sx") <= F.col("sy") * aspect[1]))
    return out.withColumn("tx", F.col("x1") - F.col("sx") * F.col("mx1")).withColumn("ty", F.col("y1") - F.col("sy") * F.col("my1"))


def pair_candidates(mp: DataFrame, sp: DataFrame, pruners: Pruners) -> DataFrame:
    """Join map pairs with image pairs on what both ends and the line between them look like.

    Degrees are equi-join keys; the direction is one too, with the map pair put in neighbouring sectors. Map pairs, some 2000 a
    map, are broadcast while Spark finds them small, and shuffled by the keys otherwise.
    """
    from conflate.functions.exprs import bearings_agree

    m, s, on = mp, sp, []
    if pruners.degree and pruners.degree_slack == 0:
        m, s = m.withColumn("k1", F.col("md1")).withColumn("k2", F.col("md2")), s.withColumn("k1", F.col("degree1")).withColumn("k2", F.col("degree2"))
        on += ["k1", "k2"]
    if pruners.pair_angle:
        d = pair_direction(F.col("mx1"), F.col("my1"), F.col("mx2"), F.col("my2"))
        m = m.withColumn("dir", F.explode(F.array(*[(d + i + 24) % 24 for i in range(-pruners.angle_sectors, pruners.angle_sectors + 1)])))
        s = s if "dir" in s.columns else s.withColumn("dir", pair_direction(F.col("x1"), F.col("y1"), F.col("x2"), F.col("y2")))
        on += ["dir"]
    out = s.join(m, on) if on else s.crossJoin(m)
    if pruners.degree and pruners.degree_slack:
        out = out.where((F.abs(F.col("md1") - F.col("degree1")) <= pruners.degree_slack) & (F.abs(F.col("md2") - F.col("degree2")) <= pruners.degree_slack))
    if pruners.bearings:
        alike = lambda i: bearings_agree(f"mk{i}", f"mask{i}", pruners.bearing_sectors, pruners.bearings_missing)
        out = out.where(alike(1) & alike(2))
    return out


def candidates_in_reach(mp: DataFrame, points: DataFrame, pruners: Pruners, apart: bool = False) -> DataFrame:
    """``pair_candidates`` that ``solve`` keeps, out of all ordered pairs of image points.

    Plausible scales put the second image point of a map pair into a box about the first one, so an image point meets those in its boxes and no
    pairs of all points are made. Conditions on either end are tested in arrays. ``apart`` leaves out pairs of one ``child``. The image points
    (40 bytes each) and the map pairs go to the tasks by the driver.
    """
    spark = points.sparkSession
    f = points.select("s_id", "x", "y", "degree", "mask", "child").fillna(-1, ["child"]).toPandas()
    wide = max(1, int(np.ptp(f["x"])) // max(1, isqrt(len(f)))) if len(f) else 1
    x0, y0 = (int(f[c].min()) if len(f) else 0 for c in ("x", "y"))
    tall = int(np.ptp(f["y"])) + 2 if len(f) else 2
    f["key"] = (f["x"] - x0) // wide * tall + (f["y"] - y0)  # strips from left to right, upwards in each
    s = {c: v.to_numpy() for c, v in f.sort_values("key", kind="stable").items()}
    pair_cols = ["map_id", "m1", "m2", "mx1", "my1", "mx2", "my2", "mpp"]
    m = {c: v.to_numpy() for c, v in mp.where("mx1 <> mx2 and my1 <> my2").select(*pair_cols, "md1", "md2", "mk1", "mk2").toPandas().items()}
    sent = spark.sparkContext.broadcast((s, m))
    ends = replace(pruners, label=False)
    low, high = (v / 1000 for v in MPP_RANGE)

    def block(first: np.ndarray) -> Iterator[dict[str, np.ndarray]]:
        s, m = sent.value
        alike = lambda i, q, p: points_alike(ends, {"degree": m[f"md{i}"][q], "mask": m[f"mk{i}"][q]}, {"degree": s["degree"][p], "mask": s["mask"][p]})
        n = len(m["m1"])
        p, q = np.repeat(first, n), np.tile(np.arange(n), len(first))
        ok = alike(1, q, p)
        p, q = p[ok], q[ok]
        dx, dy = m["mx2"][q] - m["mx1"][q], m["my2"][q] - m["my1"][q]
        side = lambda v, d: (v + np.minimum(np.floor(low * d), np.floor(high * d)).astype(np.int64), v + np.maximum(np.ceil(low * d), np.ceil(high * d)).astype(np.int64))
        (xa, xb), (ya, yb) = side(s["x"][p], dx), side(s["y"][p], dy)
        ya, yb = np.maximum(ya - y0, 0), np.minimum(yb - y0, tall - 1)
        strip, last = np.maximum((xa - x0) // wide, 0), np.minimum((xb - x0) // wide, (s["key"][-1] // tall))
        while True:
            some = np.flatnonzero((strip <= last) & (ya <= yb))
            if not len(some):
                return
            p, q, strip, last, ya, yb, dx, dy = (v[some] for v in (p, q, strip, last, ya, yb, dx, dy))
            a = np.searchsorted(s["key"], strip * tall + ya)
            size = np.searchsorted(s["key"], strip * tall + yb, side="right") - a
            k = np.repeat(np.arange(len(p)), size)
            o = np.arange(len(k)) - np.repeat(np.cumsum(size) - size, size) + a[k]
            sx, sy = (s["x"][o] - s["x"][p[k]]) / dx[k], (s["y"][o] - s["y"][p[k]]) / dy[k]
            ok = (sx >= low) & (sx <= high) & (sy >= low) & (sy <= high) & (sx >= sy * ASPECT[0]) & (sx <= sy * ASPECT[1])
            k, o = k[ok], o[ok]
            ok = alike(2, q[k], o)
            if apart:
                ok &= s["child"][o] != s["child"][p[k]]
            k, o = k[ok], o[ok]
            i = p[k]
            yield {c: m[c][q[k]] for c in pair_cols} | {"s1": s["s_id"][i], "x1": s["x"][i], "y1": s["y"][i], "s2": s["s_id"][o], "x2": s["x"][o], "y2": s["y"][o]}
            strip = strip + 1

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s, m = sent.value
        for f in frames:
            at = f["id"].to_numpy()
            step = max(1, 4 * BLOCK_ROWS // max(1, len(m["m1"])))
            for b in range(0, len(at), step):
                for rows in block(at[b : b + step]):
                    yield pd.DataFrame(rows)

    tasks = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    numbers = spark.range(0, len(f), 1, max(1, min(tasks, len(f) // 32))).mapInPandas(run, "map_id int, " + ", ".join(f"{c} long" for c in (*pair_cols[1:], "s1", "x1", "y1", "s2", "x2", "y2")))
    if pruners.pair_angle:
        numbers = numbers.where(sector_gap(pair_direction(*(F.col(c) for c in ("mx1", "my1", "mx2", "my2"))), pair_direction(*(F.col(c) for c in ("x1", "y1", "x2", "y2")))) <= pruners.angle_sectors)
    return numbers.withColumn("map_id", F.col("map_id").cast(mp.schema["map_id"].dataType))


def density_filter(cands: DataFrame, m: DataFrame, s: DataFrame, ratio: float, size: int = 240_000) -> DataFrame:
    """Drop candidates whose two boxes hold very different numbers of points (more than ``ratio`` times either way)."""
    mb = m.select("map_id", F.col("px").alias("bx"), (-F.col("py")).alias("by"))
    mp = cands.select("map_id", "m1", "m2", "mx1", "my1", "mx2", "my2").distinct().join(F.broadcast(mb), "map_id")
    low, high = lambda a, b: F.least(a, b), lambda a, b: F.greatest(a, b)
    n_m = mp.where(F.col("bx").between(low("mx1", "mx2"), high("mx1", "mx2")) & F.col("by").between(low("my1", "my2"), high("my1", "my2"))).groupBy("map_id", "m1", "m2").agg(F.count("*").alias("n_m_box"))
    sp = cands.select("s1", "s2", "x1", "y1", "x2", "y2").distinct()
    n_s = box_counts(sp, s, size).select("s1", "s2", F.col("in_box").alias("n_s_box"))
    both = cands.join(F.broadcast(n_m), ["map_id", "m1", "m2"]).join(n_s, ["s1", "s2"])
    return both.where((F.col("n_s_box") <= F.col("n_m_box") * ratio) & (F.col("n_s_box") * ratio >= F.col("n_m_box")))


def place() -> tuple[Column, Column]:
    return apply_scale_shift("px", -F.col("py"), "sx", "sy", "tx", "ty")


def examine(cands: DataFrame, m: DataFrame, s: DataFrame, alpha: float, delta: int, count_mode: str, probes: int | None = 8) -> DataFrame:
    """Exam in two passes: probe points first, all points only for candidates that can still reach alpha.

    Probes are as many points as alpha lets a map miss and ``probes`` more, or an eighth of its points. A candidate of which fewer than that
    excess land cannot pass, so nothing is lost.
    """
    keep = cands.select(*PAIR_KEYS)
    n = sizes(m)
    if probes:
        free = F.floor(F.col("m_size") * F.lit(1 - alpha)) + F.greatest(F.lit(probes), F.col("m_size") / 8)
        some = m.withColumn("r", F.expr("row_number() over (partition by map_id order by xxhash64(m_id), m_id)")).join(F.broadcast(n), "map_id").where(F.col("r") <= free).drop("r", "m_size")
        hit = exam.score(keep, some, s, delta, place(), PAIR_KEYS).join(F.broadcast(n), "map_id").join(F.broadcast(sizes(some).withColumnRenamed("m_size", "probed")), "map_id")
        can = (F.col("m_size") - F.col("probed") + F.col("n_m")) * 1_000_000 >= F.col("m_size") * F.lit(round(alpha * 1_000_000))
        keep = hit.where(can).select(*PAIR_KEYS)
    return exam.accept(exam.score(keep, m, s, delta, place(), PAIR_KEYS), n, alpha, count_mode)


@dataclass(frozen=True)
class NearGrid:
    """Cells of a grid that hold a place within a distance of some point, one bit each."""

    x0: int
    y0: int
    size: int
    nx: int
    ny: int
    bits: np.ndarray

    @classmethod
    def of(cls, x: np.ndarray, y: np.ndarray, delta: int, most: int | None = None) -> NearGrid:
        if not len(x):
            return cls(0, 0, 1, 0, 0, np.zeros(1, np.uint8))
        size = max(1, delta // 4)
        x0, y0 = int(x.min()) - delta, int(y.min()) - delta
        extent = lambda: ((int(x.max()) + delta - x0) // size + 1, (int(y.max()) + delta - y0) // size + 1)
        while extent()[0] * extent()[1] > (most or GRID_CELLS):
            size *= 2
        nx, ny = extent()
        near = np.zeros(nx * ny, bool)
        x, y = x.astype(np.int64) - x0, y.astype(np.int64) - y0
        i, j, reach = x // size, y // size, delta // size + 1
        for a in range(-reach, reach + 1):
            gx = np.maximum(0, np.maximum((i + a) * size - x, x - (i + a + 1) * size + 1))
            for b in range(-reach, reach + 1):
                gy = np.maximum(0, np.maximum((j + b) * size - y, y - (j + b + 1) * size + 1))
                ok = (gx * gx + gy * gy <= delta * delta) & (i + a >= 0) & (i + a < nx) & (j + b >= 0) & (j + b < ny)
                near[(i[ok] + a) * ny + j[ok] + b] = True
        return cls(x0, y0, size, nx, ny, np.packbits(near, bitorder="little"))

    def far(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Places that are surely farther than the distance from every point."""
        i, j = np.floor((x - self.x0) / self.size), np.floor((y - self.y0) / self.size)
        inside = (i >= 0) & (i < self.nx) & (j >= 0) & (j < self.ny)
        k = np.where(inside, i * self.ny + j, 0).astype(np.int64)
        return ~(inside & ((self.bits[k >> 3] >> (k & 7).astype(np.uint8)) & 1).astype(bool))


def still_possible(c: pd.DataFrame, points: dict[int, tuple[np.ndarray, np.ndarray, int]], grid: NearGrid) -> np.ndarray:
    """Which candidates leave no more of their map's points far from the image than its share allows; one that exceeds it is dropped at once."""
    keep = np.zeros(len(c), bool)
    ids = c["map_id"].to_numpy()
    for map_id, (px, py, allowed) in points.items():
        row = np.flatnonzero(ids == map_id)
        sx, sy, tx, ty = (c[k].to_numpy()[row] for k in ("sx", "sy", "tx", "ty"))
        missed = np.zeros(len(row), np.int64)
        for k in range(len(px)):
            if not len(row):
                break
            missed += grid.far(np.floor(sx * px[k] + tx), np.floor(sy * py[k] + ty))
            if k >= allowed:
                ok = missed <= allowed
                if not ok.all():
                    row, sx, sy, tx, ty, missed = (v[ok] for v in (row, sx, sy, tx, ty, missed))
        keep[row] = True
    return keep


def possible(cands: DataFrame, m: DataFrame, s: DataFrame, alpha: float, delta: int) -> DataFrame:
    """Candidates, of ``PAIR_KEYS`` alone, that a first exam in arrays cannot exclude; the exact exam follows.

    A map point counts as missed only where its cell lies wholly beyond delta of every image point, so no transformation that
    reaches alpha is lost, and the many that are far from it make no rows in a join. The image points go to the tasks as a grid of at most
    ``GRID_CELLS`` bits.
    """
    spark = cands.sparkSession
    at = s.select("x", "y").toPandas()
    grid = spark.sparkContext.broadcast(NearGrid.of(at["x"].to_numpy(np.int64), at["y"].to_numpy(np.int64), delta))
    points = {}
    for map_id, f in m.select("map_id", "m_id", "px", "py").toPandas().groupby("map_id"):
        f = f.iloc[np.random.default_rng(1).permutation(len(f))]
        least = -(-len(f) * round(alpha * 1_000_000) // 1_000_000)
        points[map_id] = f["px"].to_numpy(np.float64), -f["py"].to_numpy(np.float64), len(f) - least

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got, n = [], 0
        for f in frames:
            got.append(f)
            n += len(f)
            if n >= BLOCK_ROWS:
                c, got, n = pd.concat(got, ignore_index=True), [], 0
                yield c[still_possible(c, points, grid.value)]
        if n:
            c = pd.concat(got, ignore_index=True)
            yield c[still_possible(c, points, grid.value)]

    keys = cands.select(*PAIR_KEYS)
    return keys.mapInPandas(run, keys.schema)


def exhaustive(m: DataFrame, s: DataFrame, alpha: float = ALPHA, delta: int = DELTA, count_mode: str = "paper", trials: int | None = None, seed: int = 1, strict: bool = False) -> DataFrame:
    """Every pair of map points against every ordered pair of image points, each transformation examined: the baseline.

    ``trials`` takes so many map pairs in a seeded hash order instead of all of them: the randomised variant, which
    misses with a chance of about (1 - alpha^2)^trials.
    """
    mp = map_pairs(m)
    if trials is not None:
        mp = mp.orderBy(F.xxhash64(F.lit(seed), "m1", "m2"), "m1", "m2").limit(trials)
    cols = ["s_id", "x", "y"]
    a, b = (s.select(*[F.col(c).alias(f"{c}{i}") for c in cols]) for i in (1, 2))
    sp = a.crossJoin(b).where("s_id1 <> s_id2").withColumnRenamed("s_id1", "s1").withColumnRenamed("s_id2", "s2")
    cands = solve(sp.crossJoin(F.broadcast(mp)), None, None, upright=False)
    return exam.accept(exam.score(cands.select(*PAIR_KEYS), m, s, delta, place(), PAIR_KEYS), sizes(m), alpha, count_mode, strict)


def match_unknown(
    m: DataFrame, s: DataFrame, alpha: float = ALPHA, delta: int = DELTA, per_cell: int = 10, branching: int = 4, pruners: Pruners = Pruners(),
    levels: str = "bottom_up", count_mode: str = "one_to_one", scale_within: float | None = None, trace: list | None = None,
) -> DataFrame:
    """Accepted transformations of maps of unknown scale, each map's from the deepest pyramid level that has any.

    All maps climb together, and one that has a transformation goes no further. ``levels``: ``bottom_up`` climbs until a level succeeds,
    ``single_level`` stays at the deepest, ``top`` takes all pairs at once (no pyramid). ``scale_within`` uses the maps' stated scale after
    all: a transformation's scales may differ from ``mpp`` by that share. ``trace`` collects one dict a level: pairs, examined, accepted.
    """
    cells, k, _ = build(s, per_cell, branching)
    cells = materialize(cells, "cells")
    left, found = materialize(m, "maps"), None
    todo = {"bottom_up": range(k, -1, -1), "single_level": [k], "top": [0]}[levels]
    for level in todo:
        # Dealt by number: next to their files' size, the rows that pairs of points and of map points make are many. The direction comes
        # first, as its many cases and the join make one method that the JVM doesn't compile.
        # At the top, where all points are one cell, boxes of plausible scales take the place of the cells.
        sp = pairs_at(cells, k, level, branching, new_only=levels == "bottom_up")
        mp = materialize(map_pairs(left), "map_pairs")
        if level == 0:
            child = idiv("code", branching ** (k - 1)) if k else F.lit(0)
            cands = solve(candidates_in_reach(mp, cells.withColumn("child", child), pruners, levels == "bottom_up" and k > 0))
        else:
            sp = sp.withColumn("dir", pair_direction(F.col("x1"), F.col("y1"), F.col("x2"), F.col("y2"))).repartition(int(s.sparkSession.conf.get("spark.sql.shuffle.partitions")))
            cands = solve(pair_candidates(mp, sp, pruners))
        if scale_within is not None:
            off = lambda c: F.abs(F.col(c) * 1000 - F.col("mpp")) <= F.col("mpp") * scale_within
            cands = cands.where(off("sx") & off("sy"))
        if pruners.density:
            cands = density_filter(cands, left, s, pruners.density_ratio)
        examined = cands.count() if trace is not None else None
        cands = materialize(possible(cands, left, s, alpha, delta), "cands")
        ok = materialize(examine(cands, left, s, alpha, delta, count_mode), "accepted")
        found = ok if found is None else found.union(ok)
        if trace is not None:
            trace.append({"level": level, "pairs": sp.count(), "examined": examined, "accepted": ok.count()})
        left = materialize(left.join(ok.select("map_id").distinct(), "map_id", "left_anti"), "maps")
        if left.isEmpty():
            break
    return found


def best_unknown(*args, **options) -> DataFrame:
    return pick_best(match_unknown(*args, **options), PAIR_KEYS)


def pairs_unknown(m: DataFrame, s: DataFrame, delta: int = DELTA, pairing: str = "mutual", **options) -> DataFrame:
    """Pairs of every map of unknown scale with the image points: ``map_id, m_id, s_id, d2``."""
    m, s = materialize(m, "map_points"), materialize(s, "image_points")
    best = materialize(best_unknown(m, s, delta=delta, **options), "best")
    return pairs(best, m, s, delta, place(), pairing)


def guided(m: DataFrame, s: DataFrame, known: DataFrame, alpha: float = ALPHA, delta: int = DELTA, pruners: Pruners = Pruners(), pairing: str = "mutual", **options) -> DataFrame:
    """Pairs of every map: by shifts where ``known(map_id, scale_known)`` says that the scale is known, by the pyramid elsewhere."""
    both = m.join(F.broadcast(known.select("map_id", "scale_known")), "map_id")
    with_, without = (both.where(c).drop("scale_known") for c in ("scale_known", "not scale_known"))
    return match_known(with_, s, alpha, delta, pruners, pairing).union(pairs_unknown(without, s, delta, pairing, alpha=alpha, pruners=pruners, **options))
