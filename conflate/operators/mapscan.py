"""Feature points on raster maps: threshold, text removal, morphology, thinning, corners. Pixels are rows ``px, py`` of ink."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import SECTORS, TANGENTS, around, cell
from conflate.operators.components import connected_components
from conflate.plans.materialize import materialize

# The eight neighbours in order around a pixel, starting above it; bit i of a mask stands for neighbour i.
RING = [(0, 1), (1, 1), (1, 0), (1, -1), (0, -1), (-1, -1), (-1, 0), (-1, 1)]
TILE = 256  # pixels along one side of a tile
# Each half pass of thinning spares pixels with ink on all three sides of either set.
HALVES = (((0, 2, 4), (2, 4, 6)), ((0, 2, 6), (0, 4, 6)))


def otsu(bins: DataFrame) -> DataFrame:
    """Threshold of a histogram ``bin, n`` that splits it into two classes most unlike in mean: ``bin, between``.

    The histogram is bounded, so its running sums are one small window.
    """
    up = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    w = bins.select("bin", F.sum("n").over(up).alias("w0"), F.sum(F.col("n") * F.col("bin")).over(up).alias("s0"))
    t = F.broadcast(bins.agg(F.sum("n").alias("w"), F.sum(F.col("n") * F.col("bin")).alias("s")))
    gap = F.col("s") * F.col("w0") - F.col("s0") * F.col("w")
    score = (gap.cast("double") / F.col("w")) * (gap.cast("double") / F.col("w")) / (F.col("w0").cast("double") * (F.col("w") - F.col("w0")))
    return w.crossJoin(t).where("w0 < w").select("bin", F.round(score, 3).alias("between")).orderBy(F.desc("between"), "bin").limit(1)


def road_width(ink: DataFrame, keys: list[str]) -> DataFrame:
    """How often each width of blank between two strokes occurs along rows: ``gap, n``; the most frequent is the road width."""
    w = Window.partitionBy(*keys, "py").orderBy("px")
    return ink.withColumn("gap", F.col("px") - F.lag("px").over(w) - 1).where("gap > 0").groupBy("gap").agg(F.count("*").alias("n"))


def dilate(ink: DataFrame, r: int = 1) -> DataFrame:
    o = ink.withColumn("o", F.explode(around(r)))
    return o.select((F.col("px") + F.col("o.i")).alias("px"), (F.col("py") + F.col("o.j")).alias("py")).distinct()


def erode(ink: DataFrame, r: int = 1) -> DataFrame:
    o = ink.withColumn("o", F.explode(around(r))).select((F.col("px") + F.col("o.i")).alias("px"), (F.col("py") + F.col("o.j")).alias("py"))
    return o.groupBy("px", "py").agg(F.count("*").alias("n")).where(F.col("n") == (2 * r + 1) ** 2).select("px", "py")


def open_(ink: DataFrame, r: int = 1) -> DataFrame:
    return dilate(erode(ink, r), r)


def close(ink: DataFrame, r: int = 1) -> DataFrame:
    return erode(dilate(ink, r), r)


def neighbours(ink: DataFrame) -> DataFrame:
    """Each ink pixel's neighbour mask: every pixel tells its eight neighbours from which side it lies; one shuffle."""
    tell = F.array(*[F.struct((F.col("px") - i).alias("px"), (F.col("py") - j).alias("py"), F.lit(1 << b).alias("bit")) for b, (i, j) in enumerate(RING)])
    told = ink.select(F.explode(tell).alias("t")).select("t.px", "t.py", "t.bit").union(ink.select("px", "py", F.lit(256)))
    mask = told.groupBy("px", "py").agg(F.bit_or("bit").alias("mask"))
    return mask.where(F.col("mask") >= 256).select("px", "py", (F.col("mask") - 256).alias("mask"))


def crossings():
    """Number of times the ring turns from blank to ink: branches of a thin line."""
    m = F.col("mask")
    turned = F.shiftleft(m, 1).bitwiseOR(F.shiftright(m, 7)).bitwiseAND(F.lit(255))
    return F.bit_count(m.bitwiseAND(F.lit(255) - turned))


def thin(ink: DataFrame, passes: int = 3) -> DataFrame:
    """Peel strokes towards lines of one pixel: each pass takes off border pixels on two sides in turn, never ends or joints.

    A stroke of w pixels needs about w / 2 passes. Each half pass is one shuffle and writes its result.
    """
    has = lambda *bits: [F.col("mask").bitwiseAND(F.lit(1 << b)) != 0 for b in bits]
    for _ in range(passes):
        for a, b in HALVES:
            (x, y, z), (u, v, w) = has(*a), has(*b)
            n = F.bit_count("mask")
            gone = n.between(2, 6) & (crossings() == 1) & ~(x & y & z) & ~(u & v & w)
            ink = materialize(neighbours(ink).where(~gone).select("px", "py"), "thin")
    return ink


def corners(ink: DataFrame) -> DataFrame:
    """Pixels of a thin line image where three branches or more meet: ``px, py, branches``."""
    return neighbours(ink).withColumn("branches", crossings()).where("branches >= 3").select("px", "py", "branches")


def tiled(ink: DataFrame, halo: int, size: int) -> DataFrame:
    """``tx, ty, px, py``: pixels dealt to the tiles that they lie in or within ``halo`` pixels of; most go to one tile only."""
    tiles = lambda c: F.explode(F.sequence(cell(F.col(c) - halo, size), cell(F.col(c) + halo, size)))
    return ink.select("px", "py", tiles("px").alias("tx")).select("tx", tiles("py").alias("ty"), "px", "py")


def _grid(f: pd.DataFrame, tx: int, ty: int, halo: int, size: int) -> np.ndarray:
    """A tile and its halo as a bitmap, rows first."""
    b = np.zeros((size + 2 * halo, size + 2 * halo), bool)
    b[f["py"].to_numpy() - ty * size + halo, f["px"].to_numpy() - tx * size + halo] = True
    return b


def _at(b: np.ndarray, i: int, j: int) -> np.ndarray:
    """What lies ``i`` pixels right of and ``j`` above each pixel; nothing beyond the border."""
    out = np.zeros_like(b)
    h, w = b.shape
    out[max(0, -j) : h - max(0, j), max(0, -i) : w - max(0, i)] = b[max(0, j) : h - max(0, -j), max(0, i) : w - max(0, -i)]
    return out


def _joined(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest node that each of ``n`` nodes reaches over links."""
    label = np.arange(n)
    while True:
        x, y = label[a], label[b]
        apart = x != y
        if not apart.any():
            return label
        a, b, low = a[apart], b[apart], np.minimum(x, y)[apart]
        np.minimum.at(label, x[apart], low)
        np.minimum.at(label, y[apart], low)
        while (label[label] != label).any():
            label = label[label]


def _labels(b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows and columns of a bitmap's ink, in order, and each one's 8-connected component: the number of its first pixel in that order."""
    y, x = np.nonzero(b)
    index = np.full(b.shape, -1)
    index[y, x] = np.arange(len(y))
    links = []
    for i, j in RING[1:4] + RING[:1]:
        other = np.where(b & _at(b, i, j), _at(index, i, j), -1)[y, x]
        links.append((np.flatnonzero(other >= 0), other[other >= 0]))
    return y, x, _joined(len(y), *(np.concatenate(v) for v in zip(*links, strict=True)))


def _masks(b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Neighbour masks and the number of ``crossings`` of each pixel."""
    m = np.zeros(b.shape, np.uint16)
    for bit, (i, j) in enumerate(RING):
        m |= _at(b, i, j).astype(np.uint16) << np.uint16(bit)
    return m, np.bitwise_count(m & (255 - ((m << 1 | m >> 7) & 255)))


def _without_text(b: np.ndarray, max_box: int) -> np.ndarray:
    """Components whose box is larger; right for pixels ``max_box`` or more from the border, which small components cannot bridge."""
    y, x, label = _labels(b)
    out = np.zeros_like(b)
    if len(y):
        box = np.zeros(len(y), np.int64)
        for v in (y, x):
            lo, hi = np.full(len(y), v.max()), np.full(len(y), v.min())
            np.minimum.at(lo, label, v)
            np.maximum.at(hi, label, v)
            box = np.maximum(box, hi - lo)
        big = box[label] >= max_box
        out[y[big], x[big]] = True
    return out


def _by_tile(ink: DataFrame, halo: int, size: int, schema: str, run) -> DataFrame:
    """``run(bitmap)`` of each tile with its halo gives rows, columns and further values of pixels; those of the tile itself are kept."""
    def one(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        tx, ty = (int(k) for k in key)
        y, x, *more = run(_grid(f, tx, ty, halo, size))
        own = (np.minimum(x, y) >= halo) & (np.maximum(x, y) < halo + size)
        return pd.DataFrame(dict(enumerate([x[own] + tx * size - halo, y[own] + ty * size - halo, *(v[own] for v in more)])))

    return tiled(ink, halo, size).groupBy("tx", "ty").applyInPandas(one, schema)


def components(ink: DataFrame, size: int = TILE) -> DataFrame:
    """Each pixel's 8-connected component, named by its smallest pixel number: ``px, py, component``.

    Components are found within tiles and a pixel about them; the pixels that several tiles see then link what they found.
    """
    number = lambda px, py: (py + 1_000_000) * 4_000_000 + px + 1_000_000

    def one(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        tx, ty = (int(k) for k in key)
        y, x, label = _labels(_grid(f, tx, ty, 1, size))
        own = (np.minimum(x, y) >= 1) & (np.maximum(x, y) <= size)
        seam = (np.minimum(x, y) <= 1) | (np.maximum(x, y) >= size)
        px, py = x + tx * size - 1, y + ty * size - 1
        node = number(px.astype(np.int64), py.astype(np.int64))
        return pd.DataFrame({"px": px, "py": py, "node": node, "found": node[label], "own": own, "seam": seam})

    there = materialize(tiled(ink, 1, size).groupBy("tx", "ty").applyInPandas(one, "px long, py long, node long, found long, own boolean, seam boolean"), "pixels")
    label = connected_components(there.where("seam and node <> found").select(F.col("node").alias("src"), F.col("found").alias("dst")))
    return there.where("own").join(label.withColumnRenamed("node", "found"), "found", "left").select("px", "py", F.coalesce("component", "found").alias("component"))


def linear_components(ink: DataFrame, max_box: int = 6, size: int = TILE) -> DataFrame:
    """Ink without text: components whose box is at most ``max_box`` pixels in both directions go."""
    return _by_tile(ink, max_box, size, "px long, py long", lambda b: np.nonzero(_without_text(b, max_box)))


def traced(ink: DataFrame, passes: int = 2, max_box: int = 6, size: int = TILE) -> DataFrame:
    """``thin(close(linear_components(ink)))`` in one shuffle, with each pixel's number of branches: ``px, py, branches``.

    A pixel depends on those within reach of each step, so a tile is worked out from itself and a halo of all steps' reaches.
    """
    def run(b: np.ndarray) -> tuple[np.ndarray, ...]:
        b = _without_text(b, max_box)
        b = reduce(np.logical_or, [_at(b, i, j) for i, j in RING], b)
        b = reduce(np.logical_and, [_at(b, i, j) for i, j in RING], b)
        for _ in range(passes):
            for sides in HALVES:
                m, turns = _masks(b)
                n = np.bitwise_count(m)
                spared = [(m & sum(1 << k for k in s)) == sum(1 << k for k in s) for s in sides]
                b = b & ~((n >= 2) & (n <= 6) & (turns == 1) & ~spared[0] & ~spared[1])
        y, x = np.nonzero(b)
        return y, x, _masks(b)[1][y, x]

    return _by_tile(ink, max_box + 2 + 2 * passes + 1, size, "px long, py long, branches int", run)


def junctions(lines: DataFrame, radius: int = 4, size: int = TILE) -> DataFrame:
    """Road crossings of a thin line image ``px, py, branches``: ``j_id, x, y`` (pixels) ``, degree, mask``.

    Corner pixels that touch are one crossing, at their mean place. Its roads are where ink meets the square ring of ``radius`` pixels about it, as
    sectors of direction; neighbouring sectors are one road. Places with fewer than three roads are bends, not crossings.
    """
    hits = components(lines.where("branches >= 3").select("px", "py"), size)
    mid = hits.groupBy("component").agg(F.round(F.avg("px")).cast("long").alias("x"), F.round(F.avg("py")).cast("long").alias("y")).withColumnRenamed("component", "j_id")
    ring = [(i, j) for i in range(-radius, radius + 1) for j in range(-radius, radius + 1) if max(abs(i), abs(j)) == radius]

    def way(x: int, y: int) -> int:
        """``sector`` of a whole direction."""
        turns = 0
        while not (x > 0 and y >= 0):
            x, y, turns = y, -x, turns + 1
        return turns * 6 + sum(y * 1_000_000 >= x * t for t in TANGENTS)

    ways = [(i, j, np.int64(1 << way(i, j))) for i, j in ring]

    def met(key: tuple, mids: pd.DataFrame, ink: pd.DataFrame) -> pd.DataFrame:
        tx, ty = (int(k) for k in key)
        b = _grid(ink, tx, ty, radius, size)
        x, y = (mids[c].to_numpy(np.int64) - t * size + radius for c, t in (("x", tx), ("y", ty)))
        mask = np.zeros(len(x), np.int64)
        for i, j, bit in ways:
            mask |= np.where(b[y + j, x + i], bit, 0)
        return pd.DataFrame({"j_id": mids["j_id"], "x": mids["x"], "y": mids["y"], "mask": mask})

    at = mid.withColumn("tx", cell("x", size)).withColumn("ty", cell("y", size))
    seen = at.groupBy("tx", "ty").cogroup(tiled(lines, radius, size).groupBy("tx", "ty")).applyInPandas(met, "j_id long, x long, y long, mask long")
    begins = F.col("mask").bitwiseAND(F.lit((1 << SECTORS) - 1) - F.shiftleft("mask", 1).bitwiseOR(F.shiftright("mask", SECTORS - 1)).bitwiseAND(F.lit((1 << SECTORS) - 1)))
    return seen.withColumn("degree", F.bit_count(begins)).where("degree >= 3").select("j_id", "x", "y", "degree", "mask")


def scan(ink: DataFrame, passes: int = 2, max_box: int = 6, radius: int = 4) -> DataFrame:
    """From a map's ink to its crossings: text goes, gaps in strokes close, strokes thin to lines, corners become points."""
    return junctions(materialize(traced(ink, passes, max_box), "lines"), radius)
