"""Conditions that exclude candidates before they are examined."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import SECTORS, bearings_agree, cell, in_box, sector, sector_gap


@dataclass(frozen=True)
class Pruners:
    """Which conditions hold; each can be turned off, and loosened, on its own."""

    degree: bool = True
    degree_slack: int = 0  # by how much the number of roads may differ
    bearings: bool = True
    bearing_sectors: int = 1  # sectors of 15 degrees by which a road's direction may differ
    bearings_missing: int = 0  # roads of either point that may lack a partner
    pair_angle: bool = True
    angle_sectors: int = 1  # and the direction of the line between two points
    density: bool = False
    density_ratio: float = 2.0
    label: bool = False


def point_condition(p: Pruners, m: str = "m", s: str = "s") -> Column:
    """When a map point can be an image point: same number of roads, in like directions, under the same name."""
    ok = F.lit(True)
    if p.degree and p.degree_slack == 0:
        ok = ok & (F.col(f"{m}.degree") == F.col(f"{s}.degree"))
    elif p.degree:
        ok = ok & (F.abs(F.col(f"{m}.degree") - F.col(f"{s}.degree")) <= p.degree_slack)
    if p.bearings:
        ok = ok & bearings_agree(f"{m}.mask", f"{s}.mask", p.bearing_sectors, p.bearings_missing)
    if p.label:
        ok = ok & (F.col(f"{m}.label") == F.col(f"{s}.label"))
    return ok


def _wide(mask: np.ndarray, sectors: int) -> np.ndarray:
    for _ in range(sectors):
        mask = (mask | mask << 1 | mask >> (SECTORS - 1) | mask >> 1 | (mask & 1) << (SECTORS - 1)) & ((1 << SECTORS) - 1)
    return mask


def points_alike(p: Pruners, m: dict[str, np.ndarray], s: dict[str, np.ndarray]) -> np.ndarray:
    """``point_condition`` on arrays of equal length."""
    ok = np.ones(len(m["mask"]), bool)
    if p.degree:
        ok &= np.abs(m["degree"] - s["degree"]) <= p.degree_slack
    if p.bearings:
        a, b = m["mask"].astype(np.int64), s["mask"].astype(np.int64)
        for x, y in ((a, b), (b, a)):
            ok &= np.bitwise_count(x & ~_wide(y, p.bearing_sectors)) <= p.bearings_missing
    if p.label:
        ok &= (m["label"] == s["label"]) & (m["label"] != None)  # noqa: E711
    return ok


def pair_direction(x1, y1, x2, y2) -> Column:
    """Sector of the line from the first to the second point."""
    return sector(x2 - x1, y2 - y1)


def directions_near(a, b) -> Column:
    return sector_gap(a, b) <= 1


def density_grid(points: DataFrame, size: int) -> DataFrame:
    """Summed-area table of point counts: ``cx, cy, upto`` = points with cell numbers at most (cx, cy), over the full grid."""
    n = points.groupBy(cell("x", size).alias("cx"), cell("y", size).alias("cy")).agg(F.count("*").alias("n"))
    ends = n.agg(F.min("cx").alias("x0"), F.max("cx").alias("x1"), F.min("cy").alias("y0"), F.max("cy").alias("y1"))
    full = ends.where("x0 is not null").select(F.explode(F.sequence("x0", "x1")).alias("cx"), "y0", "y1").select("cx", F.explode(F.sequence("y0", "y1")).alias("cy"))
    run = lambda by, along: Window.partitionBy(by).orderBy(along).rowsBetween(Window.unboundedPreceding, 0)
    rows = full.join(n, ["cx", "cy"], "left").withColumn("row_sum", F.sum(F.coalesce("n", F.lit(0))).over(run("cy", "cx")))
    return rows.withColumn("upto", F.sum("row_sum").over(run("cx", "cy"))).select("cx", "cy", "upto")


def box_counts(pairs: DataFrame, points: DataFrame, size: int) -> DataFrame:
    """Points in the box of each pair ``(p1, p2, x1, y1, x2, y2)``, exact: the equi-join on cells replaces a range join.

    Boxes are put into the cells they touch. Right for short boxes, as pairs within a pyramid cell have.
    """
    spread = pairs.withColumn("cx", F.explode(F.sequence(cell(F.least("x1", "x2"), size), cell(F.greatest("x1", "x2"), size)))).withColumn(
        "cy", F.explode(F.sequence(cell(F.least("y1", "y2"), size), cell(F.greatest("y1", "y2"), size)))
    )
    at = points.select("x", "y", cell("x", size).alias("cx"), cell("y", size).alias("cy"))
    hit = spread.join(at, ["cx", "cy"]).where(in_box("x", "y", "x1", "y1", "x2", "y2"))
    return hit.groupBy(*pairs.columns).agg(F.count("*").alias("in_box"))
