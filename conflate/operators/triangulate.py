"""Delaunay triangles of control points."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from conflate.functions.exprs import cross2, incircle


def _turn(a, b, c) -> int:
    return (b[0] - a[0]) * (c[1] - a[1]) - (b[1] - a[1]) * (c[0] - a[0])


def _inside_circle(a, b, c, p) -> bool:
    """Whether p lies inside the circle of the counter-clockwise a, b, c; whole numbers, so exact."""
    (ax, ay), (bx, by), (cx, cy) = ((q[0] - p[0], q[1] - p[1]) for q in (a, b, c))
    a2, b2, c2 = ax * ax + ay * ay, bx * bx + by * by, cx * cx + cy * cy
    return a2 * (bx * cy - cx * by) - b2 * (ax * cy - cx * ay) + c2 * (ax * by - bx * ay) > 0


def delaunay_of(points: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """Counter-clockwise triangles, as index triples, of distinct points that do not all lie on a line.

    Points join one at a time in strips from left to right. Each is found by walking over the triangles from the last
    one, and the triangles around it whose circle holds it are replaced. A ghost triangle stands on the outer side of every hull
    edge, so no far-away helper points distort the hull. Four points on one circle keep whichever diagonal the
    order gives.
    """
    if len(points) < 3:
        return []
    x0, x1 = min(p[0] for p in points), max(p[0] for p in points)
    strips = max(1, int(len(points) ** 0.5))
    strip = lambda p: (p[0] - x0) * strips // (x1 - x0 + 1)
    order = sorted(range(len(points)), key=lambda k: (s := strip(points[k]), points[k][1] * (1 if s % 2 == 0 else -1), points[k][0]))
    a, b = order[:2]
    c = next((k for k in order[2:] if _turn(points[a], points[b], points[k])), None)
    if c is None:
        return []
    if _turn(points[a], points[b], points[c]) < 0:
        a, b = b, a
    ghost = -1
    apex: dict[tuple[int, int], int] = {}  # the third corner of the triangle to the left of an edge

    def put(u: int, v: int, w: int) -> None:
        apex[u, v], apex[v, w], apex[w, u] = w, u, v

    def holds(u: int, v: int, w: int, p) -> bool:
        """Whether the point conflicts with a triangle; beyond the hull edge, or on it, for a ghost."""
        if ghost in (u, v, w):
            while w != ghost:
                u, v, w = v, w, u
            e, f = points[u], points[v]
            side = _turn(e, f, p)
            return side > 0 or (side == 0 and min(e, f) <= p <= max(e, f))
        return _inside_circle(points[u], points[v], points[w], p)

    put(a, b, c)
    for u, v in ((b, a), (c, b), (a, c)):
        put(u, v, ghost)
    at = (a, b, c)
    for n in order:
        if n in (a, b, c):
            continue
        p = points[n]
        while ghost not in at:
            u, v, w = at
            across = next(((x, y) for x, y in ((u, v), (v, w), (w, u)) if _turn(points[x], points[y], p) < 0), None)
            if across is None:
                break
            at = (across[1], across[0], apex[across[1], across[0]])
        hole, todo, rim, gone = {frozenset(at)}, [at], [], []
        while todo:
            u, v, w = todo.pop()
            gone += [(u, v), (v, w), (w, u)]
            for x, y in ((u, v), (v, w), (w, u)):
                z = apex[y, x]
                other = frozenset((x, y, z))
                if other in hole:
                    continue
                if holds(y, x, z, p):
                    hole.add(other)
                    todo.append((y, x, z))
                else:
                    rim.append((x, y))
        for e in gone:
            del apex[e]
        for u, v in rim:
            put(u, v, n)
        x, y = next((u, v) for u, v in rim if ghost not in (u, v))
        at = (x, y, n)
    out = set()
    for (u, v), w in apex.items():
        if ghost not in (u, v, w):
            k = min(u, v, w)
            while u != k:
                u, v, w = v, w, u
            out.add((u, v, w))
    return sorted(out)


def delaunay(points: DataFrame, key: str = "map_id") -> DataFrame:
    """Delaunay triangles per ``key`` of ``points(key, p_id, x, y, u, v)``: ``key, tri_id, p0..2, x0.., y0.., u0.., v0..``.

    A map has some sixty control points, so a group is one small task. Of points at one place the smallest id counts;
    fewer than three points, or points on one line, give no triangle. The partner coordinates ride along, which
    makes the equivalent triangles on the other side.
    """
    kind = points.schema[key].dataType.simpleString()

    def run(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("p_id").drop_duplicates(subset=["x", "y"]).reset_index(drop=True)
        at = np.array(delaunay_of(list(zip(f["x"].tolist(), f["y"].tolist(), strict=True))), np.int64).reshape(-1, 3)
        corners = {f"{c}{i}": f[name].to_numpy()[at[:, i]] for c, name in zip("pxyuv", ("p_id", "x", "y", "u", "v"), strict=True) for i in range(3)}
        return pd.DataFrame({key: f[key].iloc[0], "tri_id": np.arange(len(at)), **corners})

    cols = ", ".join(f"{c}{i} long" for c in "pxyuv" for i in range(3))
    return points.select(key, "p_id", "x", "y", "u", "v").groupBy(key).applyInPandas(run, f"{key} {kind}, tri_id int, {cols}")


def delaunay_by_joins(points: DataFrame) -> DataFrame:
    """Triangles of a few points by definition: counter-clockwise triples whose circle holds no other point.

    Of the fourth power in the number of points; meant as a check of ``delaunay`` and for the points of one map.
    """
    cols = ["p_id", "x", "y", "u", "v"]
    p = [points.select(*[F.col(c).alias(f"{c[0]}{i}") for c in cols]) for i in range(3)]
    three = p[0].crossJoin(p[1]).crossJoin(p[2]).where("p0 < p1 and p0 < p2 and p1 <> p2").where(cross2("x0", "y0", "x1", "y1", "x2", "y2") > 0)
    other = points.select(F.col("x").alias("qx"), F.col("y").alias("qy"))
    return three.join(other, incircle("x0", "y0", "x1", "y1", "x2", "y2", "qx", "qy") > 0, "left_anti")


def min_angle(tri: DataFrame) -> Column:
    """Smallest angle of a triangle in degrees."""
    def angle(i: int, j: int, k: int) -> Column:
        ax, ay = F.col(f"x{j}") - F.col(f"x{i}"), F.col(f"y{j}") - F.col(f"y{i}")
        bx, by = F.col(f"x{k}") - F.col(f"x{i}"), F.col(f"y{k}") - F.col(f"y{i}")
        return F.degrees(F.abs(F.atan2((ax * by - ay * bx).cast("double"), (ax * bx + ay * by).cast("double"))))

    return F.least(angle(0, 1, 2), angle(1, 2, 0), angle(2, 0, 1))


def hull_edges(tri: DataFrame, key: tuple[str, ...] = ()) -> DataFrame:
    """Edges that only one triangle has: the border of the conflation area."""
    pairs = F.explode(F.array(*[F.struct(F.least(f"p{i}", f"p{j}").alias("a"), F.greatest(f"p{i}", f"p{j}").alias("b")) for i, j in ((0, 1), (1, 2), (0, 2))]))
    return tri.select(*key, pairs.alias("e")).groupBy(*key, F.col("e.a").alias("a"), F.col("e.b").alias("b")).agg(F.count("*").alias("n")).where("n = 1").drop("n")
