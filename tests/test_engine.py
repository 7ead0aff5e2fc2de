"""Worked examples, properties against brute force, and edge cases of the conflation engine."""

import collections
import math
import random
import struct

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from conflate.functions import exprs, sqlfuncs
from conflate.operators import evaluate as ev
from conflate.operators import exam, imagery, mapscan, match, pyramid, roadnet, triangulate, warp
from conflate.operators.components import connected_components
from conflate.operators.prune import Pruners
from conflate.plans import geometry, matching
from conflate.sources import io
from conflate.streaming import detections

DATA = "/root/testdata/sf0.001"
MAP = "map_id int, m_id long, px long, py long, degree int, mask long, mpp long"
IMG = "s_id long, x long, y long, degree int, mask long"


def maps(spark, pts, mpp=1000):
    """Map points (thousandths of a pixel) that lie at the given ground millimetres, y up."""
    return spark.createDataFrame([(1, i, x * 1000 // mpp, -y * 1000 // mpp, 3, 1, mpp) for i, (x, y) in enumerate(pts)], MAP)


def images(spark, pts):
    return spark.createDataFrame([(i, x, y, 3, 1) for i, (x, y) in enumerate(pts)], IMG)


def test_depth_of_the_worked_sizes():
    want = {(402, 10): 2, (591, 10): 2, (800, 10): 3, (1059, 10): 3, (1059, 28): 2, (1059, 57): 2, (5, 10): 0, (40, 10): 1, (39, 10): 0}
    assert {k: pyramid.depth(*k) for k in want} == want
    with pytest.raises(ValueError):
        pyramid.side(5)


def test_sectors_match_trigonometry(spark):
    rnd = random.Random(1)
    rows = [(rnd.randint(-200, 200), rnd.randint(-200, 200)) for _ in range(500)]
    rows = [r for r in rows if r != (0, 0)] + [(5, 0), (0, 5), (-5, 0), (0, -5)]
    got = spark.createDataFrame(rows, "dx long, dy long").select("dx", "dy", exprs.sector("dx", "dy").alias("s")).collect()
    for r in got:
        a = math.degrees(math.atan2(r.dy, r.dx)) % 360
        assert r.s == int(a // 15) or abs(a / 15 - round(a / 15)) < 1e-6


def test_acceptance_on_the_boundary(spark):
    m, s = maps(spark, [(i * 500_000, i * i * 90_000) for i in range(10)]), images(spark, [(i * 500_000, i * i * 90_000) for i in range(7)])
    p = Pruners(degree=False, bearings=False)
    ok = match.with_scale(m, s, alpha=0.7, pruners=p).collect()
    assert (0, 0, 7) in [(r.tx, r.ty, r.matched) for r in ok]
    scored = exam.score(spark.createDataFrame([(1, 0, 0)], "map_id int, tx long, ty long"), match.to_ground(m), s, 30_000, match.shift_place(), match.T_KEYS)
    assert exam.accept(scored, match.sizes(m), 0.7).count() == 1
    assert exam.accept(scored, match.sizes(m), 0.7, strict=True).count() == 0
    with pytest.raises(ValueError):
        exam.accept(scored, match.sizes(m), 70)


def test_vote_loses_nothing(spark):
    rnd = random.Random(7)
    pts = [(rnd.randrange(2_000_000), rnd.randrange(2_000_000)) for _ in range(40)]
    m = maps(spark, [(x + rnd.randint(-8000, 8000) - 300_000, y + rnd.randint(-8000, 8000)) for x, y in pts[:15]])
    s = images(spark, pts)
    p = Pruners(degree=False, bearings=False)
    key = lambda df: sorted(map(tuple, df.collect()))
    every = key(match.with_scale(m, s, pruners=p, prefilter=None))
    assert every != [] and all(key(match.with_scale(m, s, pruners=p, prefilter=f)) == every for f in ("tiles", "vote"))


def test_tiles_find_far_apart_maps_under_every_condition(spark):
    rnd = random.Random(17)
    rows = [(i, rnd.randrange(9_000_000), rnd.randrange(9_000_000), rnd.choice([3, 4]), 1 << rnd.randrange(24) | 1 << rnd.randrange(24)) for i in range(900)]
    s = spark.createDataFrame(rows, IMG)
    m = spark.createDataFrame(
        [(k, i, (x + rnd.randint(-9000, 9000)) // 2, -(y + rnd.randint(-9000, 9000)) // 2, d, a, 2000) for k, (lo, hi) in enumerate(((0, 3), (5, 9))) for i, x, y, d, a in rows if lo * 10**6 <= x < (lo + 1.5) * 10**6 and y < 3 * 10**6], MAP)
    key = lambda df: sorted(map(tuple, df.collect()))
    for p in (Pruners(), Pruners(degree_slack=1, bearing_sectors=2, bearings_missing=1), Pruners(bearings=False)):
        got = key(match.with_scale(m, s, pruners=p))
        assert got == key(match.with_scale(m, s, pruners=p, prefilter="vote")) and {r[0] for r in got} == {0, 1}


def test_rare_points_lose_no_place(spark):
    rnd = random.Random(37)
    pts = [(i * 120_000 + rnd.randint(-30_000, 30_000), j * 120_000 + rnd.randint(-30_000, 30_000)) for i in range(12) for j in range(12)]
    kinds = [(rnd.choice([3, 3, 3, 4, 5]), 1 << rnd.randrange(24)) for _ in pts]
    s = spark.createDataFrame([(i, *p, *k) for i, (p, k) in enumerate(zip(pts, kinds, strict=True))], IMG)
    m = spark.createDataFrame([(1, i, (pts[i][0] + rnd.randint(-5000, 5000)), -(pts[i][1] + rnd.randint(-5000, 5000)), *kinds[i], 1000) for i in range(30, 70)], MAP)
    every, few = match.with_scale(m, s).collect(), match.with_scale(m, s, order="rare_first").collect()
    assert set(few) < set(every) and match.rare_points(match.to_ground(m), s, 0.7).count() == 13
    assert all(any(abs(a.tx - b.tx) <= 60_000 and abs(a.ty - b.ty) <= 60_000 for b in few) for a in every)


def test_scan_finds_drawn_crossings(spark):
    ink = {(x, 50 + t) for x in range(100) for t in (0, 1, 2)} | {(30 + t, y) for y in range(100) for t in (0, 1, 2)} | {(70 + t, y) for y in range(50) for t in (0, 1, 2)}
    ink -= {(12, 50), (12, 51), (12, 52)}  # a gap that closing mends
    ink |= {(80 + i, 80 + j) for i in range(3) for j in range(2)}  # text
    got = mapscan.scan(spark.createDataFrame(sorted(ink), "px long, py long"), passes=3).collect()
    assert sorted((r.degree, abs(r.x - 31) <= 3 or abs(r.x - 71) <= 3, abs(r.y - 51) <= 3) for r in got) == [(3, True, True), (4, True, True)]
    four = next(r for r in got if r.degree == 4)
    assert all(any(four.mask >> ((a + o) % 24) & 1 for o in (-1, 0)) for a in (0, 6, 12, 18))


def test_triangle_overlay_of_one_affine_equals_the_plain_one(spark):
    px = spark.createDataFrame([(1, i, j, float(10 * i + j)) for i in range(8) for j in range(8)], "img_id int, px long, py long, v double")
    ctl = spark.createDataFrame([(1, k, x, y, x + 1, 7 - y) for k, (x, y) in enumerate(((0, 0), (7, 0), (0, 7), (7, 7), (3, 4)))], "map_id int, p_id long, x long, y long, u long, v long")
    tri = warp.coefficients(triangulate.delaunay(ctl)).withColumnRenamed("map_id", "img_id")
    one = spark.createDataFrame([(1, 1.0, 0.0, 1.0, 0.0, -1.0, 7.0)], "img_id int, a double, b double, c double, d double, e double, f double")
    key = lambda df: sorted((r.px, r.py, round(r.v, 6)) for r in df.collect())
    assert key(warp.overlay_triangles(px, px, tri, 0.25)) == key(warp.overlay(px, px, one, 0.25))


def test_loosened_bearings(spark):
    rnd = random.Random(19)
    rows = [(sum(1 << rnd.randrange(24) for _ in range(3)) & 0xFFFFFF, sum(1 << rnd.randrange(24) for _ in range(3)) & 0xFFFFFF) for _ in range(300)]

    def fits(a, b, sectors, missing):
        of = lambda v: [i for i in range(24) if v >> i & 1]
        gap = lambda i, j: min((i - j) % 24, (j - i) % 24)
        return all(sum(all(gap(i, j) > sectors for j in of(y)) for i in of(x)) <= missing for x, y in ((a, b), (b, a)))

    for sectors, missing in ((1, 0), (2, 0), (1, 1), (3, 2)):
        got = spark.createDataFrame(rows, "a long, b long").select("a", "b", exprs.bearings_agree("a", "b", sectors, missing).alias("ok")).collect()
        assert all(r.ok == fits(r.a, r.b, sectors, missing) for r in got)


def test_degenerate_inputs(spark):
    one, none = maps(spark, [(0, 0)]), maps(spark, [(0, 0)]).where("false")
    s = images(spark, [(10, 10), (10, 10), (900_000, 10)])
    p = Pruners(degree=False, bearings=False)
    assert match.with_scale(none, s, pruners=p).count() == 0
    assert match.with_scale(one, s, pruners=p).count() > 0
    assert match.with_scale(one, s.where("false"), pruners=p).count() == 0
    line = [(1, i, i * 10, i * 10, i, i) for i in range(4)]
    pts = spark.createDataFrame(line, "map_id int, p_id long, x long, y long, u long, v long")
    assert triangulate.delaunay(pts).count() == 0
    assert pyramid.solve(pyramid.map_pairs(maps(spark, [(0, 0), (0, 90)])).crossJoin(s.limit(1).selectExpr("x as x1", "y as y1", "x + 5 as x2", "y + 9 as y2"))).count() == 0


def test_shrinking_scale_is_rejected_one_to_one(spark):
    m = maps(spark, [(0, 0), (1_000_000, 900_000), (400_000, 700_000), (800_000, 100_000)])
    s = images(spark, [(0, 0), (20_000, 18_000)])
    assert pyramid.exhaustive(m, s, count_mode="paper").count() > 0
    assert pyramid.exhaustive(m, s, count_mode="one_to_one").count() == 0


def test_unknown_scale_finds_the_planted_transformation(spark):
    rnd = random.Random(3)
    pts = [(i * 120_000 + rnd.randint(-30_000, 30_000), j * 120_000 + rnd.randint(-30_000, 30_000)) for i in range(8) for j in range(8)]
    m, s = maps(spark, pts[10:40], mpp=4000), images(spark, pts)
    best = pyramid.best_unknown(m, s, pruners=Pruners(degree=False, bearings=False)).first()
    assert best.matched == 30 and abs(best.sx - 4) < 0.05 and abs(best.sy - 4) < 0.05


def test_unknown_scale_of_many_maps_at_once(spark):
    rnd = random.Random(23)
    pts = [(i * 120_000 + rnd.randint(-40_000, 40_000), j * 120_000 + rnd.randint(-40_000, 40_000)) for i in range(10) for j in range(10)]
    pick = {1: (pts[:34], 4000), 2: (pts[50:90], 2500), 3: ([(rnd.randrange(10**6), rnd.randrange(10**6)) for _ in range(60)], 3000)}
    rows = [(k, i, x * 1000 // mpp, -y * 1000 // mpp, 3, 1, mpp) for k, (p, mpp) in pick.items() for i, (x, y) in enumerate(p)]
    m, s = spark.createDataFrame(rows, MAP), images(spark, pts)
    p = Pruners(degree=False, bearings=False)
    best = {r.map_id: r for r in pyramid.best_unknown(m.where("map_id < 3"), s, pruners=p).collect()}
    assert {k: round(r.sx, 1) for k, r in best.items()} == {1: 4.0, 2: 2.5}
    alone = pyramid.best_unknown(m.where("map_id = 2"), s, pruners=p).first()
    assert (alone.sx, alone.matched) == (best[2].sx, best[2].matched)
    near = pyramid.match_unknown(m.where("map_id = 1"), s, pruners=p, scale_within=0.05).collect()
    assert near and all(abs(r.sx - 4) <= 0.2 and abs(r.sy - 4) <= 0.2 for r in near)
    known = spark.createDataFrame([(1, True), (2, False)], "map_id int, scale_known boolean")
    got = pyramid.guided(m.where("map_id < 3"), s, known, pruners=p).groupBy("map_id").count().collect()
    assert {r.map_id: r["count"] for r in got} == {1: 34, 2: 40}


def test_pyramid_of_clustered_points_has_small_cells(spark):
    rnd = random.Random(29)
    pts = [(rnd.randrange(10**6) + far, rnd.randrange(10**6)) for far in (0, 10**10) for _ in range(200)]
    cells, k, _ = pyramid.build(images(spark, pts))
    assert k > pyramid.depth(400, 10) and max(r["count"] for r in cells.groupBy("code").count().collect()) < 100


def test_swapped_sides_turn_back(spark):
    rnd = random.Random(31)
    rows = [(1, i, rnd.randrange(10**6), rnd.randrange(10**6)) for i in range(20)]
    pts = spark.createDataFrame([(*r, 2 * r[2] + 5, 3 * r[3] - 7) for r in rows], "map_id int, p_id long, x long, y long, u long, v long")
    back = warp.swap_sides(pts)
    moved = warp.warp_points(back.select("map_id", "p_id", "x", "y"), warp.coefficients(triangulate.delaunay(back)), ["map_id"]).collect()
    assert len(moved) == 20 and all(abs(r.wx - rows[r.p_id][2]) <= 1 and abs(r.wy - rows[r.p_id][3]) <= 1 for r in moved)


def test_length_shares_of_known_offsets(spark):
    seg = "seg_id long, ax long, ay long, bx long, by long"
    ref = spark.createDataFrame([(1, 0, 0, 400_000, 0)], seg)
    conf = spark.createDataFrame([(1, 0, 3_000, 300_000, 3_000), (2, 0, 10_000, 100_000, 10_000)], seg)
    got = {r.x_mm: r.share for r in ev.positional_length(conf.withColumn("piece", F.lit(0)), ref).collect()}
    assert (got[3600], got[7200], got[10800], got[None]) == (0.75, 0.75, 1.0, 0.0)


def test_whole_chain_improves_roads(spark):
    from conflate.plans import geometry

    ref, before, after = geometry.conflated_maps(spark, "/root/testdata/sf0.01")
    shares = {n: {r.x_mm: r.share for r in ev.positional_length(ev.split_segments(x, 30_000), ref).collect()} for n, x in (("before", before), ("after", after))}
    assert shares["after"][10800] > 0.95 > shares["before"][10800] and ref.count() > 500


def test_delaunay_circles_are_empty_and_counts_fit():
    rnd = random.Random(5)
    for n in (3, 4, 10, 60):
        pts = list({(rnd.randrange(1000), rnd.randrange(1000)) for _ in range(n)})
        tri = triangulate.delaunay_of(pts)
        edges = [frozenset(e) for t in tri for e in ((t[0], t[1]), (t[1], t[2]), (t[0], t[2]))]
        hull = sum(edges.count(e) == 1 for e in set(edges))
        assert len(tri) == 2 * len(pts) - 2 - hull
        for a, b, c in tri:
            assert not any(triangulate._inside_circle(pts[a], pts[b], pts[c], p) for p in pts)
    grid = [(i, j) for i in range(4) for j in range(4)]
    assert len(triangulate.delaunay_of(grid)) == 18


def test_warp_maps_controls_onto_partners(spark):
    rnd = random.Random(9)
    rows = [(1, i, rnd.randrange(10**6), rnd.randrange(10**6), rnd.randrange(10**6), rnd.randrange(10**6)) for i in range(25)]
    pts = spark.createDataFrame(rows, "map_id int, p_id long, x long, y long, u long, v long")
    tri = warp.coefficients(triangulate.delaunay(pts))
    moved = warp.warp_points(pts.select("map_id", "p_id", "x", "y"), tri, ["map_id"]).collect()
    want = {r[1]: r[4:] for r in rows}
    assert len(moved) == 25 and all(abs(r.wx - want[r.p_id][0]) <= 1 and abs(r.wy - want[r.p_id][1]) <= 1 for r in moved)


def test_buffer_example(spark):
    seg = "seg_id long, ax long, ay long, bx long, by long"
    ref = spark.createDataFrame([(1, 0, 0, 0, 100_000), (2, 50_000, 0, 150_000, 0)], seg)  # AB upright, CD level
    conf = spark.createDataFrame([(1, 50_000, 3_000, 150_000, 3_000), (2, 30_000, 20_000, 30_000, 90_000)], seg)
    assert [r.seg_id for r in ev.road_matches(ref, conf, 5_400).collect()] == [2]
    assert [r.seg_id for r in ev.road_matches(conf, ref, 5_400).collect()] == [1]


def test_amplification(spark):
    assert spark.range(1).select(ev.amplified(F.lit(2.0), F.lit(4.17), F.lit(0.3))).first()[0] == 27.8


def test_pair_measures(spark):
    k = "map_id int, m_id long, s_id long"
    ret = spark.createDataFrame([(1, 1, 1), (1, 2, 3), (1, 4, 4)], k)
    rel = spark.createDataFrame([(1, i, i) for i in range(1, 6)] + [(2, 1, 1)], k)
    rows = {r.map_id: r for r in ev.pair_pr(ret, rel, spark.createDataFrame([(1,), (2,)], "map_id int")).collect()}
    assert (rows[1].precision, rows[1].recall) == (0.666667, 0.4)
    assert rows[2].precision is None and rows[2].recall == 0


def test_components_against_union_find(spark):
    rnd = random.Random(2)
    es = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(160)]
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in es:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(es, "src long, dst long")).collect()}
    assert all(got.get(n, n) == root(n) for e in es for n in e)


def test_morphology_and_thinning(spark):
    ink = {(x, y) for x in range(20) for y in range(3)} | {(x, y) for x in range(9, 12) for y in range(-10, 12)} | {(40, 40), (41, 40)}
    df = spark.createDataFrame(sorted(ink), "px long, py long")
    px = lambda d: {(r.px, r.py) for r in d.collect()}
    near = lambda p: {(p[0] + i, p[1] + j) for i in (-1, 0, 1) for j in (-1, 0, 1)}
    assert px(mapscan.dilate(df)) == set().union(*map(near, ink))
    assert px(mapscan.erode(df)) == {p for p in ink if near(p) <= ink}
    thin = px(mapscan.thin(df, 2))
    assert thin < ink and len(thin) < len(ink) / 2
    assert px(mapscan.linear_components(df)) == ink - {(40, 40), (41, 40)}


def test_scan_by_tiles_equals_steps_over_whole_images(spark):
    rnd = random.Random(52)
    ink = {(x, 10 * k + rnd.randint(0, 1)) for k in range(-2, 3) for x in range(-30, 30) if rnd.random() < 0.95} | {(14 * k, y) for k in range(-2, 3) for y in range(-25, 25)}
    ink |= {(rnd.randint(-30, 30), rnd.randint(-25, 25)) for _ in range(150)}
    df = spark.createDataFrame(sorted(ink) + sorted(ink)[:5], "px long, py long")
    px = lambda d: {(r.px, r.py) for r in d.collect()}
    up = {}
    for p in ink:
        if p in up:
            continue
        seen, todo = {p}, [p]
        while todo:
            x, y = todo.pop()
            new = {(x + i, y + j) for i in (-1, 0, 1) for j in (-1, 0, 1)} & ink - seen
            seen |= new
            todo += new
        first = min(seen, key=lambda q: q[::-1])
        up |= {q: ((first[1] + 1_000_000) * 4_000_000 + first[0] + 1_000_000, max(max(c) - min(c) for c in zip(*seen, strict=True))) for q in seen}
    for size in (16, 37, mapscan.TILE):
        assert {(r.px, r.py): r.component for r in mapscan.components(df, size).collect()} == {p: c for p, (c, _) in up.items()}
        assert px(mapscan.linear_components(df, 6, size)) == {p for p, (_, box) in up.items() if box >= 6}
    lines = mapscan.thin(mapscan.close(mapscan.linear_components(df)), 2)
    want, corners = px(lines), px(mapscan.corners(lines))
    for size in (16, mapscan.TILE):
        got = mapscan.traced(df, size=size)
        assert px(got) == want and px(got.where("branches >= 3")) == corners and corners and got.count() == len(want)
    places = [{tuple(r) for r in mapscan.junctions(mapscan.traced(df), 4, size).collect()} for size in (16, mapscan.TILE)]
    assert places[0] == places[1] and places[0]


def test_pairs_in_reach_equal_the_join_of_all_pairs(spark):
    rnd = random.Random(53)
    pts = [(rnd.randint(-900_000, 900_000), rnd.randint(-500_000, 700_000), rnd.choice([3, 3, 4]), 1 << rnd.randrange(24)) for _ in range(150)]
    s = spark.createDataFrame([(i, *p) for i, p in enumerate(pts)], IMG).withColumn("code", F.col("s_id") % 3)
    m = spark.createDataFrame([(k, i, pts[i][0] // (2 + k), -pts[i][1] // 2, *pts[i][2:], 2000) for k in (1, 2) for i in range(25 * k, 25 * k + 14)], MAP)
    mp = pyramid.map_pairs(m)
    keys = lambda df: sorted(tuple(r) for r in df.select(*pyramid.PAIR_KEYS).collect())
    for p in (Pruners(), Pruners(degree=False, bearing_sectors=3), Pruners(degree_slack=1, bearings=False, angle_sectors=2), Pruners(bearings=False, pair_angle=False)):
        for new_only in (False, True):
            want = keys(pyramid.solve(pyramid.pair_candidates(mp, pyramid.pairs_at(s.withColumn("code", F.col("code")), 1, 0, 4, new_only), p)))
            got = keys(pyramid.solve(pyramid.candidates_in_reach(mp, s.withColumn("child", F.col("code")), p, new_only)))
            assert got == want and want
    assert pyramid.candidates_in_reach(mp, s.withColumn("child", F.col("code")).where("false"), Pruners()).count() == 0


def test_vector_median_against_all_pairs(spark):
    rnd = random.Random(4)
    rows = [(1, i, rnd.randint(-9, 9), rnd.randint(-9, 9)) for i in range(31)]
    got = imagery.vector_median(spark.createDataFrame(rows, "g int, v_id long, dx long, dy long"), ["g"]).first()
    cost = {r[1]: sum(abs(r[2] - q[2]) + abs(r[3] - q[3]) for q in rows) for r in rows}
    assert got.cost == min(cost.values()) and got.v_id == min(i for i, c in cost.items() if c == got.cost)


def test_intersections_skip_segments_of_no_length(spark):
    seg = spark.createDataFrame([(1, 0, 1, 0, 0, 5, 0), (2, 0, 2, 0, 0, 0, 5), (3, 0, 3, 0, 0, -5, 0), (4, 0, 4, 0, 0, 0, 0)], "seg_id long, a long, b long, ax long, ay long, bx long, by long")
    r = roadnet.intersections(seg).collect()
    assert [(x.s_id, x.degree, x.bearings) for x in r] == [(0, 3, [0, 6, 12])]


def test_randomised_search_tries_some_pairs_of_the_exhaustive_one(spark):
    rnd = random.Random(43)
    pts = [(rnd.randrange(3_000_000), rnd.randrange(3_000_000)) for _ in range(10)]
    m, s = maps(spark, pts[:4]), images(spark, pts)
    every, some = (pyramid.exhaustive(m, s, alpha=1.0, count_mode="one_to_one", trials=n).collect() for n in (None, 2))
    assert {(r.m1, r.m2) for r in every} == {(a, b) for a in range(4) for b in range(a + 1, 4)}
    assert set(some) < set(every) and len({(r.m1, r.m2) for r in some}) == 2
    assert all((r.s1, r.s2) == (r.m1, r.m2) for r in every)


def test_template_search_near_and_over_the_whole_image(spark):
    pts = spark.createDataFrame([(1, [0, 6, 12], 48, 51), (2, [3, 9, 18, 21], 91, 38)], "s_id long, bearings array<int>, px long, py long")
    true = {1: (50, 50), 2: (90, 40)}
    tmpl = imagery.cross_template(pts)
    ink = spark.createDataFrame(sorted({(true[r.s_id][0] + r.i, true[r.s_id][1] + r.j) for r in tmpl.collect()}), "px long, py long")
    for radius in (3, None):
        assert {r.s_id: (r.dx, r.dy, r.score) for r in imagery.match_template(pts, ink, tmpl, radius).collect()} == {1: (2, -1, 1.0), 2: (-1, 2, 1.0)}
    px = lambda t: {tuple(r) for r in t.collect()}
    thin, wide, square = px(tmpl), px(imagery.cross_template(pts, width=1)), px(imagery.cross_template(pts, use_direction=False))
    assert wide == {(k, i + a, j + b) for k, i, j in thin for a in (-1, 0, 1) for b in (-1, 0, 1)} and thin <= square and len(square) == 2 * 81
    assert all(r.score < 1 for r in imagery.match_template(pts, ink, imagery.cross_template(pts, use_direction=False)).collect())


def test_vector_data_moves_towards_the_image(spark):
    from conflate.plans import media
    from conflate.sources.fixtures import distort, network

    n = network(spark, DATA)
    true = {r.s_id: (r.x, r.y) for r in n.points().collect()}
    off = lambda k, x, y: abs(x - true[k][0]) + abs(y - true[k][1])
    before = {r.a: off(r.a, r.ax, r.ay) for r in distort(n.segments, n.columns).collect() if r.a in true}
    after = {r.s_id: off(r.s_id, r.wx, r.wy) for r in media.q_vector_conflated(spark, DATA).collect()}
    both = before.keys() & after.keys()
    assert len(both) > 20 and sum(after[k] for k in both) * 10 < sum(before[k] for k in both)


def test_points_by_cell_are_read_by_range(spark, tmp_path):
    rnd = random.Random(47)
    cells, k, _ = pyramid.build(images(spark, [(rnd.randrange(10**6), rnd.randrange(10**6)) for _ in range(300)]))
    want = [(r.code, r.s_id) for r in cells.collect()]
    io.save_points(cells, str(tmp_path / "cells"), 1, k)
    for lo, hi in ((0, 4**k - 1), (3, 9), (5, 5), (4 ** (k - 1), 2 * 4 ** (k - 1) - 1)):
        got = io.load_cells(spark, str(tmp_path / "cells"), lo, hi, 1, k)
        assert sorted((r.code, r.s_id) for r in got.collect()) == sorted(p for p in want if lo <= p[0] <= hi)


def test_wkb_of_points(spark):
    got = io.to_wkb(spark.createDataFrame([(1, 1, 2), (2, -3, 0)], "s_id long, x long, y long")).collect()
    assert bytes(got[0].wkb).hex() == "0101000000000000000000f03f0000000000000040"
    assert struct.unpack("<BIdd", bytes(got[1].wkb)) == (1, 1, -3.0, 0.0)


def test_quantile_preview_against_sorted_values(spark):
    from conflate.plans import media

    values, nodes = collections.defaultdict(list), collections.defaultdict(set)
    for r in spark.read.parquet(f"{DATA}/events.parquet").select("event_type", "user_id", "value").collect():
        values[r.event_type].append(r.value)
        nodes[r.event_type].add(r.user_id)
    got = media.q_residual_quantiles(spark, DATA).collect()
    assert {r.event_type for r in got} == set(values)
    for r in got:
        v, n = sorted(values[r.event_type]), len(values[r.event_type])
        assert (r.median, r.p95) == (v[math.ceil(n * 0.5) - 1], v[math.ceil(n * 0.95) - 1])
        assert abs(r.nodes - len(nodes[r.event_type])) <= 0.15 * len(nodes[r.event_type])


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    r = spark.sql("select cell_depth(1059, 10) as d, angle_diff(350, 10) as a, cell_id(-1, 10) as c, bearing_deg(0, -1) as b").first()
    assert (r.d, r.a, r.c, r.b) == (3, 20, -1, 270)


def test_table_functions(spark):
    from conflate.functions import udtf

    udtf.register(spark)
    assert [tuple(r) for r in spark.sql("select * from ancestors(27, 2, 4)").collect()] == [(0, 1), (1, 6), (2, 27)]
    assert [tuple(r) for r in spark.sql("select * from line_pixels(0, 0, 2, 1)").collect()] == [(0, 0), (1, 0), (2, 1)]


def test_stream_equals_batch(spark, tmp_path):
    ev_ = spark.read.parquet(f"{DATA}/events.parquet")
    ev_.repartitionByRange(3, "ts").write.parquet(str(tmp_path / "in"))
    q = detections.windowed(detections.replay(spark, str(tmp_path / "in")), delay="40 days").writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    key = lambda df: sorted(map(tuple, df.collect()))
    assert key(spark.table("w")) == key(detections.windowed(ev_))


def test_vote_stream_equals_batch(spark, tmp_path):
    pts = [(i * 700_000, i * i * 500_000) for i in range(6)]
    m, s = match.to_ground(maps(spark, pts)), images(spark, pts)
    m.repartition(2).write.parquet(str(tmp_path / "m"))
    q = detections.vote_stream(spark.readStream.schema(m.schema).parquet(str(tmp_path / "m")), s, 0.7, 30_000, 6).writeStream.format("memory").queryName("v").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    assert [(r.cx, r.cy, r.voters) for r in spark.table("v").collect()] == [(0, 0, 6)]


def test_entry_imports_and_flagship(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0


def test_global_affine_of_sums_beyond_64_bits(spark):
    far = 4_000_000_000
    rows = [(x * far, y * far, 2 * x * far + 5, 3 * y * far - 7) for x in range(3) for y in range(3)]
    a, b, _, d, e, _ = warp.global_affine(spark.createDataFrame(rows, "x long, y long, u long, v long")).first()
    assert [round(v, 6) for v in (a, b, d, e)] == [2, 0, 0, 3]


def test_ambiguity_counts_places_without_all_pairs(spark, monkeypatch):
    """A window of a lattice fits as often as brute force says, and no shift is examined that too few points vote for."""
    monkeypatch.setattr(match, "shift_candidates", None)
    assert matching.Q["q_ambiguity_unique"](spark, "/root/testdata/sf0.001").first().places == 1


def test_depth_of_a_table_of_orders(spark):
    df = geometry.Q["q_depth"](spark, "/root/testdata/sf0.01")
    assert df.inputFiles()[0].endswith("orders.parquet")
    rows = df.collect()
    assert len({r.depth for r in rows}) > 1 and all(r.depth == pyramid.depth(r.points, r.per_cell) for r in rows)


def test_nine_copies_of_image_points_are_never_broadcast(spark, tmp_path):
    """A file of few bytes and many rows: its size alone would have it broadcast."""
    spark.range(20_000).selectExpr("id as s_id", "0L as x", "0L as y").write.parquet(f"{tmp_path}/s")
    moved = spark.range(5).selectExpr("id as m_id", "1 as z", "id * 1000 as x", "id as y")
    plan = exam.near(moved, spark.read.parquet(f"{tmp_path}/s"), 30_000, ["z"])._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_first_exam_in_arrays_loses_no_transformation():
    """No place within delta of a point is called far, at any coarseness, and candidates that reach alpha all stay; most others go."""
    r = np.random.default_rng(7)
    gx, gy = np.meshgrid(np.arange(20), np.arange(20))
    x, y = ((g * 120_000 + r.integers(-30_000, 30_000, g.shape)).ravel() for g in (gx, gy))
    near = lambda px, py: ((px[:, None] - x) ** 2 + (py[:, None] - y) ** 2 <= 30_000**2).any(axis=1)
    px, py = r.integers(-90_000, 2_500_000, 3000), r.integers(-90_000, 2_500_000, 3000)
    for most in (1 << 27, 5000, 50):
        far = pyramid.NearGrid.of(x, y, 30_000, most).far(px.astype(float), py.astype(float))
        assert not (far & near(px, py)).any() and (most < 100 or far.any())
    assert pyramid.NearGrid.of(x[:0], y[:0], 30_000).far(px, py).all()
    at = r.choice(400, 40, replace=False)
    mx, my = x[at] / 2.5, y[at] / 2.5
    mx[:8] += 40_000  # a fifth lies elsewhere
    n = 2000
    c = pd.DataFrame({"map_id": r.choice([1, 2], n), "sx": r.uniform(2.4, 2.6, n), "sy": r.uniform(2.4, 2.6, n), "tx": r.uniform(-60_000, 60_000, n), "ty": r.uniform(-60_000, 60_000, n)})
    c.loc[:99, ["sx", "sy", "tx", "ty"]] = [2.5, 2.5, 0, 0]
    grid = pyramid.NearGrid.of(x, y, 30_000)
    kept = pyramid.still_possible(c, {k: (mx, my, 12) for k in (1, 2)}, grid)
    hits = np.array([near(np.floor(a.sx * mx + a.tx), np.floor(a.sy * my + a.ty)).sum() for a in c.itertuples()])
    assert kept[hits >= 28].all() and kept[:100].all() and kept.mean() < 0.5


def test_image_points_move_once_for_all_maps(spark):
    """Maps of very different extents, and one beyond a tile of shifts: the same shifts as without tiles, and no image point is multiplied by maps."""
    import random

    from conflate.operators import match

    rnd = random.Random(61)
    image = [(i, rnd.randrange(6_000_000), rnd.randrange(6_000_000)) for i in range(300)]
    s = spark.createDataFrame([(i, x, y, 3 + i % 2, 1 << i % 4) for i, x, y in image], "s_id long, x long, y long, degree int, mask int")
    rows = []
    for map_id, wide in enumerate((900_000, 2_500_000, 5_000_000)):
        inside = [p for p in image if p[1] < wide and p[2] < wide]
        rows += [(map_id, i, x + rnd.randrange(-9000, 9000), 1000 - y, 3 + i % 2, 1 << i % 4, 1000) for i, x, y in inside]
    m = spark.createDataFrame(rows, "map_id int, m_id long, px long, py long, degree int, mask int, mpp int")
    g = match.to_ground(m)
    plan = match.tile_candidates(g, s, match.ALPHA, match.DELTA)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    tiles, plain = ({tuple(r) for r in match.with_scale(m, s, prefilter=p).collect()} for p in ("tiles", None))
    assert tiles == plain and {r[0] for r in tiles} == {0, 1, 2}
    empty = match.tile_candidates(g.where("false"), s, match.ALPHA, match.DELTA)
    assert empty.count() == 0
