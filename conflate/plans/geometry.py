"""Registered queries of the pyramid, unknown scale, rubber sheeting and road measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.functions.exprs import idiv
from conflate.operators import evaluate as ev
from conflate.operators import pyramid as py
from conflate.operators import triangulate as tr
from conflate.operators import warp
from conflate.operators.match import to_ground
from conflate.operators.prune import Pruners, box_counts, density_grid, directions_near, pair_direction
from conflate.plans import sql_text as t
from conflate.plans.matching import ONE, known_pairs, one_map, world
from conflate.plans.materialize import materialize
from conflate.sources.fixtures import BLOCK, WIN_H, distort, network

Q: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


_C = "with " + t.net("customer", "c")
_ONE = f"with {t.planted((1,))}, m as (select * from mp where map_id = {ONE})"
_FRAME = ", fr as (select min(x) as x0, min(y) as y0, greatest(max(x) - min(x), max(y) - min(y)) + 1 as ext, count(*) as n from c_pts), " \
    "dp as (select *, case when n < 40 then 0 else cast(floor(log(n / 10.0) / log(4) + 1e-9) as int) end as k from fr), " \
    "cl as (select p.*, k, (x - x0) * (1::bigint << k) // ext as gc, (y - y0) * (1::bigint << k) // ext as gr from c_pts p, dp), " \
    "cells as (select *, coalesce(list_sum(list_transform(range(0, k), lambda i: (((gr >> i::int) & 1) * 2 + ((gc >> i::int) & 1)) * (1::bigint << (2 * i)::int))), 0)::bigint as code from cl)"
_CELLS = _C + _FRAME


@query("q_depth", "with s as (select o_custkey % 200 as district, count(*) as points from orders group by all), n(per_cell) as (values (10), (28), (57)) "
       "select district, points, per_cell, greatest(0, cast(floor(log(points / per_cell) / log(4) + 1e-9) as int)) as depth from s, n")
def q_depth(spark, d):
    """Deepest level for the orders of each district of customers, by points a cell."""
    s = spark.read.parquet(f"{d}/orders.parquet").groupBy((F.col("o_custkey") % 200).alias("district")).agg(F.count("*").alias("points"))
    n = s.select("*", F.explode(F.array(*[F.lit(k) for k in (10, 28, 57)])).alias("per_cell"))
    return n.withColumn("depth", py.depth_column(F.col("points"), F.col("per_cell")))


@query("q_cell_ids", _CELLS + " select s_id, code from cells")
def q_cell_ids(spark, d):
    return py.build(network(spark, d).points())[0].select("s_id", "code")


@query("q_level_counts", _CELLS + ", l as (select unnest(range(0, k + 1)) as level, k, code from cells), c as (select level, code // (4 ** (k - level))::bigint as cell, count(*) as n from l group by all) select cast(level as int) as level, count(*) as cells, cast(sum(n * (n - 1)) as bigint) as pairs from c group by level")
def q_level_counts(spark, d):
    """Cells and ordered pairs at each level of the pyramid."""
    cells, k, _ = py.build(network(spark, d).points())
    out = None
    for level in range(k + 1):
        n = cells.groupBy(idiv("code", 4 ** (k - level)).alias("cell")).agg(F.count("*").alias("n"))
        one = n.agg(F.count("*").alias("cells"), F.sum(F.col("n") * (F.col("n") - 1)).alias("pairs")).select(F.lit(level).alias("level"), "cells", "pairs")
        out = one if out is None else out.union(one)
    return out


@query("q_cell_pairs", _CELLS + " select a.s_id as s1, b.s_id as s2 from cells a join cells b on a.code = b.code and a.s_id <> b.s_id")
def q_cell_pairs(spark, d):
    cells, k, _ = py.build(network(spark, d).points())
    return py.pairs_at(cells, k, k).select("s1", "s2")


@query("q_cell_pairs_both_spaces", _ONE + ", b as (select min(gx) as x0, min(gy) as y0, greatest(max(gx) - min(gx), max(gy) - min(gy)) + 1 as ext from m), q as (select m_id, (gx - x0) * 2 // ext as c, (gy - y0) * 2 // ext as r from m, b) select a.m_id as m1, z.m_id as m2 from q a join q z on a.c = z.c and a.r = z.r and a.m_id < z.m_id")
def q_cell_pairs_both_spaces(spark, d):
    """The pyramid laid over the map's own points as well: pairs of map points in one cell of level 1."""
    m, _ = one_map(spark, d)
    p = m.select(F.col("m_id"), F.col("gx").alias("x"), F.col("gy").alias("y"))
    at = p.withColumn("cell", py.cell_code("x", "y", py.Frame.around(p), 1))
    a, b = at.select("cell", F.col("m_id").alias("m1")), at.select("cell", F.col("m_id").alias("m2"))
    return a.join(b, "cell").where("m1 < m2").select("m1", "m2")


@query("q_box_density", _CELLS + ", pr as (select a.s_id as s1, b.s_id as s2, a.x as x1, a.y as y1, b.x as x2, b.y as y2 from cells a join cells b on a.code = b.code and a.s_id <> b.s_id) "
       "select s1, s2, count(*) as in_box from pr join c_pts p on p.x between least(x1, x2) and greatest(x1, x2) and p.y between least(y1, y2) and greatest(y1, y2) group by all")
def q_box_density(spark, d):
    pts = network(spark, d).points()
    cells, k, _ = py.build(pts)
    pairs = py.pairs_at(cells, k, k).select("s1", "s2", "x1", "y1", "x2", "y2")
    return box_counts(pairs, pts, 240_000).select("s1", "s2", "in_box")


@query("q_density_grid", _C + ", g as (select floor(x / 480000)::bigint as cx, floor(y / 480000)::bigint as cy, count(*) as n from c_pts group by all), f as (select a.cx, b.cy from (select unnest(range((select min(cx) from g), (select max(cx) + 1 from g))) as cx) a, (select unnest(range((select min(cy) from g), (select max(cy) + 1 from g))) as cy) b) "
       "select f.cx, f.cy, cast((select coalesce(sum(n), 0) from g where g.cx <= f.cx and g.cy <= f.cy) as bigint) as upto from f")
def q_density_grid(spark, d):
    return density_grid(network(spark, d).points(), 480_000)


_MPAIRS = ", mq as (select a.m_id as m1, b.m_id as m2, b.gx - a.gx as dx, b.gy - a.gy as dy, a.degree as d1, b.degree as d2 from m a join m b on a.m_id < b.m_id)"
_IPAIRS = ", sq as (select a.s_id as s1, b.s_id as s2, b.x - a.x as dx, b.y - a.y as dy, a.degree as d1, b.degree as d2 from cells a join cells b on a.code = b.code and a.s_id <> b.s_id)"


def _both(spark, d) -> tuple[DataFrame, DataFrame]:
    m, s = one_map(spark, d)
    a, b = (m.select(*[F.col(c).alias(f"{c}{i}") for c in ("m_id", "gx", "gy", "degree")]) for i in (1, 2))
    mq = a.join(b, F.col("m_id1") < F.col("m_id2")).select(F.col("m_id1").alias("m1"), F.col("m_id2").alias("m2"), (F.col("gx2") - F.col("gx1")).alias("mdx"), (F.col("gy2") - F.col("gy1")).alias("mdy"), F.col("degree1").alias("k1"), F.col("degree2").alias("k2"))
    cells, k, _ = py.build(s)
    sq = py.pairs_at(cells, k, k).select("s1", "s2", (F.col("x2") - F.col("x1")).alias("dx"), (F.col("y2") - F.col("y1")).alias("dy"), F.col("degree1").alias("k1"), F.col("degree2").alias("k2"))
    return mq, sq


@query("q_map_pairs", _ONE + _MPAIRS + " select m1, m2, dx, dy from mq")
def q_map_pairs(spark, d):
    return _both(spark, d)[0].select("m1", "m2", F.col("mdx").alias("dx"), F.col("mdy").alias("dy"))


@query("q_length_pairs", _ONE + _FRAME + _MPAIRS + _IPAIRS + " select m1, m2, s1, s2 from mq join sq on abs(mq.dx - sq.dx) <= 30000 and abs(mq.dy - sq.dy) <= 30000")
def q_length_pairs(spark, d):
    """Pairs whose ground vectors agree within 30 m in each coordinate: a bucketed equi-join instead of a range join."""
    mq, sq = _both(spark, d)
    from conflate.functions.exprs import around, cell

    m = mq.withColumn("o", F.explode(around())).withColumn("bx", cell("mdx", 30_000) + F.col("o.i")).withColumn("by", cell("mdy", 30_000) + F.col("o.j"))
    s = sq.withColumn("bx", cell("dx", 30_000)).withColumn("by", cell("dy", 30_000))
    return s.join(m, ["bx", "by"]).where((F.abs(F.col("mdx") - F.col("dx")) <= 30_000) & (F.abs(F.col("mdy") - F.col("dy")) <= 30_000)).select("m1", "m2", "s1", "s2")


@query("q_pair_angle", _ONE + _FRAME + _MPAIRS + _IPAIRS + f", a as (select *, {t.sector('dx', 'dy')} as dir from mq), b as (select *, {t.sector('dx', 'dy')} as dir from sq) "
       "select m1, m2, count(*) as n from a join b on a.d1 = b.d1 and a.d2 = b.d2 and least(abs(a.dir - b.dir), 24 - abs(a.dir - b.dir)) <= 1 group by all")
def q_pair_angle(spark, d):
    """Image pairs that each map pair can stand for by degrees and direction."""
    mq, sq = _both(spark, d)
    z = F.lit(0)
    a = mq.withColumn("md", pair_direction(z, z, F.col("mdx"), F.col("mdy")))
    b = sq.withColumn("sd", pair_direction(z, z, F.col("dx"), F.col("dy")))
    return a.join(b, ["k1", "k2"]).where(directions_near("md", "sd")).groupBy("m1", "m2").agg(F.count("*").alias("n"))


@query("q_solve_transform", _ONE + ", tp as (select a.m_id as m1, b.m_id as m2, a.px as mx1, -a.py as my1, b.px as mx2, -b.py as my2, s.x as x1, s.y as y1, z.x as x2, z.y as y2 from m a join m b on a.m_id < b.m_id and a.m_id >= 0 join img s on s.s_id = a.m_id join img z on z.s_id = b.m_id) "
       "select m1, m2, round((x2 - x1) / (mx2 - mx1), 6) as sx, round((y2 - y1) / (my2 - my1), 6) as sy from tp where mx1 <> mx2 and my1 <> my2 and (x2 - x1) / (mx2 - mx1) > 0 and (y2 - y1) / (my2 - my1) > 0")
def q_solve_transform(spark, d):
    """Scales that the true pairs of points give; a thousand times a scale is millimetres a pixel."""
    m, s = one_map(spark, d)
    mp = py.map_pairs(m).where("m1 >= 0")
    a = s.select(F.col("s_id").alias("m1"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    b = s.select(F.col("s_id").alias("m2"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    return py.solve(mp.join(a, "m1").join(b, "m2"), None, None).select("m1", "m2", F.round("sx", 6).alias("sx"), F.round("sy", 6).alias("sy"))


@query("q_apply_transform", _ONE + " select m_id, floor(4.5 * px + 1000.25)::bigint as x, floor(4.25 * -py + 2000.5)::bigint as y from m")
def q_apply_transform(spark, d):
    from conflate.functions.exprs import apply_scale_shift

    m, _ = one_map(spark, d)
    x, y = apply_scale_shift("px", -F.col("py"), F.lit(4.5), F.lit(4.25), F.lit(1000.25), F.lit(2000.5))
    return m.select("m_id", x.alias("x"), y.alias("y"))


def _small(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    pts = network(spark, d, "supplier").points()
    s = pts.orderBy("s_id").limit(30)
    m = pts.orderBy("s_id").limit(6).select(F.lit(1).alias("map_id"), F.col("s_id").alias("m_id"), idiv((F.col("x") + 40_000) * 1000, 4000).alias("px"), idiv((4_000_000 - F.col("y")) * 1000, 4000).alias("py"), "degree", "mask", F.lit(4000).alias("mpp"))
    return m, s


_SMALL = "with " + t.net("supplier", "s") + ", img as (select * from s_pts order by s_id limit 30), m as (select s_id as m_id, (x + 40000) * 1000 // 4000 as mx, -((4000000 - y) * 1000 // 4000) as my from (select * from s_pts order by s_id limit 6)), " \
    "c as (select a.m_id as m1, b.m_id as m2, p.s_id as s1, q.s_id as s2, (q.x - p.x) / (b.mx - a.mx) as sx, (q.y - p.y) / (b.my - a.my) as sy, p.x as x1, p.y as y1, a.mx as mx1, a.my as my1 from m a join m b on a.m_id < b.m_id and a.mx <> b.mx and a.my <> b.my, img p join img q on p.s_id <> q.s_id), " \
    "tt as (select m1, m2, s1, s2, sx, sy, x1 - sx * mx1 as tx, y1 - sy * my1 as ty from c where sx <> 0 and sy <> 0), " \
    "l as (select m1, m2, s1, s2, m_id, floor(sx * mx + tx)::bigint as x, floor(sy * my + ty)::bigint as y from tt, m), " \
    "h as (select m1, m2, s1, s2, m_id, s_id, (l.x - i.x) * (l.x - i.x) + (l.y - i.y) * (l.y - i.y) as d2 from l join img i on abs(l.x - i.x) <= 30000 and abs(l.y - i.y) <= 30000 where (l.x - i.x) * (l.x - i.x) + (l.y - i.y) * (l.y - i.y) <= 900000000), " \
    "n as (select m1, m2, s1, s2, m_id, min(d2) as d2, (min((d2, s_id)))[2] as s_id from h group by all), " \
    "sc as (select m1, m2, s1, s2, count(*) as n_m, count(distinct s_id) as n_s, cast(sum(d2) as bigint) as sse from n group by all) select m1, m2, s1, s2, n_m, n_s, sse from sc where "


@query("q_exhaustive_small", _SMALL + "n_m * 1000000 >= (select count(*) from m) * 700000")
def q_exhaustive_small(spark, d):
    return py.exhaustive(*_small(spark, d)).select("m1", "m2", "s1", "s2", "n_m", "n_s", "sse")


@query("q_exhaustive_one_to_one", _SMALL + "least(n_m, n_s) * 1000000 >= (select count(*) from m) * 700000")
def q_exhaustive_one_to_one(spark, d):
    return py.exhaustive(*_small(spark, d), count_mode="one_to_one").select("m1", "m2", "s1", "s2", "n_m", "n_s", "sse")


@query("q_randomised")
def q_randomised(spark, d):
    return py.exhaustive(*_small(spark, d), count_mode="one_to_one", trials=5).select("m1", "m2", "s1", "s2", "n_m", "n_s", "sse")


def _unknown(spark, d, **options) -> DataFrame:
    _, m, s = world(spark, d)
    return py.best_unknown(m.where(F.col("map_id") == 25), s, **options).select("map_id", "m1", "m2", "s1", "s2", F.round("sx", 6).alias("sx"), F.round("sy", 6).alias("sy"), "matched", "m_size")


@query("q_guided_unknown")
def q_guided_unknown(spark, d):
    """Unknown scale: pyramid and directions."""
    return _unknown(spark, d)


@query("q_guided_unknown_density")
def q_guided_unknown_density(spark, d):
    """Unknown scale: pyramid, density and directions."""
    return _unknown(spark, d, pruners=Pruners(density=True, density_ratio=3.0))


for _n in (28, 57):
    query(f"q_pyramid_n{_n}")(lambda spark, d, n=_n: _unknown(spark, d, per_cell=n))


@query("q_unknown_directions")
def q_unknown_directions(spark, d):
    """Unknown scale: directions alone, no pyramid, on the small network."""
    s = network(spark, d, "supplier").points()
    m = s.where("col < 8 and r < 4").select(F.lit(1).alias("map_id"), F.col("s_id").alias("m_id"), idiv((F.col("x") + 40_000) * 1000, 4000).alias("px"), idiv((4_000_000 - F.col("y")) * 1000, 4000).alias("py"), "degree", "mask", F.lit(4000).alias("mpp"))
    return py.best_unknown(m, s, levels="top").select("m1", "m2", "s1", "s2", "matched", "m_size")


@query("q_pyramid_known_scale")
def q_pyramid_known_scale(spark, d):
    """The pyramid for a map whose scale is known after all: scales may differ from it by a twentieth."""
    return _unknown(spark, d, scale_within=0.05)


def _controls(spark: SparkSession, d: str) -> DataFrame:
    """Control points of one map: all its true pairs."""
    m, s = one_map(spark, d)
    pairs = m.where("m_id >= 0").join(s.select(F.col("s_id").alias("m_id"), "x", "y"), "m_id")
    return pairs.select(F.col("m_id").alias("p_id"), F.col("gx").alias("x"), F.col("gy").alias("y"), F.col("x").alias("u"), F.col("y").alias("v"))


_CP = _ONE + ", cp as (select m_id as p, gx as x, gy as y, s.x as u, s.y as v from m join img s on s.s_id = m.m_id), " \
    "tri as (select a.p as p0, b.p as p1, c.p as p2, a.x as x0, a.y as y0, b.x as x1, b.y as y1, c.x as x2, c.y as y2, a.u as u0, a.v as v0, b.u as u1, b.v as v1, c.u as u2, c.v as v2 from cp a, cp b, cp c " \
    "where a.p < b.p and a.p < c.p and b.p <> c.p and (b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) > 0), " \
    "dl as (select * from tri where not exists (select 1 from cp q where " \
    "((x0 - q.x) * (x0 - q.x) + (y0 - q.y) * (y0 - q.y))::hugeint * ((x1 - q.x) * (y2 - q.y) - (x2 - q.x) * (y1 - q.y)) - ((x1 - q.x) * (x1 - q.x) + (y1 - q.y) * (y1 - q.y))::hugeint * ((x0 - q.x) * (y2 - q.y) - (x2 - q.x) * (y0 - q.y)) " \
    "+ ((x2 - q.x) * (x2 - q.x) + (y2 - q.y) * (y2 - q.y))::hugeint * ((x0 - q.x) * (y1 - q.y) - (x1 - q.x) * (y0 - q.y)) > 0)), " \
    "dn as (select *, cast(row_number() over (order by p0, p1, p2) - 1 as int) as tri_id, ((x1 - x0)::double * (y2 - y0) - (x2 - x0)::double * (y1 - y0)) as det from dl), " \
    "cf0 as (select *, ((u1 - u0)::double * (y2 - y0) - (u2 - u0)::double * (y1 - y0)) / det as a, ((u2 - u0)::double * (x1 - x0) - (u1 - u0)::double * (x2 - x0)) / det as b, ((v1 - v0)::double * (y2 - y0) - (v2 - v0)::double * (y1 - y0)) / det as d, ((v2 - v0)::double * (x1 - x0) - (v1 - v0)::double * (x2 - x0)) / det as e from dn), " \
    "cf as (select *, u0 - a * x0 - b * y0 as c, v0 - d * x0 - e * y0 as f from cf0)"


@query("q_delaunay_small", _CP + " select p0, p1, p2 from dl")
def q_delaunay_small(spark, d):
    return tr.delaunay_by_joins(_controls(spark, d)).select("p0", "p1", "p2")


def _small_tri(spark, d) -> DataFrame:
    return tr.delaunay(_controls(spark, d).withColumn("map_id", F.lit(ONE)))


@query("q_triangles", _CP + f" select {ONE} as map_id, tri_id, p0, p1, p2 from dn")
def q_triangles(spark, d):
    """The same triangles by incremental insertion."""
    return _small_tri(spark, d).select("map_id", "tri_id", "p0", "p1", "p2")


@query("q_triangles_all_maps")
def q_triangles_all_maps(spark, d):
    """Triangles over the pairs found for every map of known scale, with their smallest angle."""
    _, m, s = world(spark, d)
    _, _, got = known_pairs(spark, d, 1)
    pts = got.join(to_ground(m).select("map_id", "m_id", F.col("gx"), F.col("gy")), ["map_id", "m_id"]).join(s.select("s_id", F.col("x").alias("u"), F.col("y").alias("v")), "s_id")
    tri = tr.delaunay(pts.select("map_id", F.col("m_id").alias("p_id"), F.col("gx").alias("x"), F.col("gy").alias("y"), "u", "v"))
    return tri.select("map_id", "tri_id", "p0", "p1", "p2", F.round(tr.min_angle(tri), 3).alias("min_angle"))


@query("q_coefficients", _CP + " select p0, p1, p2, round(a, 6) as a, round(b, 6) as b, round(c, 3) as c, round(d, 6) as d, round(e, 6) as e, round(f, 3) as f from cf")
def q_coefficients(spark, d):
    return warp.coefficients(_small_tri(spark, d)).select("p0", "p1", "p2", *[F.round(x, 3 if x in "cf" else 6).alias(x) for x in "abcdef"])


_CPS = _CP.replace("select m_id as p, gx as x, gy as y, s.x as u, s.y as v", "select m_id as p, s.x as x, s.y as y, gx as u, gy as v")


@query("q_swapped_coefficients", _CPS + " select p0, p1, p2, round(a, 6) as a, round(b, 6) as b, round(c, 3) as c, round(d, 6) as d, round(e, 6) as e, round(f, 3) as f from cf")
def q_swapped_coefficients(spark, d):
    """The image deformed onto the map instead: triangles over the image's side of the control points."""
    tri = tr.delaunay(warp.swap_sides(_controls(spark, d)).withColumn("map_id", F.lit(ONE)))
    return warp.coefficients(tri).select("p0", "p1", "p2", *[F.round(x, 3 if x in "cf" else 6).alias(x) for x in "abcdef"])


@query("q_hull_edges", _CP + ", e as (select least(p0, p1) as a, greatest(p0, p1) as b from dl union all select least(p1, p2), greatest(p1, p2) from dl union all select least(p0, p2), greatest(p0, p2) from dl) select a, b from e group by all having count(*) = 1")
def q_hull_edges(spark, d):
    return tr.hull_edges(_small_tri(spark, d))


_IN = "(least(s0, s1, s2) >= 0 or greatest(s0, s1, s2) <= 0)"
_PIT = _CP + ", w as (select m_id, gx, gy, tri_id, a, b, c, d, e, f, (x1 - x0) * (gy - y0) - (y1 - y0) * (gx - x0) as s0, (x2 - x1) * (gy - y1) - (y2 - y1) * (gx - x1) as s1, (x0 - x2) * (gy - y2) - (y0 - y2) * (gx - x2) as s2 from m, cf), " \
    f"pt as (select * from (select *, row_number() over (partition by m_id order by tri_id) as rn from w where {_IN}) where rn = 1)"


def _map_points(spark, d) -> DataFrame:
    m, _ = one_map(spark, d)
    return m.select("map_id", "m_id", F.col("gx").alias("x"), F.col("gy").alias("y"))


@query("q_point_in_triangle", _PIT + " select m_id, tri_id from pt")
def q_point_in_triangle(spark, d):
    return warp.locate(_map_points(spark, d), warp.coefficients(_small_tri(spark, d)), ["map_id"]).select("m_id", "tri_id")


@query("q_warp_points", _PIT + " select m_id, tri_id, round(a * gx + b * gy + c)::bigint as wx, round(d * gx + e * gy + f)::bigint as wy from pt")
def q_warp_points(spark, d):
    return warp.warp_points(_map_points(spark, d), warp.coefficients(_small_tri(spark, d)), ["map_id"]).select("m_id", "tri_id", "wx", "wy")


@query("q_rescale", _ONE + ", b as (select min(gx) as x0, max(gx) as x1, min(gy) as y0, max(gy) as y1 from m) select m_id, floor((gx - x0) * 1000 / greatest(x1 - x0, 1))::bigint as rx, floor((gy - y0) * 1000 / greatest(y1 - y0, 1))::bigint as ry from m, b")
def q_rescale(spark, d):
    return warp.rescale(_map_points(spark, d), ["map_id"], 1000).select("m_id", "rx", "ry")


_DIST = _C + ", dims as (select c from c_dims), ds as (select seg_id, a, b, ax + 9000 + 40 * (a % c) + ((a // c) * (a // c)) % 2000 as ax, ay - 7000 + 30 * (a // c) as ay, bx + 9000 + 40 * (b % c) + ((b // c) * (b // c)) % 2000 as bx, \"by\" - 7000 + 30 * (b // c) as \"by\" from c_seg, dims)"


def _distorted(spark, d) -> tuple[DataFrame, DataFrame]:
    n = network(spark, d)
    return n.segments, distort(n.segments, n.columns)


@query("q_georef_overlay", _DIST + ' select seg_id, ax, ay, bx, "by" from ds')
def q_georef_overlay(spark, d):
    """The map laid by its supplied coordinates, without matching: the baseline."""
    return _distorted(spark, d)[1].select("seg_id", "ax", "ay", "bx", "by")


@query("q_global_affine", _DIST + ', p as (select d.ax as x, d.ay as y, s.ax as u, s.ay as v from ds d join c_seg s using (seg_id)), '
       "s as (select count(*)::double as n, sum(x)::double as sx, sum(y)::double as sy, sum(u)::double as su, sum(v)::double as sv, sum(x * x)::double as sxx, sum(x * y)::double as sxy, sum(y * y)::double as syy, sum(x * u)::double as sxu, sum(y * u)::double as syu, sum(x * v)::double as sxv, sum(y * v)::double as syv from p), "
       "c as (select *, sxx - sx * sx / n as cxx, sxy - sx * sy / n as cxy, syy - sy * sy / n as cyy, sxu - sx * su / n as cxu, syu - sy * su / n as cyu, sxv - sx * sv / n as cxv, syv - sy * sv / n as cyv from s) "
       "select round((cxu * cyy - cyu * cxy) / (cxx * cyy - cxy * cxy), 5) as a, round((cyu * cxx - cxu * cxy) / (cxx * cyy - cxy * cxy), 5) as b, round((cxv * cyy - cyv * cxy) / (cxx * cyy - cxy * cxy), 5) as d, round((cyv * cxx - cxv * cxy) / (cxx * cyy - cxy * cxy), 5) as e from c")
def q_global_affine(spark, d):
    ref, dis = _distorted(spark, d)
    p = dis.join(ref.select("seg_id", F.col("ax").alias("u"), F.col("ay").alias("v")), "seg_id").select(F.col("ax").alias("x"), F.col("ay").alias("y"), "u", "v")
    return warp.global_affine(p).select(*[F.round(c, 5).alias(c) for c in "abde"])


def _pieces_sql(src: str, name: str) -> str:
    return f', {name}0 as (select *, greatest(1, ceil(greatest(abs(bx - ax), abs("by" - ay)) / 30000)::bigint) as n from {src}), {name} as (select seg_id, i as piece, ax + floor((bx - ax) * i / n)::bigint as ax, ay + floor(("by" - ay) * i / n)::bigint as ay, ax + floor((bx - ax) * (i + 1) / n)::bigint as bx, ay + floor(("by" - ay) * (i + 1) / n)::bigint as "by" from (select *, unnest(range(0, n)) as i from {name}0))'


_PC = _DIST + _pieces_sql("c_seg", "rp") + _pieces_sql("ds", "dp")


@query("q_split_segments", _PC + ' select seg_id, piece, ax, ay, bx, "by" from rp')
def q_split_segments(spark, d):
    return ev.split_segments(_distorted(spark, d)[0], 30_000)


def _near_sql(pieces: str, roads: str, reach: int) -> str:
    return (
        f'(select p.*, floor((p.ax + p.bx) / 2) as mx, floor((p.ay + p."by") / 2) as my, r.ax as qx, r.ay as qy, r.bx as rx, r."by" as ry from {pieces} p join {roads} r '
        f'on floor((p.ax + p.bx) / 2) between least(r.ax, r.bx) - {reach} and greatest(r.ax, r.bx) + {reach} and floor((p.ay + p."by") / 2) between least(r.ay, r."by") - {reach} and greatest(r.ay, r."by") + {reach})'
    )


def _d2_sql(src: str) -> str:
    return (
        f"(select *, (mx - (qx + tt * (rx - qx))) * (mx - (qx + tt * (rx - qx))) + (my - (qy + tt * (ry - qy))) * (my - (qy + tt * (ry - qy))) as d2 from "
        f"(select *, least(1.0::double, greatest(0.0::double, ((mx - qx) * (rx - qx)::double + (my - qy) * (ry - qy)::double) / ((rx - qx)::double * (rx - qx) + (ry - qy)::double * (ry - qy)))) as tt from {src}))"
    )


def _match_sql(pieces: str, roads: str, w: int) -> str:
    dot = '((bx - ax)::double * (rx - qx) + ("by" - ay)::double * (ry - qy))'
    cross = '((bx - ax)::double * (ry - qy) - ("by" - ay)::double * (rx - qx))'
    return f"(select distinct seg_id, piece, ax, ay, bx, \"by\" from {_d2_sql(_near_sql(pieces, roads, w))} where d2 <= {w}.0 * {w} and {dot} <> 0 and {cross} * {cross} * 1000 <= {dot} * {dot} * 333)"


_LEN = 'sqrt((bx - ax)::double * (bx - ax) + ("by" - ay)::double * ("by" - ay))'


def _share_sql(pieces: str, roads: str) -> str:
    return f"round((select coalesce(sum({_LEN}), 0) from {_match_sql(pieces, roads, 5400)}) / (select sum({_LEN}) from {pieces}), 4)"


def _shares(ref: DataFrame, conf: DataFrame) -> DataFrame:
    rp, cp = ev.split_segments(ref, 30_000), ev.split_segments(conf, 30_000)
    a = ev.matched_share(rp, ev.road_matches(rp, conf, 5400), "completeness")
    return a.union(ev.matched_share(cp, ev.road_matches(cp, ref, 5400), "correctness"))


@query("q_road_match", _PC + f" select seg_id, piece from {_match_sql('rp', 'ds', 9000)}")
def q_road_match(spark, d):
    """Reference pieces that the distorted map covers within 9 m in direction and place."""
    ref, dis = _distorted(spark, d)
    return ev.road_matches(ev.split_segments(ref, 30_000), dis, 9000).select("seg_id", "piece")


@query("q_completeness", _PC + f" select 'completeness' as measure, {_share_sql('rp', 'ds')} as value")
def q_completeness(spark, d):
    ref, dis = _distorted(spark, d)
    return _shares(ref, dis).where("measure = 'completeness'")


@query("q_correctness", _PC + f" select 'correctness' as measure, {_share_sql('dp', 'c_seg')} as value")
def q_correctness(spark, d):
    ref, dis = _distorted(spark, d)
    return _shares(ref, dis).where("measure = 'correctness'")


@query("q_positional_accuracy", _PC + f", nd as (select seg_id, piece, min(d2) as d2 from {_d2_sql(_near_sql('dp', 'c_seg', 40000))} where d2 <= 1.6e9 group by all), di as (select p.seg_id, p.piece, ceil(sqrt(d2))::bigint as mm from dp p left join nd using (seg_id, piece)), "
       "b as (select unnest(range(1, 10)) * 3600 as x_mm) select x_mm, (select count(*) from di where mm <= x_mm) as pieces, round((select count(*) from di where mm <= x_mm) / (select count(*) from di), 4) as share from b "
       "union all select null, count(*), round(count(*) / (select count(*) from di), 4) from di where mm is null or mm > 32400")
def q_positional_accuracy(spark, d):
    ref, dis = _distorted(spark, d)
    return ev.positional(ev.nearest_road(ev.split_segments(dis, 30_000), ref, 40_000, ("seg_id", "piece")))


def _mean_shift(ref: DataFrame, dis: DataFrame) -> DataFrame:
    off = dis.join(ref.select("seg_id", F.col("ax").alias("u"), F.col("ay").alias("v")), "seg_id").agg(F.floor(F.avg(F.col("ax") - F.col("u"))).cast("long").alias("ox"), F.floor(F.avg(F.col("ay") - F.col("v"))).cast("long").alias("oy"))
    return dis.crossJoin(F.broadcast(off)).select("seg_id", "a", "b", (F.col("ax") - F.col("ox")).alias("ax"), (F.col("ay") - F.col("oy")).alias("ay"), (F.col("bx") - F.col("ox")).alias("bx"), (F.col("by") - F.col("oy")).alias("by"))


@query("q_improvement", _PC + ', of as (select floor(avg(d.ax - s.ax))::bigint as ox, floor(avg(d.ay - s.ay))::bigint as oy from ds d join c_seg s using (seg_id)), sh as (select seg_id, a, b, ax - ox as ax, ay - oy as ay, bx - ox as bx, "by" - oy as "by" from ds, of)'
       + _pieces_sql("sh", "sp") + f", r as (select 'completeness' as measure, {_share_sql('rp', 'ds')} as before, {_share_sql('rp', 'sh')} as after union all select 'correctness', {_share_sql('dp', 'c_seg')}, {_share_sql('sp', 'c_seg')}) select measure, before, after, case when before = 0 then null else round(after / before, 4) end as factor from r")
def q_improvement(spark, d):
    """Completeness and correctness before and after a plain shift by the mean offset."""
    ref, dis = _distorted(spark, d)
    return ev.improvement(_shares(ref, dis), _shares(ref, _mean_shift(ref, dis)))


def rubber_sheet(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Reference, distorted and warped roads of area 2: every third intersection is a control point."""
    n = network(spark, d)
    dis = distort(n.segments, n.columns)
    node = dis.select(F.col("a").alias("s_id"), F.col("ax").alias("x"), F.col("ay").alias("y")).union(dis.select("b", "bx", "by")).distinct()
    pts = node.join(n.points().select("s_id", F.col("x").alias("u"), F.col("y").alias("v")), "s_id").where("s_id % 3 = 0")
    ctl = pts.select(F.lit(1).alias("map_id"), F.col("s_id").alias("p_id"), "x", "y", "u", "v")
    tri = warp.coefficients(tr.delaunay(ctl))
    seg = dis.withColumn("map_id", F.lit(1))
    moved = warp.warp_segments(seg, tri, ["map_id"], "extrapolate", warp.global_affine(ctl))
    return n.segments, dis, moved


@query("q_warp_segments")
def q_warp_segments(spark, d):
    return rubber_sheet(spark, d)[2].select("seg_id", "ax", "ay", "bx", "by")


@query("q_rubber_sheet_accuracy")
def q_rubber_sheet_accuracy(spark, d):
    """Share of road pieces within each distance of the reference, before and after rubber sheeting."""
    ref, dis, moved = rubber_sheet(spark, d)
    curve = lambda s, n: ev.positional(ev.nearest_road(ev.split_segments(s, 30_000), ref, 40_000, ("seg_id", "piece"))).select("x_mm", F.col("share").alias(n))
    b, a = curve(dis, "before"), curve(moved, "after")
    return b.join(a, b["x_mm"].eqNullSafe(a["x_mm"])).select(b["x_mm"], "before", "after")


APART = 1_000_000_000  # maps are laid 1000 km apart, so that they never meet


def conflated_maps(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The whole chain for the maps of known scale of area 2: reference roads of each map, its roads by the supplied coordinates, and warped.

    A map shows the roads between its points. Supplied coordinates are off by about 11 m and the map's own noise. Matched pairs, as the matcher
    returns them, are the control points; roads outside their hull are left out of the warped map.
    """
    net = network(spark, d)
    maps, m, s = world(spark, d)
    maps = maps.where("scale_known")
    _, _, got = known_pairs(spark, d, 1)
    got = materialize(got, "pairs")
    m = materialize(to_ground(m.join(F.broadcast(maps.select("map_id")), "map_id", "left_semi")).where("m_id >= 0").select("map_id", "m_id", "gx", "gy"), "map_points")
    end = lambda e: m.select("map_id", F.col("m_id").alias(e), F.col("gx").alias(f"{e}x"), F.col("gy").alias(f"{e}y"))
    roads = materialize(net.segments.select("seg_id", "a", "b").join(end("a"), "a").join(end("b"), ["map_id", "b"]).select("map_id", "seg_id", "ax", "ay", "bx", "by"), "roads")
    ctl = got.join(m, ["map_id", "m_id"]).join(s.select("s_id", F.col("x").alias("u"), F.col("y").alias("v")), "s_id")
    tri = warp.coefficients(tr.delaunay(ctl.select("map_id", F.col("m_id").alias("p_id"), F.col("gx").alias("x"), F.col("gy").alias("y"), "u", "v")))
    after = warp.warp_segments(roads, materialize(tri, "triangles"), ["map_id"])
    at = maps.select("map_id", (F.col("col0") * BLOCK - BLOCK // 2 + 9000 + 40 * F.col("col0")).alias("ox"), ((F.col("row0") + WIN_H) * BLOCK - BLOCK // 2 - 7000 + 30 * F.col("row0")).alias("oy"))
    before = roads.join(F.broadcast(at), "map_id").select("map_id", "seg_id", *[(F.col(c) + F.col("o" + c[1])).alias(c) for c in ("ax", "ay", "bx", "by")])
    ref = roads.select("map_id", "seg_id").join(net.segments.select("seg_id", "ax", "ay", "bx", "by"), "seg_id")
    lay = lambda df: materialize(df.select(
        (F.col("map_id").cast("long") * APART + F.col("seg_id")).alias("seg_id"), *[(F.col(c) + F.col("map_id").cast("long") * APART).alias(c) if c[1] == "x" else F.col(c) for c in ("ax", "ay", "bx", "by")]), "laid")
    return lay(ref), lay(before), lay(after)


@query("q_conflation_improvement")
def q_conflation_improvement(spark, d):
    """Completeness and correctness of the maps' roads by supplied coordinates and after matching and rubber sheeting."""
    ref, before, after = conflated_maps(spark, d)
    return ev.improvement(_shares(ref, before), _shares(ref, after))


@query("q_conflation_accuracy")
def q_conflation_accuracy(spark, d):
    """Share of the maps' road length within each distance of the reference, before and after matching and rubber sheeting."""
    ref, before, after = conflated_maps(spark, d)
    curve = lambda s, n: ev.positional_length(ev.split_segments(s, 30_000), ref).select("x_mm", F.col("share").alias(n))
    b, a = curve(before, "before"), curve(after, "after")
    return b.join(a, b["x_mm"].eqNullSafe(a["x_mm"])).select(b["x_mm"], "before", "after")


@query("q_positional_length", _PC + f", nd as (select seg_id, piece, min(d2) as d2 from {_d2_sql(_near_sql('dp', 'c_seg', 40000))} where d2 <= 1.6e9 group by all), di as (select ceil(sqrt(d2))::bigint as mm, {_LEN.replace('ax', 'p.ax').replace('bx', 'p.bx').replace('ay', 'p.ay').replace('"by"', 'p."by"')} as len from dp p left join nd using (seg_id, piece)), "
       "b as (select unnest(range(1, 10)) * 3600 as x_mm) select x_mm, round((select coalesce(sum(len), 0) from di where mm <= x_mm) / (select sum(len) from di), 4) as share from b "
       "union all select null, round((select coalesce(sum(len), 0) from di where mm is null or mm > 32400) / (select sum(len) from di), 4)")
def q_positional_length(spark, d):
    """Positional accuracy by road length instead of by pieces."""
    ref, dis = _distorted(spark, d)
    return ev.positional_length(ev.split_segments(dis, 30_000), ref)
