"""Registered queries of matching and its measures."""

from __future__ import annotations


from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import cell, resolution_bucket, within
from conflate.functions.geodesy import to_lonlat
from conflate.operators import evaluate as ev
from conflate.operators import exam, match, pyramid
from conflate.operators.prune import Pruners
from conflate.operators.roadnet import branches
from conflate.plans import sql_text as t
from conflate.plans.materialize import materialize
from conflate.sources.fixtures import Network, map_list, network, plant

ONE = 27  # the map of the single-map queries
LON0, LAT0 = -118.41, 33.92  # where the lattices are laid on the ground

Q: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def nets(spark: SparkSession, d: str) -> dict[int, Network]:
    return {0: network(spark, d, "part"), 1: network(spark, d, "customer")}


def world(spark: SparkSession, d: str, area: int = 1) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Maps, map points and image points of one area."""
    n = nets(spark, d)
    maps = map_list(spark, d, n)
    pts = n[area].points()
    return maps.where(F.col("area") == area), plant(maps, area, pts), pts


def one_map(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    _, m, s = world(spark, d)
    return match.to_ground(m.where(F.col("map_id") == ONE)), s


_C = "with " + t.net("customer", "c")
_P = "with " + t.planted((1,))
_ONE = f"{_P}, m as (select * from mp where map_id = {ONE})"


@query("q_scan_network", _C + " select k, col, r, x, y, label from c_nodes")
def q_scan_network(spark, d):
    return network(spark, d).nodes.select("k", "col", "r", "x", "y", "label")


@query("q_network_segments", _C + " select * from c_seg")
def q_network_segments(spark, d):
    return network(spark, d).segments.select("seg_id", "a", "b", "ax", "ay", "bx", "by")


@query("q_intersections", _C + " select s_id, x, y, degree, array_to_string(bearings, ',') as bearings, mask, label from c_pts")
def q_intersections(spark, d):
    p = network(spark, d).points()
    return p.select("s_id", "x", "y", "degree", F.array_join("bearings", ",").alias("bearings"), "mask", "label")


@query("q_bearings", "with " + t.net("part", "p") + " select s_id, bearing, cast(count(*) as bigint) as n from p_ends group by all")
def q_bearings(spark, d):
    return branches(network(spark, d, "part").segments).groupBy("s_id", "bearing").agg(F.count("*").alias("n"))


@query("q_degree_filter", "with " + t.net("orders", "o") + " select degree, count(*) as n from o_pts group by all")
def q_degree_filter(spark, d):
    return network(spark, d, "orders").points().groupBy("degree").agg(F.count("*").alias("n"))


@query("q_planted_maps", "with " + t.planted() + " select map_id, m_id, px, py, degree, mask, label from mp")
def q_planted_maps(spark, d):
    n = nets(spark, d)
    maps = map_list(spark, d, n)
    cols = ["map_id", "m_id", "px", "py", "degree", "mask", "label"]
    return plant(maps, 0, n[0].points()).select(*cols).union(plant(maps, 1, n[1].points()).select(*cols))


def _cands(name: str, cond: str, p: Pruners) -> None:
    sql = f"{_ONE} select m.m_id, s.s_id, s.x - m.gx as tx, s.y - m.gy as ty from m join img s on {cond}"

    def run(spark, d):
        m, s = one_map(spark, d)
        return match.shift_candidates(m, s, p).select("m_id", "s_id", "tx", "ty")

    query(name, sql)(run)


_cands("q_scale_candidates", "true", Pruners(degree=False, bearings=False))
_cands("q_degree_candidates", "m.degree = s.degree", Pruners(bearings=False))
_cands("q_bearing_candidates", f"m.degree = s.degree and {t.agree('m.mask', 's.mask')}", Pruners())
_cands("q_label_candidates", "m.degree = s.degree and m.label = s.label", Pruners(bearings=False, label=True))


@query("q_rare_first", f"{_ONE}, c as (select m.m_id, count(*) as n from m join img s on m.degree = s.degree and {t.agree('m.mask', 's.mask')} group by m.m_id) "
       "select m_id, n from c order by n, m_id limit 10")
def q_rare_first(spark, d):
    m, s = one_map(spark, d)
    return match.shift_candidates(m, s).groupBy("m_id").agg(F.count("*").alias("n")).orderBy("n", "m_id").limit(10)


_TRUE = f"{_ONE}, tt as (select m.m_id as t_id, s.x - m.gx as tx, s.y - m.gy as ty from m join img s on s.s_id = m.m_id), " \
        "l as (select t_id, m.m_id, m.gx + tx as x, m.gy + ty as y from tt, m), " \
        "h as (select t_id, m_id, s_id, (l.x - s.x) * (l.x - s.x) + (l.y - s.y) * (l.y - s.y) as d2 from l join img s " \
        "on (l.x - s.x) * (l.x - s.x) + (l.y - s.y) * (l.y - s.y) <= 900000000)"


def _true_shifts(m: DataFrame, s: DataFrame) -> DataFrame:
    """The shifts that join each planted point to its own intersection: as many candidates as points."""
    return m.alias("m").join(s.alias("s"), F.col("m.m_id") == F.col("s.s_id")).select(
        "m.map_id", F.col("m.m_id").alias("t_id"), (F.col("s.x") - F.col("m.gx")).alias("tx"), (F.col("s.y") - F.col("m.gy")).alias("ty")
    )


def _true_hits(spark, d) -> DataFrame:
    m, s = one_map(spark, d)
    moved = exam.landed(_true_shifts(m, s), m, match.shift_place(), ["t_id"])
    return exam.near(moved, s, match.DELTA, ["t_id"])


@query("q_exam_grid", _TRUE + " select t_id, m_id, s_id, d2 from h")
def q_exam_grid(spark, d):
    return _true_hits(spark, d)


@query("q_exam_bruteforce", _TRUE + " select t_id, m_id, s_id, d2 from h")
def q_exam_bruteforce(spark, d):
    """The distance join as a raw predicate: a nested loop, kept as the yardstick of the grid form."""
    m, s = one_map(spark, d)
    moved = exam.landed(_true_shifts(m, s), m, match.shift_place(), ["t_id"]).alias("l")
    far_x, far_y = F.col("l.x") - F.col("s.x"), F.col("l.y") - F.col("s.y")
    return moved.join(s.alias("s"), within(far_x, far_y, match.DELTA)).select("t_id", "m_id", "s_id", (far_x * far_x + far_y * far_y).alias("d2"))


@query("q_exam_counts", _TRUE + " select t_id, count(distinct m_id) as n_m from h group by t_id")
def q_exam_counts(spark, d):
    return _true_hits(spark, d).groupBy("t_id").agg(F.count_distinct("m_id").alias("n_m"))


@query("q_one_to_one_count", _TRUE + ", n as (select t_id, m_id, (min((d2, s_id)))[2] as s_id, min(d2) as d2 from h group by t_id, m_id) "
       "select t_id, count(*) as n_m, count(distinct s_id) as n_s, cast(sum(d2) as bigint) as sse from n group by t_id")
def q_one_to_one_count(spark, d):
    m, s = one_map(spark, d)
    return exam.score(_true_shifts(m, s), m, s, match.DELTA, match.shift_place(), ["t_id"])


@query("q_within_delta", _C + " select a.s_id as a, b.s_id as b from c_pts a join c_pts b on a.s_id < b.s_id and (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 10000000000")
def q_within_delta(spark, d):
    """Close intersections, found with the grid join at another radius."""
    s = network(spark, d).points()
    near = exam.near(s.select(F.col("s_id").alias("m_id"), F.lit(0).alias("z"), "x", "y"), s, 100_000, ["z"])
    return near.where("m_id < s_id").select(F.col("m_id").alias("a"), F.col("s_id").alias("b"))


@query("q_nearest", f"{_ONE} select m_id, s_id, d2 from (select l.m_id, s.s_id, (l.x-s.x)*(l.x-s.x)+(l.y-s.y)*(l.y-s.y) as d2, row_number() over (partition by l.m_id order by (l.x-s.x)*(l.x-s.x)+(l.y-s.y)*(l.y-s.y), s.s_id) as rn "
       "from (select m_id, gx + 2000000 as x, gy + 2400000 as y from m) l join img s on abs(l.x - s.x) <= 240000 and abs(l.y - s.y) <= 240000 and (l.x-s.x)*(l.x-s.x)+(l.y-s.y)*(l.y-s.y) <= 57600000000) where rn <= 3")
def q_nearest(spark, d):
    """The three nearest image points within 240 m of each map point under a fixed shift."""
    m, s = one_map(spark, d)
    moved = m.select("m_id", F.lit(0).alias("z"), (F.col("gx") + 2_000_000).alias("x"), (F.col("gy") + 2_400_000).alias("y"))
    w = Window.partitionBy("m_id").orderBy("d2", "s_id")
    return exam.near(moved, s, 240_000, ["z"]).withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("m_id", "s_id", "d2")


@query("q_min_delta", _TRUE.replace("<= 900000000)", "<= 57600000000)") + ", n as (select t_id, m_id, min(d2) as d2 from h group by t_id, m_id), "
       "z as (select t_id, d2, row_number() over (partition by t_id order by d2, m_id) as rn from n) select t_id, d2 as min_delta2 from z where rn = (select cast(ceil(count(*) * 7 / 10.0) as bigint) from m)")
def q_min_delta(spark, d):
    """Least squared radius that would accept each true shift at alpha 0.7: the quantile of nearest distances."""
    m, s = one_map(spark, d)
    moved = exam.landed(_true_shifts(m, s), m, match.shift_place(), ["t_id"])
    n = exam.near(moved, s, 240_000, ["t_id"]).groupBy("t_id", "m_id").agg(F.min("d2").alias("d2"))
    due = F.broadcast(m.agg(F.ceil(F.count("*") * 7 / 10).alias("due")))
    w = Window.partitionBy("t_id").orderBy("d2", "m_id")
    return n.withColumn("rn", F.row_number().over(w)).crossJoin(due).where("rn = due").select("t_id", F.col("d2").alias("min_delta2"))


_OK1 = f"{_P}, {t.shifts(f'map_id = {ONE}')}"


@query("q_scale_vote", _OK1 + " select map_id, tx, ty from kept")
def q_scale_vote(spark, d):
    m, s = one_map(spark, d)
    return match.vote(match.shift_candidates(m, s), m, s, match.ALPHA, match.DELTA).select(*match.T_KEYS).distinct()


@query("q_vote_cells", _OK1 + " select map_id, cx, cy, voters from votes")
def q_vote_cells(spark, d):
    m, s = one_map(spark, d)
    return match.vote_cells(m, s, match.DELTA)


_OKCOLS = "map_id, tx, ty, n_m, n_s, sse, matched, m_size"


@query("q_scale_match", _OK1 + f" select {_OKCOLS} from ok")
def q_scale_match(spark, d):
    """Known scale with directions."""
    _, m, s = world(spark, d)
    return match.with_scale(m.where(F.col("map_id") == ONE), s).select(*_OKCOLS.split(", "))


@query("q_scale_only", f"{_P}, {t.shifts(f'map_id = {ONE}', 'true')} select {_OKCOLS} from ok")
def q_scale_only(spark, d):
    """Known scale without directions."""
    _, m, s = world(spark, d)
    return match.with_scale(m.where(F.col("map_id") == ONE), s, pruners=Pruners(degree=False, bearings=False)).select(*_OKCOLS.split(", "))


@query("q_label_match", f"{_P}, {t.shifts(f'map_id = {ONE}', 'm.degree = s.degree and ' + t.agree('m.mask', 's.mask') + ' and m.label = s.label')} select {_OKCOLS} from ok")
def q_label_match(spark, d):
    """Known scale with directions and street names."""
    _, m, s = world(spark, d)
    return match.with_scale(m.where(F.col("map_id") == ONE), s, pruners=Pruners(label=True)).select(*_OKCOLS.split(", "))


_RARE = f"{_OK1}, pc as (select m.m_id, count(s.s_id) as n from m left join img s on s.area = m.area and m.degree = s.degree and {t.agree('m.mask', 's.mask')} group by m.m_id), " \
    "first as (select m_id from (select m_id, row_number() over (order by n, m_id) as r from pc) where r * 1000000 <= (select count(*) from m) * 300000 + 1000000), " \
    "rc as (select distinct tx, ty from every where fit and m_id in (select m_id from first))"


@query("q_rare_first_match", _RARE + f" select {_OKCOLS} from ok semi join rc using (tx, ty)")
def q_rare_first_match(spark, d):
    """Known scale, starting from the map points with the fewest possible partners."""
    _, m, s = world(spark, d)
    return match.with_scale(m.where(F.col("map_id") == ONE), s, order="rare_first").select(*_OKCOLS.split(", "))


def _sweep(name: str, size: int, pruners: Pruners = Pruners(), cond: str | None = None) -> None:
    src = _P.replace("img as (select 1 as area, s_id, x, y, degree, mask, label from c_pts)", f"img as (select 1 as area, s_id, x, y, degree, mask, label from c_pts order by s_id limit {size})")

    def run(spark, d):
        _, m, _ = world(spark, d)
        return match.with_scale(m.where(F.col("map_id") == 25), network(spark, d).points(size), pruners=pruners).select(*_OKCOLS.split(", "))

    query(name, f"{src}, {t.shifts('map_id = 25', cond)} select {_OKCOLS} from ok")(run)


for _n in (402, 591, 800, 1059):
    _sweep(f"q_scale_sweep_{_n}", _n)
    _sweep(f"q_scale_only_{_n}", _n, Pruners(degree=False, bearings=False), "true")


def known_pairs(spark: SparkSession, d: str, area: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Maps of known scale of an area, their true pairs, and the pairs that matching returns."""
    maps, m, s = world(spark, d, area)
    maps = maps.where("scale_known")
    m = m.join(F.broadcast(maps.select("map_id")), "map_id", "left_semi")
    truth = m.where("m_id >= 0").select("map_id", "m_id", F.col("m_id").alias("s_id"))
    return maps, truth, match.match_known(m, s)


_KNOWN = "with " + t.planted() + "," + t.shifts("scale_known")
_KNOWN1 = f"{_P}, {t.shifts('scale_known')}"


@query("q_guided_known", _KNOWN + " select map_id, m_id, s_id, d2 from ret")
def q_guided_known(spark, d):
    return known_pairs(spark, d, 0)[2].union(known_pairs(spark, d, 1)[2])


def _pr(spark, d) -> DataFrame:
    parts = []
    for area in (0, 1):
        maps, truth, got = known_pairs(spark, d, area)
        parts.append(ev.pair_pr(got, truth, maps.select("map_id", "service", "area", "mpp")))
    return parts[0].union(parts[1])


@query("q_best_transform", _KNOWN1 + " select map_id, tx, ty, matched, sse, m_size, n_m, n_s from best")
def q_best_transform(spark, d):
    maps, m, s = world(spark, d)
    m = m.join(F.broadcast(maps.where("scale_known").select("map_id")), "map_id", "left_semi")
    return match.pick_best(match.with_scale(m, s), match.T_KEYS)


@query("q_best_per_map", _KNOWN1 + " select map_id, tx, ty, matched, rank from (select *, cast(row_number() over (partition by map_id order by matched desc, sse, tx, ty) as int) as rank from ok) where rank <= 3")
def q_best_per_map(spark, d):
    """The three best shifts of each map."""
    maps, m, s = world(spark, d)
    m = m.join(F.broadcast(maps.where("scale_known").select("map_id")), "map_id", "left_semi")
    w = Window.partitionBy("map_id").orderBy(F.desc("matched"), "sse", "tx", "ty")
    return match.with_scale(m, s).withColumn("rank", F.row_number().over(w)).where("rank <= 3").select("map_id", "tx", "ty", "matched", "rank")


@query("q_mutual_pairs", _OK1 + " select map_id, m_id, s_id, d2 from ret")
def q_mutual_pairs(spark, d):
    _, m, s = world(spark, d)
    return match.match_known(m.where(F.col("map_id") == ONE), s)


@query("q_georeference", _KNOWN1 + f" select map_id, mpp, round(degrees(tx / 1000 / (6371008.8 * cos(radians({LAT0})))) + ({LON0}), 6) as lon, round(degrees(ty / 1000 / 6371008.8) + {LAT0}, 6) as lat from best join maps using (map_id)")
def q_georeference(spark, d):
    """Longitude and latitude of each map's corner, from its best shift."""
    maps, m, s = world(spark, d)
    m = m.join(F.broadcast(maps.where("scale_known").select("map_id")), "map_id", "left_semi")
    best = match.pick_best(match.with_scale(m, s), match.T_KEYS).join(maps.select("map_id", "mpp"), "map_id")
    lon, lat = to_lonlat(F.col("tx") / 1000, F.col("ty") / 1000, LON0, LAT0)
    return best.select("map_id", "mpp", F.round(lon, 6).alias("lon"), F.round(lat, 6).alias("lat"))


@query("q_pair_precision_recall", _KNOWN + " select map_id, service, area, mpp, returned, relevant, correct, precision, recall from pr")
def q_pair_precision_recall(spark, d):
    return _pr(spark, d)


@query("q_accepted_maps", _KNOWN + " select map_id, coalesce(precision > 0.8 and recall > 0.7, false) as accepted from pr")
def q_accepted_maps(spark, d):
    return ev.accepted(_pr(spark, d)).select("map_id", "accepted")


@query("q_success_rate", _KNOWN + ", a as (select coalesce(precision > 0.8 and recall > 0.7, false)::int as f from pr) select count(*) as maps, cast(sum(f) as bigint) as found, round(sum(f) / count(*), 6) as rate from a")
def q_success_rate(spark, d):
    return ev.success_rate(_pr(spark, d))


@query("q_pr_grouping", _KNOWN + " select service, area, cast(grouping_id(service, area) as int) as level, count(*) as maps, round(avg(precision), 6) as precision, round(avg(recall), 6) as recall from pr group by grouping sets ((service), (area), ())")
def q_pr_grouping(spark, d):
    return ev.grouped_pr(_pr(spark, d))


def guided_pairs(spark: SparkSession, d: str, area: int, **options) -> tuple[DataFrame, DataFrame, DataFrame]:
    """All maps of an area, their true pairs, and the pairs that the guided matcher returns."""
    maps, m, s = world(spark, d, area)
    truth = m.where("m_id >= 0").select("map_id", "m_id", F.col("m_id").alias("s_id"))
    return maps, truth, pyramid.guided(m, s, maps, **options)


def all_maps_pr(spark: SparkSession, d: str, **options) -> DataFrame:
    """Precision and recall of all fifty maps, of known and of unknown scale."""
    parts = []
    for area in (0, 1):
        maps, truth, got = guided_pairs(spark, d, area, **options)
        parts.append(ev.pair_pr(got, truth, maps.select("map_id", "service", "area", "mpp")))
    return parts[0].union(parts[1])


@query("q_guided_all")
def q_guided_all(spark, d):
    """Pairs of all fifty maps; the service without a scale goes through the pyramid."""
    return guided_pairs(spark, d, 0)[2].union(guided_pairs(spark, d, 1)[2])


@query("q_pr_all_maps")
def q_pr_all_maps(spark, d):
    """Mean precision and recall by service, area and over all fifty maps."""
    return ev.grouped_pr(all_maps_pr(spark, d))


@query("q_success_all_maps")
def q_success_all_maps(spark, d):
    """Share of the fifty maps that are found."""
    return ev.success_rate(all_maps_pr(spark, d))


def disturbed(m: DataFrame) -> DataFrame:
    """Map points as a detector misreads them: every fourth of four roads or more lacks one, every seventh has all roads a sector off."""
    drop = (F.col("m_id") % 4 == 0) & (F.col("degree") > 3)
    lowest = F.col("mask").bitwiseAND(-F.col("mask"))
    turned = F.shiftleft("mask", 1).bitwiseOR(F.shiftright("mask", 23)).bitwiseAND(F.lit((1 << 24) - 1))
    mask = F.when(drop, F.col("mask") - lowest).when(F.col("m_id") % 7 == 0, turned).otherwise(F.col("mask"))
    return m.withColumn("mask", mask).withColumn("degree", F.col("degree") - drop.cast("int"))


_NOISY = "cast(degree - (m_id % 4 = 0 and degree > 3)::int as int)", "case when m_id % 4 = 0 and degree > 3 then mask - (mask & -mask) when m_id % 7 = 0 then ((mask << 1) | (mask >> 23)) & 16777215 else mask end"
_DISTURBED = _KNOWN.replace("mp as (select *, (px * mpp) // 1000 as gx", f"mp as (select * replace ({_NOISY[0]} as degree, {_NOISY[1]} as mask), (px * mpp) // 1000 as gx")


@query("q_disturbed_success", _DISTURBED + ", a as (select precision, recall, coalesce(precision > 0.8 and recall > 0.7, false)::int as f from pr) select count(*) as maps, cast(sum(f) as bigint) as found, round(avg(precision), 6) as precision, round(avg(recall), 6) as recall from a")
def q_disturbed_success(spark, d):
    """Maps of known scale whose degrees and directions are misread here and there, under strict conditions."""
    parts = []
    for area in (0, 1):
        maps, m, s = world(spark, d, area)
        maps = maps.where("scale_known")
        m = disturbed(m.join(F.broadcast(maps.select("map_id")), "map_id", "left_semi"))
        truth = m.where("m_id >= 0").select("map_id", "m_id", F.col("m_id").alias("s_id"))
        parts.append(ev.accepted(ev.pair_pr(match.match_known(m, s), truth, maps.select("map_id"))))
    pr = parts[0].union(parts[1])
    mean = lambda c: F.round(F.avg(c), 6).alias(c)
    return pr.agg(F.count("*").alias("maps"), F.sum(F.col("accepted").cast("int")).cast("long").alias("found"), mean("precision"), mean("recall"))


_NOISY1 = f"{_P}, m as (select * replace ({_NOISY[0]} as degree, {_NOISY[1]} as mask) from mp where map_id = {ONE})"
_WIDE2 = t.wide(t.wide("{}"))


@query("q_disturbed_candidates", f"{_NOISY1} select 'strict' as conditions, count(*) as pairs, count(*) filter (m_id = s_id) as right from m join img s on m.degree = s.degree and {t.agree('m.mask', 's.mask')} "
       "union all select 'loose', count(*), count(*) filter (m_id = s_id) from m join img s on abs(m.degree - s.degree) <= 1 "
       f"and bit_count(m.mask & (16777215 - {t.wide(t.wide('s.mask'))})) <= 1 and bit_count(s.mask & (16777215 - {t.wide(t.wide('m.mask'))})) <= 1")
def q_disturbed_candidates(spark, d):
    """Candidates of a misread map, and how many of them are right, under strict and under loosened conditions."""
    m, s = one_map(spark, d)
    m, out = disturbed(m), None
    for name, p in (("strict", Pruners()), ("loose", Pruners(degree_slack=1, bearing_sectors=2, bearings_missing=1))):
        n = match.shift_candidates(m, s, p).agg(F.count("*").alias("pairs"), F.count_if(F.col("m_id") == F.col("s_id")).alias("right")).select(F.lit(name).alias("conditions"), "pairs", "right")
        out = n if out is None else out.union(n)
    return out


_BUCKET = "case when mpp <= 2000 then '<=2' when mpp <= 4000 then '<=4' when mpp <= 7000 then '<=7' else '>7' end"


@query("q_pr_by_resolution", _KNOWN + f" select {_BUCKET} as bucket, count(*) as maps, round(avg(precision), 6) as precision, round(avg(recall), 6) as recall from pr group by 1")
def q_pr_by_resolution(spark, d):
    return _pr(spark, d).groupBy(resolution_bucket("mpp").alias("bucket")).agg(F.count("*").alias("maps"), F.round(F.avg("precision"), 6).alias("precision"), F.round(F.avg("recall"), 6).alias("recall"))


@query("q_report_pivot", _KNOWN + " select service, round(avg(case when area = 0 then precision end), 6) as area_0, round(avg(case when area = 1 then precision end), 6) as area_1 from pr group by service")
def q_report_pivot(spark, d):
    return _pr(spark, d).groupBy("service").pivot("area", [0, 1]).agg(F.round(F.avg("precision"), 6)).select("service", F.col("0").alias("area_0"), F.col("1").alias("area_1"))


@query("q_missed_pairs", _KNOWN1 + " select map_id, m_id, s_id from rel anti join ret using (map_id, m_id, s_id)")
def q_missed_pairs(spark, d):
    _, truth, got = known_pairs(spark, d, 1)
    return truth.join(got, ["map_id", "m_id", "s_id"], "left_anti")


@query("q_pair_setops", _KNOWN1 + " select 'both' as kind, count(*) as n from (select map_id, m_id, s_id from ret intersect select * from rel) union all select 'false', count(*) from (select map_id, m_id, s_id from ret except select * from rel) union all select 'any', count(*) from (select map_id, m_id, s_id from ret union select * from rel)")
def q_pair_setops(spark, d):
    _, rel, got = known_pairs(spark, d, 1)
    ret = got.select("map_id", "m_id", "s_id")
    n = lambda df, k: df.agg(F.count("*").alias("n")).select(F.lit(k).alias("kind"), "n")
    return n(ret.intersect(rel), "both").union(n(ret.exceptAll(rel), "false")).union(n(ret.union(rel).distinct(), "any"))


@query("q_metric_map", _KNOWN1 + " select map_id, correct, returned, relevant from pr")
def q_metric_map(spark, d):
    """The measures of a map as one map value, taken apart again by key."""
    maps, truth, got = known_pairs(spark, d, 1)
    pr = ev.pair_pr(got, truth, maps.select("map_id"))
    bag = pr.select("map_id", F.map_from_entries(F.array(*[F.struct(F.lit(c).alias("k"), F.col(c).alias("v")) for c in ("correct", "returned", "relevant")])).alias("bag"))
    return bag.select("map_id", *[F.element_at("bag", c).alias(c) for c in ("correct", "returned", "relevant")])


@query("q_amplification", "with " + t.planted() + " select map_id, round(2 * (mpp / 1000) / 0.3, 4) as px from maps")
def q_amplification(spark, d):
    """Pixels on a 0.3 m image that two map pixels become."""
    return map_list(spark, d, nets(spark, d)).select("map_id", ev.amplified(F.lit(2.0), F.col("mpp") / 1000, F.lit(0.3)).alias("px"))


@query("q_labels_pr", "with a as (select n_chars >= 500 as ret, quality = 1 as rel from documents join labels using (doc_id)) select count(*) filter (ret) as returned, count(*) filter (rel) as relevant, count(*) filter (ret and rel) as correct, "
       "round(count(*) filter (ret and rel) / count(*) filter (ret), 6) as precision, round(count(*) filter (ret and rel) / count(*) filter (rel), 6) as recall from a")
def q_labels_pr(spark, d):
    """The two measures on labels that have nothing to do with maps."""
    docs, labels = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "n_chars"), spark.read.parquet(f"{d}/labels.parquet")
    a = docs.join(labels, "doc_id").select((F.col("n_chars") >= 500).alias("ret"), (F.col("quality") == 1).alias("rel"))
    a = a.agg(F.count_if("ret").alias("returned"), F.count_if("rel").alias("relevant"), F.count_if(F.col("ret") & F.col("rel")).alias("correct"))
    return a.select("*", ev.ratio(F.col("correct"), F.col("returned")).alias("precision"), ev.ratio(F.col("correct"), F.col("relevant")).alias("recall"))


@query("q_prune_counts", _OK1 + f" select 'pairs' as step, count(*) as n from every union all select 'degree', count(*) from m join img s on s.area = m.area and m.degree = s.degree union all select 'bearings', count(*) from every where fit union all select 'vote', count(*) from kept union all select 'accepted', count(*) from ok")
def q_prune_counts(spark, d):
    """How many candidates each condition leaves, for one map of known scale."""
    m, s = one_map(spark, d)
    steps = {
        "pairs": match.shift_candidates(m, s, Pruners(degree=False, bearings=False)), "degree": match.shift_candidates(m, s, Pruners(bearings=False)),
        "bearings": match.shift_candidates(m, s), "vote": match.vote(match.shift_candidates(m, s), m, s, match.ALPHA, match.DELTA).select(*match.T_KEYS).distinct(),
        "accepted": match.with_scale(m, s),
    }
    out = None
    for k, df in steps.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(k).alias("step"), "n")
        out = one if out is None else out.union(one)
    return out


def _lattice(jitter: int, w: int, h: int, col: int, row: int) -> str:
    return (
        f"with {t.net('customer', 'c', jitter)}, img as (select s_id, x, y, degree, mask from c_pts), "
        f"m as (select s_id as m_id, x as gx, y as gy, degree, mask from c_pts where col between {col} and {col + w - 1} and r between {row} and {row + h - 1}), "
        "cand as (select distinct s.x - m.gx as tx, s.y - m.gy as ty from m join img s on true), "
        "l as (select tx, ty, m_id, gx + tx as x, gy + ty as y from cand, m), "
        "nine as (select i.i, j.j from (values (-1), (0), (1)) i(i), (values (-1), (0), (1)) j(j)), "
        "sp as (select s_id, x as ix, y as iy, floor(x / 30000)::bigint + i as cx, floor(y / 30000)::bigint + j as cy from img, nine), "
        "h as (select tx, ty, m_id, s_id, (l.x - ix) * (l.x - ix) + (l.y - iy) * (l.y - iy) as d2 from l join sp on cx = floor(l.x / 30000)::bigint and cy = floor(l.y / 30000)::bigint where (l.x - ix) * (l.x - ix) + (l.y - iy) * (l.y - iy) <= 900000000), "
        "n as (select tx, ty, m_id, (min((d2, s_id)))[2] as s_id from h group by all), "
        "ok as (select tx, ty, least(count(*), count(distinct s_id)) as matched from n group by all having least(count(*), count(distinct s_id)) * 1000000 >= (select count(*) from m) * 700000) "
        "select count(distinct (floor(tx / 60000), floor(ty / 60000))) as places, max(matched) as best, cast((select count(*) from m) as bigint) as points from ok"
    )


def _ambiguity(name: str, jitter: int, w: int, h: int, col: int = 4, row: int = 3) -> None:
    """How many places a window of the lattice fits: many on a regular grid, one where streets differ."""

    def run(spark, d):
        s = network(spark, d, jitter=jitter).points()
        m = s.where(F.col("col").between(col, col + w - 1) & F.col("r").between(row, row + h - 1)).select(
            F.lit(1).alias("map_id"), F.col("s_id").alias("m_id"), F.col("x").alias("gx"), F.col("y").alias("gy"), "degree", "mask"
        )
        m, s = materialize(m, "map_points"), materialize(s, "image_points")
        c = match.tile_candidates(m, s, match.ALPHA, match.DELTA, Pruners(degree=False, bearings=False))
        ok = exam.accept(exam.score(c, m, s, match.DELTA, match.shift_place(), match.T_KEYS), match.sizes(m), match.ALPHA)
        return ok.agg(
            F.count_distinct(cell("tx", 60_000), cell("ty", 60_000)).alias("places"), F.max("matched").alias("best"), F.max("m_size").alias("points")
        )

    query(name, _lattice(jitter, w, h, col, row))(run)


_ambiguity("q_ambiguity_grid", 0, 5, 4)
_ambiguity("q_ambiguity_unique", 30_000, 9, 8)
_ambiguity("q_small_but_ambiguous", 0, 4, 4, 2, 6)
_ambiguity("q_small_but_unique", 40_000, 4, 4, 2, 6)


@query("q_locate")
def q_locate(spark, d):
    """Every map against the image points of both areas at once: where, if anywhere, it lies; the maps without a scale go through the pyramid."""
    n = nets(spark, d)
    maps = map_list(spark, d, n)
    m = plant(maps, 0, n[0].points()).union(plant(maps, 1, n[1].points()))
    far = 100_000_000  # area 1 is laid 100 km east of area 0
    s = n[0].points().union(n[1].points().withColumn("s_id", F.col("s_id") + 10_000_000).withColumn("x", F.col("x") + far))
    m, s = materialize(m, "map_points"), materialize(s, "image_points")
    known = F.broadcast(maps.select("map_id", "scale_known"))
    with_, without = (m.join(known, "map_id").where(c).drop("scale_known") for c in ("scale_known", "not scale_known"))
    shift = match.pick_best(match.with_scale(with_, s), match.T_KEYS).select("map_id", F.col("tx").cast("double").alias("tx"), F.col("ty").cast("double").alias("ty"), "matched", "m_size")
    free = pyramid.best_unknown(without, s).select("map_id", "tx", "ty", "matched", "m_size")
    return shift.union(free).select("map_id", (F.col("tx") > far // 2).cast("int").alias("area"), "tx", "ty", "matched", "m_size")


_VOLUME = "with " + t.net("orders", "o") + ", det as (select l_orderkey * 10 + l_linenumber as m_id, l_orderkey as k, x + (cast(l_quantity as bigint) * 1237 + l_linenumber * 811) % 60001 - 30000 as x, y + (cast(l_quantity as bigint) * 2179 + l_linenumber * 433) % 60001 - 30000 as y from lineitem join o_nodes on k = l_orderkey), " \
    "nine as (select i.i, j.j from (values (-1), (0), (1)) i(i), (values (-1), (0), (1)) j(j)), sp as (select s_id, degree, x as ix, y as iy, floor(x / 30000)::bigint + i as cx, floor(y / 30000)::bigint + j as cy from o_pts, nine), " \
    "h as (select m_id, k, s_id, degree, row_number() over (partition by m_id order by (x - ix) * (x - ix) + (y - iy) * (y - iy), s_id) as rn from det join sp on cx = floor(x / 30000)::bigint and cy = floor(y / 30000)::bigint where (x - ix) * (x - ix) + (y - iy) * (y - iy) <= 900000000) "


@query("q_volume_detections", _VOLUME + "select degree, count(*) as detections, count(*) filter (s_id = k) as own, count(distinct s_id) as points from h where rn = 1 group by degree")
def q_volume_detections(spark, d):
    """Many detections against many image points: each order line is one near its order's crossing, and meets the nearest image point."""
    n = network(spark, d, "orders")
    shift = lambda q, o: (F.col("q") * q + F.col("l_linenumber") * o) % 60_001 - 30_000
    lines = spark.read.parquet(f"{d}/lineitem.parquet").select(F.col("l_orderkey").cast("long").alias("k"), F.col("l_linenumber").cast("long").alias("l_linenumber"), F.col("l_quantity").cast("long").alias("q"))
    det = lines.join(n.nodes.select("k", "x", "y"), "k").select("k", (F.col("k") * 10 + F.col("l_linenumber")).alias("m_id"), (F.col("x") + shift(1237, 811)).alias("x"), (F.col("y") + shift(2179, 433)).alias("y"))
    s = n.points()
    best = exam.near(det, s, match.DELTA, ["k"]).groupBy("k", "m_id").agg(F.min(F.struct("d2", "s_id")).alias("n"))
    hit = best.select("k", F.col("n.s_id").alias("s_id")).join(s.select("s_id", "degree"), "s_id")
    return hit.groupBy("degree").agg(F.count("*").alias("detections"), F.count_if(F.col("s_id") == F.col("k")).alias("own"), F.count_distinct("s_id").alias("points"))
