"""Registered queries of imagery, map scanning, exchange formats and streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conflate.functions.exprs import cell
from conflate.functions.geodesy import equirect, haversine, to_lonlat
from conflate.operators import evaluate as ev
from conflate.operators import imagery as im
from conflate.operators import mapscan as ms
from conflate.operators import triangulate as tr
from conflate.operators import warp
from conflate.operators.pyramid import build
from conflate.plans import sql_text as t
from conflate.plans.matching import LAT0, LON0, nets
from conflate.plans.materialize import materialize, shared_dir
from conflate.sources import io, raster
from conflate.sources.fixtures import BLOCK, WIN_H, distort, map_list, network, plant
from conflate.streaming import detections as st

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

# ---------------------------------------------------------------- imagery

_PX = "with px as (select vec_id, label, ((i - 1) % 8)::int as px, ((i - 1) // 8)::int as py, embedding[i]::double as v from (select vec_id, label, embedding, unnest(range(1, 65)) as i from embeddings))"
_TS = _PX + ", tp as (select label, px, py, avg(v) as tv from px group by all), sc as (select p.vec_id, tp.label, corr(v, tv) as score from px p join tp using (px, py) group by all)"


def _patches(spark, d) -> DataFrame:
    e = spark.read.parquet(f"{d}/embeddings.parquet")
    return raster.from_patch(e).join(e.select("vec_id", "label"), "vec_id")


def _template_scores(spark, d) -> DataFrame:
    p = _patches(spark, d)
    mean = p.groupBy("label", "px", "py").agg(F.avg("v").alias("v"))
    return im.template_scores(p.drop("label"), mean)


@query("q_patch_pixels", _PX + " select vec_id, px, py, round(v, 6) as v from px")
def q_patch_pixels(spark, d):
    return _patches(spark, d).select("vec_id", "px", "py", F.round("v", 6).alias("v"))


@query("q_template_scores", _TS + " select vec_id, label, round(score, 4) as score from sc")
def q_template_scores(spark, d):
    return _template_scores(spark, d).select("vec_id", "label", F.round("score", 4).alias("score"))


@query("q_template_best", _TS + ", b as (select vec_id, arg_max(label, score) as found from sc group by vec_id) select b.vec_id, found, label as truth from b join embeddings using (vec_id)")
def q_template_best(spark, d):
    """Best template of each patch beside its label."""
    best = _template_scores(spark, d).groupBy("vec_id").agg(F.max_by("label", "score").alias("found"))
    return best.join(spark.read.parquet(f"{d}/embeddings.parquet").select("vec_id", F.col("label").alias("truth")), "vec_id")


@query("q_overlay_pixels", _PX + " select t.vec_id as img_id, t.px, t.py, round(case when s.v is null then t.v else t.v * (1 - 0.25) + s.v * 0.25 end, 6) as v from px t left join px s on s.vec_id = t.vec_id and s.px = t.px + 1 and s.py = 7 - t.py")
def q_overlay_pixels(spark, d):
    """Each patch overlaid by its own mirrored and shifted copy at a quarter of opacity."""
    p = _patches(spark, d).select(F.col("vec_id").alias("img_id"), "px", "py", "v")
    coef = p.select("img_id").distinct().select("img_id", *[F.lit(float(v)).alias(c) for c, v in zip("abcdef", (1, 0, 1, 0, -1, 7), strict=True)])
    return warp.overlay(p, p, coef, 0.25).select("img_id", "px", "py", F.round("v", 6).alias("v"))


def _displacements(spark, d) -> DataFrame:
    return network(spark, d).nodes.select("g", F.col("k").alias("v_id"), (F.col("x") - F.col("col") * BLOCK).alias("dx"), (F.col("y") - F.col("r") * BLOCK).alias("dy"))


_VM = _C + ", v as (select g, k as v_id, x - col * 120000 as dx, y - r * 120000 as dy from c_nodes), co as (select a.g, a.v_id, a.dx, a.dy, cast(sum(abs(a.dx - b.dx) + abs(a.dy - b.dy)) as bigint) as cost from v a join v b using (g) group by all), md as (select * from (select *, row_number() over (partition by g order by cost, v_id) as rn from co) where rn = 1)"


@query("q_vector_median", _VM + " select g, v_id, dx, dy, cost from md")
def q_vector_median(spark, d):
    return im.vector_median(_displacements(spark, d), ["g"])


@query("q_vector_median_filter", _VM + ", dv as (select v.g, v.v_id, abs(v.dx - md.dx) + abs(v.dy - md.dy) as dev from v join md using (g)), rk as (select *, row_number() over (partition by g order by dev, v_id) as r, count(*) over (partition by g) as n from dv) select g, v_id, dev from rk where r <= ceil(n * 0.5)")
def q_vector_median_filter(spark, d):
    return im.vector_median_filter(_displacements(spark, d), ["g"]).select("g", "v_id", "dev")


@query("q_vector_conflated")
def q_vector_conflated(spark, d):
    """Road vectors laid on an image: controls kept by the vector-median filter drive the triangles, and the moved intersections are the image points."""
    n = network(spark, d)
    dis = distort(n.segments, n.columns)
    node = dis.select(F.col("a").alias("s_id"), F.col("ax").alias("x"), F.col("ay").alias("y")).union(dis.select("b", "bx", "by")).distinct()
    pts = node.join(n.points().select("s_id", F.col("x").alias("u"), F.col("y").alias("v")), "s_id")
    disp = pts.select(F.lit(1).alias("map_id"), F.col("s_id").alias("v_id"), (F.col("u") - F.col("x")).alias("dx"), (F.col("v") - F.col("y")).alias("dy"))
    kept = im.vector_median_filter(disp, ["map_id"], keep=0.3)
    ctl = pts.join(kept.select(F.col("v_id").alias("s_id")), "s_id").select(F.lit(1).alias("map_id"), F.col("s_id").alias("p_id"), "x", "y", "u", "v")
    tri = warp.coefficients(tr.delaunay(ctl))
    return warp.warp_points(pts.select(F.lit(1).alias("map_id"), "s_id", "x", "y"), tri, ["map_id"]).select("s_id", "wx", "wy")


def _drawn(spark, d) -> tuple[DataFrame, DataFrame]:
    n = network(spark, d)
    return raster.draw(n.segments), raster.blobs(n.nodes)


@query("q_template_search")
def q_template_search(spark, d):
    """Intersections looked for near where displaced vector data has them; the drawn image gives their true offset back."""
    n = network(spark, d)
    pts = n.points()
    tmpl = im.cross_template(pts)
    at = pts.select("s_id", (cell("x", 10_000) - 2).alias("px"), (cell("y", 10_000) + 1).alias("py"))
    return im.match_template(at, raster.draw(n.segments), tmpl, 3)


# ---------------------------------------------------------------- map scanning

_TX = "with ln as (select doc_id, unnest(string_split(text, chr(10))) as line, unnest(range(0, len(string_split(text, chr(10))))) as py from documents), ink as (select doc_id, py, px - 1 as px from (select doc_id, py, line, unnest(range(1, length(line) + 1)) as px from ln) where substring(line, px, 1) <> ' ')"


def _text_ink(spark, d) -> DataFrame:
    return raster.from_text(spark.read.parquet(f"{d}/documents.parquet"), "doc_id")


@query("q_text_raster", _TX + " select doc_id, cast(py as int) as py, count(*) as ink, cast(min(px) as int) as x0, cast(max(px) as int) as x1 from ink group by all")
def q_text_raster(spark, d):
    """Documents as character rasters: ink of every line."""
    return _text_ink(spark, d).groupBy("doc_id", "py").agg(F.count("*").alias("ink"), F.min("px").alias("x0"), F.max("px").alias("x1"))


_CARRIER = "(select count(*) as texts, cast(sum(length(replace(replace({1}, ' ', ''), chr(10), ''))) as bigint) as ink from {0})"


@query("q_raster_carriers", "select 'pages' as carrier, * from " + _CARRIER.format("pages", "html") + " union all select 'benchmark', * from " + _CARRIER.format("benchmark", "text") + " union all select 'conversations', * from " + _CARRIER.format("conversations", "text"))
def q_raster_carriers(spark, d):
    """The other text tables as character rasters: their texts and ink pixels."""
    out = None
    for name, key, text in (("pages", "page_id", "html"), ("benchmark", "item_id", "text"), ("conversations", "conv_id", "text")):
        df = spark.read.parquet(f"{d}/{name}.parquet")
        ink = raster.from_text(df, key, text).agg(F.count("*").alias("ink"))
        one = df.agg(F.count("*").alias("texts")).crossJoin(ink).select(F.lit(name).alias("carrier"), "texts", "ink")
        out = one if out is None else out.union(one)
    return out


@query("q_road_width", _TX + ", g as (select px - lag(px) over (partition by doc_id, py order by px) - 1 as gap from ink) select cast(gap as int) as gap, count(*) as n from g where gap > 0 group by gap")
def q_road_width(spark, d):
    return ms.road_width(_text_ink(spark, d), ["doc_id"])


@query("q_threshold", _PX + ", r as (select min(v) as lo, max(v) as hi from px), h as (select cast(floor((v - lo) / (hi - lo) * 255) as int) as bin, count(*) as n from px, r group by 1), w as (select bin, sum(n) over (order by bin) as w0, sum(n * bin) over (order by bin) as s0 from h), tt as (select sum(n) as w, sum(n * bin) as s from h), "
       "sc as (select bin, round(((s * w0 - s0 * w)::double / w) * ((s * w0 - s0 * w)::double / w) / (w0::double * (w - w0)), 3) as between_ from w, tt where w0 < w) select bin, between_ as \"between\" from sc order by between_ desc, bin limit 1")
def q_threshold(spark, d):
    """Foreground threshold of the patches' grey values."""
    p = _patches(spark, d)
    r = F.broadcast(p.agg(F.min("v").alias("lo"), F.max("v").alias("hi")))
    bins = p.crossJoin(r).groupBy(F.floor((F.col("v") - F.col("lo")) / (F.col("hi") - F.col("lo")) * 255).cast("int").alias("bin")).agg(F.count("*").alias("n"))
    return ms.otsu(bins)


_DR = _C + ", sn as (select *, floor(greatest(abs(bx - ax), abs(\"by\" - ay)) / 10000)::bigint + 1 as n from c_seg), si as (select *, unnest(range(0, n + 1)) as i from sn), " \
    "road as (select distinct floor((ax + floor((bx - ax) * i / n)) / 10000)::bigint as px, floor((ay + floor((\"by\" - ay) * i / n)) / 10000)::bigint as py from si), " \
    "nine as (select a.i, b.j from (values (-1), (0), (1)) a(i), (values (-1), (0), (1)) b(j))"
_DIL = "(select distinct px + i as px, py + j as py from {0}, nine)"
_ERO = "(select px, py from (select px + i as px, py + j as py from {0}, nine) group by px, py having count(*) = 9)"


@query("q_draw", _DR + " select px, py from road")
def q_draw(spark, d):
    return _drawn(spark, d)[0]


@query("q_dilate", _DR + f" select px, py from {_DIL.format('road')}")
def q_dilate(spark, d):
    return ms.dilate(_drawn(spark, d)[0])


@query("q_erode", _DR + f", fat as {_DIL.format('road')} select px, py from {_ERO.format('fat')}")
def q_erode(spark, d):
    """Erosion of the widened roads; with the widening before it, a closing."""
    return ms.close(_drawn(spark, d)[0])


@query("q_open_close", _DR + f", fat as {_DIL.format('road')}, er as {_ERO.format('fat')}, er2 as {_ERO.format('er')} select px, py from {_DIL.format('er2')}")
def q_open_close(spark, d):
    return ms.open_(ms.close(_drawn(spark, d)[0]))


_RING = "(values (0, 1, 0), (1, 1, 1), (1, 0, 2), (1, -1, 3), (0, -1, 4), (-1, -1, 5), (-1, 0, 6), (-1, 1, 7)) r(i, j, b)"


@query("q_map_corners", _DR + f", nb as (select a.px, a.py, bit_or(1 << r.b) as mask from road a, {_RING}, road z where z.px = a.px + r.i and z.py = a.py + r.j group by all), cr as (select px, py, bit_count(mask & (255 - (((mask << 1) | (mask >> 7)) & 255)))::int as branches from nb) select * from cr where branches >= 3")
def q_map_corners(spark, d):
    return ms.corners(_drawn(spark, d)[0])


@query("q_thin")
def q_thin(spark, d):
    return ms.thin(ms.dilate(_drawn(spark, d)[0]), 2)


@query("q_components")
def q_components(spark, d):
    """Connected components of roads and text blobs together: how many of each size."""
    road, text = _drawn(spark, d)
    n = ms.components(road.union(text)).groupBy("component").agg(F.count("*").alias("pixels"))
    return n.groupBy("pixels").agg(F.count("*").alias("components"))


@query("q_linear_components")
def q_linear_components(spark, d):
    road, text = _drawn(spark, d)
    return ms.linear_components(road.union(text))


_DET = "with " + t.planted((1,)) + ", f as (select map_id, m_id as f_id, gx + col0 * 120000 - 60000 as x, gy + (row0 + 9) * 120000 - 60000 as y from mp join maps using (map_id)), tr as (select map_id, s_id as t_id, x, y from maps join c_pts on col between col0 and col0 + 9 and r between row0 and row0 + 8), " \
    "h as (select map_id, f_id, t_id from f join tr using (map_id) where (f.x - tr.x) * (f.x - tr.x) + (f.y - tr.y) * (f.y - tr.y) <= 144000000), hc as (select map_id, count(distinct f_id) as r, count(distinct t_id) as s from h group by map_id), fc as (select map_id, count(*) as found from f group by map_id), tc as (select map_id, count(*) as truth from tr group by map_id)"


@query("q_detection_pr", _DET + " select map_id, found, truth, coalesce(r, 0) as \"right\", coalesce(s, 0) as seen, round(coalesce(r, 0) / found, 6) as precision, round(coalesce(s, 0) / truth, 6) as recall from fc join tc using (map_id) left join hc using (map_id)")
def q_detection_pr(spark, d):
    """How many of the planted maps' points are true intersections, and how many of those were found, within 12 m."""
    n = nets(spark, d)
    maps = map_list(spark, d, n).where("area = 1")
    pts = n[1].points()
    m = plant(maps, 1, pts).join(F.broadcast(maps.select("map_id", "col0", "row0")), "map_id")
    found = m.select("map_id", F.col("m_id").alias("f_id"), (F.floor(F.col("px") * F.col("mpp") / 1000) + F.col("col0") * BLOCK - BLOCK // 2).alias("x"), (-F.floor(F.col("py") * F.col("mpp") / 1000) + (F.col("row0") + WIN_H) * BLOCK - BLOCK // 2).alias("y"))
    truth = pts.join(F.broadcast(maps), F.col("col").between(F.col("col0"), F.col("col0") + 9) & F.col("r").between(F.col("row0"), F.col("row0") + 8)).select("map_id", F.col("s_id").alias("t_id"), "x", "y")
    return ev.detection_pr(found, truth, 12_000, ("map_id",))


def scanned(spark, d) -> DataFrame:
    """Crossings that scanning finds in the drawn road image with text blobs."""
    road, text = _drawn(spark, d)
    return ms.scan(road.union(text).distinct())


@query("q_scan_points")
def q_scan_points(spark, d):
    """Crossings read from the drawn map by the whole scan: pixel, number of roads and their directions."""
    return scanned(spark, d).select("x", "y", "degree", "mask")


@query("q_scan_accuracy")
def q_scan_accuracy(spark, d):
    """Precision and recall of the scanned crossings within five pixels of the true ones."""
    found = materialize(scanned(spark, d).select(F.col("j_id").alias("f_id"), "x", "y"), "crossings")
    truth = network(spark, d).points().select(F.col("s_id").alias("t_id"), cell("x", 10_000).alias("x"), cell("y", 10_000).alias("y"))
    return ev.detection_pr(found, truth, 5)


@query("q_overlay_triangles")
def q_overlay_triangles(spark, d):
    """Each patch overlaid by a copy of itself that five control points distort, each triangle by its own transformation."""
    p = _patches(spark, d).select(F.col("vec_id").alias("img_id"), "px", "py", "v")
    ctl = [(1, 0, 0, 0, 0, 0), (1, 1, 7, 0, 7, 0), (1, 2, 0, 7, 0, 7), (1, 3, 7, 7, 7, 7), (1, 4, 3, 4, 5, 3)]
    tri = warp.coefficients(tr.delaunay(spark.createDataFrame(ctl, "map_id int, p_id long, x long, y long, u long, v long"))).drop("map_id")
    each = p.select("img_id").distinct().crossJoin(F.broadcast(tri))
    return warp.overlay_triangles(p, p, each).select("img_id", "px", "py", F.round("v", 6).alias("v"))


# ---------------------------------------------------------------- exchange

@query("q_geojson", _C + " select s_id, '{\"type\":\"Feature\",\"id\":' || s_id || ',\"geometry\":{\"type\":\"Point\",\"coordinates\":[' || x || ',' || y || ']}}' as feature from c_pts")
def q_geojson(spark, d):
    return io.geojson(network(spark, d).points())


@query("q_geojson_read", _C + " select s_id as id, x, y from c_pts")
def q_geojson_read(spark, d):
    return io.read_geojson(io.geojson(network(spark, d).points()))


@query("q_scan_cells")
def q_scan_cells(spark, d):
    """Points stored by cell, one quarter of the area read back."""
    import uuid

    cells, k, _ = build(network(spark, d).points())
    path = f"{shared_dir(spark)}/cells-{uuid.uuid4().hex}"
    io.save_points(cells.select("s_id", "x", "y", "code"), path, 1, k)
    return io.load_cells(spark, path, 0, 4 ** max(0, k - 1) - 1, 1, k).select("s_id", "x", "y", "code")


@query("q_wkb")
def q_wkb(spark, d):
    return io.to_wkb(network(spark, d).points().select("s_id", "x", "y")).select("s_id", F.hex("wkb").alias("wkb"))


@query("q_ground_distance", _C + f", g as (select seg_id, degrees(ax / 1000 / (6371008.8 * cos(radians({LAT0})))) + ({LON0}) as lon1, degrees(ay / 1000 / 6371008.8) + {LAT0} as lat1, degrees(bx / 1000 / (6371008.8 * cos(radians({LAT0})))) + ({LON0}) as lon2, degrees(\"by\" / 1000 / 6371008.8) + {LAT0} as lat2 from c_seg) "
       "select seg_id, round(2 * 6371008.8 * asin(sqrt(sin(radians(lat2 - lat1) / 2) * sin(radians(lat2 - lat1) / 2) + cos(radians(lat1)) * cos(radians(lat2)) * sin(radians(lon2 - lon1) / 2) * sin(radians(lon2 - lon1) / 2))), 2) as great_circle, "
       "round(6371008.8 * sqrt((radians(lon2 - lon1) * cos(radians((lat1 + lat2) / 2))) * (radians(lon2 - lon1) * cos(radians((lat1 + lat2) / 2))) + radians(lat2 - lat1) * radians(lat2 - lat1)), 2) as plane from g")
def q_ground_distance(spark, d):
    s = network(spark, d).segments
    lon1, lat1 = to_lonlat(F.col("ax") / 1000, F.col("ay") / 1000, LON0, LAT0)
    lon2, lat2 = to_lonlat(F.col("bx") / 1000, F.col("by") / 1000, LON0, LAT0)
    return s.select("seg_id", F.round(haversine(lon1, lat1, lon2, lat2), 2).alias("great_circle"), F.round(equirect(lon1, lat1, lon2, lat2), 2).alias("plane"))


# ---------------------------------------------------------------- detections

def _events(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.parquet(f"{d}/events.parquet")


_TOT = "count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as total"
_TS_OUT = "strftime({0}, '%Y-%m-%d %H:%M:%S')"


def _text_start(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("q_tumbling", f"select {_TS_OUT.format(chr(100) + 'ate_trunc(' + chr(39) + 'hour' + chr(39) + ', ts)')} as start, event_type, {_TOT} from events group by all")
def q_tumbling(spark, d):
    return _text_start(st.windowed(_events(spark, d)))


@query("q_sliding", f"with w as (select unnest([date_trunc('hour', ts) + interval 30 minute * (minute(ts) // 30), date_trunc('hour', ts) + interval 30 minute * (minute(ts) // 30) - interval 30 minute]) as s, event_type, value from events) select {_TS_OUT.format('s')} as start, event_type, {_TOT} from w group by all")
def q_sliding(spark, d):
    return _text_start(st.windowed(_events(spark, d), "sliding"))


@query("q_session", "with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as new from events), s as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as sid from g) "
       f"select {_TS_OUT.format('min(ts)')} as start, user_id, {_TOT} from s group by user_id, sid")
def q_session(spark, d):
    return _text_start(st.windowed(_events(spark, d), "session", by=("user_id",)))


@query("q_daily_detections", f"select strftime(ts, '%Y-%m-%d') as day, {_TOT} from events group by 1")
def q_daily_detections(spark, d):
    return _events(spark, d).groupBy(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))


@query("q_dedupe", "select user_id, event_type, count(*) as n from (select distinct user_id, event_type from events) group by all")
def q_dedupe(spark, d):
    return st.dedupe(_events(spark, d)).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))


@query("q_stream_static", "with " + t.net("customer", "c") + " select degree, count(*) as n, count(distinct user_id) as nodes from events join c_pts on user_id = s_id group by degree")
def q_stream_static(spark, d):
    return st.with_nodes(_events(spark, d), network(spark, d).points()).groupBy("degree").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("nodes"))


@query("q_event_props", "select cast(json_extract_string(props, '$.k') as int) as k, count(*) as n from events group by 1")
def q_event_props(spark, d):
    return _events(spark, d).select(F.from_json("props", "k int").alias("p")).groupBy("p.k").agg(F.count("*").alias("n"))


@query("q_asof_detection", "select p.event_id, c.event_id as before_id from (select * from events where event_type = 'purchase') p asof left join (select * from events where event_type = 'click') c on p.user_id = c.user_id and p.ts > c.ts")
def q_asof_detection(spark, d):
    """The latest click of the same node before each purchase: one union and one running window instead of a range join."""
    e = _events(spark, d).where("event_type in ('purchase', 'click')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc()).rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("before_id", last).where("event_type = 'purchase'").select("event_id", "before_id")


@query("q_residual_quantiles")
def q_residual_quantiles(spark, d):
    """A preview by sketches: distinct nodes and quantiles of values."""
    return _events(spark, d).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("nodes"), F.percentile_approx("value", [0.5, 0.95]).alias("q")).select("event_type", "nodes", F.col("q")[0].alias("median"), F.col("q")[1].alias("p95"))
