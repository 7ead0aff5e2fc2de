"""DuckDB text of the derived inputs, written apart from the DataFrame code so that the two check each other."""

from __future__ import annotations

BASES = {
    "customer": "c_custkey as k, cast(round(c_acctbal * 100) as bigint) as v, cast(c_nationkey as bigint) as g, c_mktsegment as label",
    "part": "p_partkey as k, cast(round(p_retailprice * 100) as bigint) as v, cast(p_size as bigint) as g, p_brand as label",
    "supplier": "s_suppkey as k, cast(round(s_acctbal * 100) as bigint) as v, cast(s_nationkey as bigint) as g, s_name as label",
    "orders": "o_orderkey as k, cast(round(o_totalprice * 100) as bigint) as v, o_custkey % 25 as g, o_orderpriority as label",
}


def sector(dx: str, dy: str) -> str:
    def inner(x: str, y: str) -> str:
        return "(" + " + ".join(f"(({y}) * 1000000 >= ({x}) * {t})::int" for t in (267949, 577350, 1000000, 1732051, 3732051)) + ")"

    return (
        f"(case when ({dx}) > 0 and ({dy}) >= 0 then {inner(dx, dy)} when ({dx}) <= 0 and ({dy}) > 0 then 6 + {inner(dy, f'-({dx})')} "
        f"when ({dx}) < 0 and ({dy}) <= 0 then 12 + {inner(f'-({dx})', f'-({dy})')} else 18 + {inner(f'-({dy})', dx)} end)"
    )


def wide(m: str) -> str:
    return f"(({m} | ({m} << 1) | ({m} >> 23) | ({m} >> 1) | (({m} & 1) << 23)) & 16777215)"


def agree(a: str, b: str) -> str:
    return f"(({a} & (16777215 - {wide(b)})) = 0 and ({b} & (16777215 - {wide(a)})) = 0)"


def net(carrier: str, p: str, jitter: int = 30000) -> str:
    """CTEs ``p_nodes, p_seg, p_ends, p_pts`` of a carrier's street lattice."""
    j, span = jitter, 2 * jitter + 1
    return f"""
{p}_base as (select {BASES[carrier]} from {carrier}),
{p}_dims as (select cast(ceil(sqrt(count(*))) as bigint) as c, count(*) as n from {p}_base),
{p}_nodes as (
  select k, v, g, label, k % c as col, k // c as r, c, n,
         (k % c) * 120000 + (v + 100000) % {span} - {j} as x,
         (k // c) * 120000 + (((k * k) % 10007) * 31 + g * 97) % {span} - {j} as y
  from {p}_base, {p}_dims),
{p}_seg as (
  select a.k * 2 as seg_id, a.k as a, b.k as b, a.x as ax, a.y as ay, b.x as bx, b.y as "by"
  from {p}_nodes a join {p}_nodes b on b.k = a.k + 1 and b.r = a.r where (a.k * 7 + a.g) % 10 < 8
  union all
  select a.k * 2 + 1, a.k, b.k, a.x, a.y, b.x, b.y
  from {p}_nodes a join {p}_nodes b on b.k = a.k + a.c where (a.k * 3 + a.g * 5 + a.v) % 10 < 8),
{p}_ends as (
  select s_id, dx, dy, {sector('dx', 'dy')} as bearing from (
    select a as s_id, bx - ax as dx, "by" - ay as dy from {p}_seg union all select b, ax - bx, ay - "by" from {p}_seg)
  where dx <> 0 or dy <> 0),
{p}_pts as (
  select s_id, x, y, col, r, label, degree, bearings, mask from (
    select s_id, cast(count(*) as int) as degree, list_sort(list(bearing)) as bearings, bit_or(1::bigint << bearing) as mask
    from {p}_ends group by s_id having count(*) >= 3) join {p}_nodes on k = s_id)"""


def planted(areas: tuple[int, ...] = (0, 1)) -> str:
    """CTEs of both networks (``p``: part, area 0; ``c``: customer, area 1), ``maps``, map points ``mp`` with ground place, image points ``img``."""
    maps, pts, imgs = [], [], []
    for area, p in ((0, "p"), (1, "c")):
        if area not in areas:
            continue
        maps.append(
            f"select cast(n_nationkey + {25 * area} as int) as map_id, cast(n_regionkey as int) as service, {area} as area, "
            f"cast(1200 + (n_nationkey * 537) % 12881 as bigint) as mpp, n_regionkey <> 0 as scale_known, "
            f"(n_nationkey * 7 + {area * 3}) % greatest(1, c - 10 + 1) as col0, (n_nationkey * 5 + {area}) % greatest(1, n // c - 9 + 1) as row0 from nation, {p}_dims"
        )
        pts.append(f"""
  select map_id, s_id as m_id, ((x + (s_id * 37) % 16001 - 8000 - (col0 * 120000 - 60000)) * 1000) // mpp as px,
         (((row0 + 9) * 120000 - 60000 - (y + (s_id * 53) % 16001 - 8000)) * 1000) // mpp as py, degree, mask, label, mpp, area
  from {p}_pts join maps on area = {area} and col between col0 and col0 + 9 and r between row0 and row0 + 8 where (s_id * 13) % 20 >= 5
  union all
  select map_id, -s_id - 1, ((s_id * 1009) % 1200000 * 1000) // mpp, ((s_id * 3011) % 1080000 * 1000) // mpp, degree, mask, label, mpp, area
  from {p}_pts join maps on area = {area} and col between col0 and col0 + 9 and r between row0 and row0 + 8 where s_id % 20 = 0""")
        imgs.append(f"select {area} as area, s_id, x, y, degree, mask, label from {p}_pts")
    nets = ",".join(net(t, p) for t, p, a in (("part", "p", 0), ("customer", "c", 1)) if a in areas)
    return f"""{nets},
maps as ({' union all '.join(maps)}),
mp as (select *, (px * mpp) // 1000 as gx, -((py * mpp) // 1000) as gy from ({' union all '.join(pts)})),
img as ({' union all '.join(imgs)}),
msize as (select map_id, count(*) as m_size from mp group by map_id)"""


def shifts(only: str = "true", cond: str | None = None, alpha_ppm: int = 700000, delta: int = 30000, name: str = "") -> str:
    """CTEs ``ok`` (accepted shifts of maps for which ``only`` holds) on top of ``planted``; voting keeps it small."""
    cond = cond if cond is not None else f"m.degree = s.degree and {agree('m.mask', 's.mask')}"
    d = delta
    return f"""
use_maps as (select map_id from maps where {only}),
m as (select mp.* from mp join use_maps using (map_id)),
every as (select m.map_id, m.m_id, s.s_id, m.area, s.x - m.gx as tx, s.y - m.gy as ty, ({cond}) as fit from m join img s on s.area = m.area),
votes as (select map_id, floor(tx / {d})::bigint as cx, floor(ty / {d})::bigint as cy, count(*) as voters from every group by all),
cand as (select distinct map_id, area, tx, ty, floor(tx / {d})::bigint as cx, floor(ty / {d})::bigint as cy from every where fit),
nine as (select i.i, j.j from (values (-1), (0), (1)) i(i), (values (-1), (0), (1)) j(j)),
c9 as (select map_id, cx, cy, cx + i as vx, cy + j as vy from (select distinct map_id, cx, cy from cand), nine),
full_cells as (
  select c.map_id, c.cx, c.cy from c9 c join votes v on v.map_id = c.map_id and v.cx = c.vx and v.cy = c.vy
  join msize z on z.map_id = c.map_id group by c.map_id, c.cx, c.cy, z.m_size having sum(v.voters) * 1000000 >= z.m_size * {alpha_ppm}),
kept as (select cand.* from cand semi join full_cells using (map_id, cx, cy)),
landed as (select *, floor(x / {d})::bigint as cx, floor(y / {d})::bigint as cy from (select k.map_id, k.area, k.tx, k.ty, m.m_id, m.gx + k.tx as x, m.gy + k.ty as y from kept k join m using (map_id))),
spread as (select area, s_id, x as ix, y as iy, floor(x / {d})::bigint + nine.i as cx, floor(y / {d})::bigint + nine.j as cy from img, nine),
hits as (
  select l.map_id, l.tx, l.ty, l.m_id, s.s_id, (l.x - s.ix) * (l.x - s.ix) + (l.y - s.iy) * (l.y - s.iy) as d2
  from landed l join spread s on s.area = l.area and s.cx = l.cx and s.cy = l.cy
  where (l.x - s.ix) * (l.x - s.ix) + (l.y - s.iy) * (l.y - s.iy) <= {d}::bigint * {d}),
per_m as (select map_id, tx, ty, m_id, min(d2) as d2, (min((d2, s_id)))[2] as s_id from hits group by all),
scored as (select map_id, tx, ty, count(*) as n_m, count(distinct s_id) as n_s, cast(sum(d2) as bigint) as sse from per_m group by all),
ok as (select s.*, m_size, least(n_m, n_s) as matched from scored s join msize using (map_id) where least(n_m, n_s) * 1000000 >= m_size * {alpha_ppm}),
best as (select * from (select *, row_number() over (partition by map_id order by matched desc, sse, tx, ty) as rn from ok) where rn = 1),
best_hits as (select h.* from hits h join best b using (map_id, tx, ty)),
ret as (
  select map_id, m_id, s_id, d2 from (
    select *, row_number() over (partition by map_id, m_id order by d2, s_id) as rm, row_number() over (partition by map_id, s_id order by d2, m_id) as rs from best_hits)
  where rm = 1 and rs = 1),
rel as (select map_id, m_id, m_id as s_id from m where m_id >= 0),
pr0 as (
  select u.map_id, service, area, mpp,
    (select count(*) from ret where ret.map_id = u.map_id) as returned, (select count(*) from rel where rel.map_id = u.map_id) as relevant,
    (select count(*) from ret join rel using (map_id, m_id, s_id) where ret.map_id = u.map_id) as correct
  from maps u join use_maps using (map_id)),
pr as (select *, case when returned > 0 then round(correct / returned, 6) end as precision, case when relevant > 0 then round(correct / relevant, 6) end as recall from pr0)"""
