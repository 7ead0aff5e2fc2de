"""Street lattices, planted maps and distorted copies, derived from the given tables by integer arithmetic."""

from __future__ import annotations

from dataclasses import dataclass
from math import isqrt

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.functions.exprs import idiv
from conflate.operators.roadnet import intersections

BLOCK = 120_000
JITTER = 30_000
WIN_W, WIN_H = 10, 9

#: key, value in cents, small number, label of each table that carries a network
CARRIERS = {
    "customer": ("c_custkey", "c_acctbal", "c_nationkey", "c_mktsegment"),
    "part": ("p_partkey", "p_retailprice", "p_size", "p_brand"),
    "supplier": ("s_suppkey", "s_acctbal", "s_nationkey", "s_name"),
    "orders": ("o_orderkey", "o_totalprice", "o_custkey % 25", "o_orderpriority"),
}


@dataclass
class Network:
    """A jittered lattice: ``nodes(k, col, r, x, y, g, v, label)`` and ``segments(seg_id, a, b, ax, ay, bx, by)``."""

    nodes: DataFrame
    segments: DataFrame
    columns: int
    size: int

    def points(self, prefix: int | None = None) -> DataFrame:
        """Intersections; ``prefix`` takes the first so many by id, which is an area of the lattice."""
        pts = intersections(self.segments).join(self.nodes.select(F.col("k").alias("s_id"), "x", "y", "col", "r", "label").hint("merge"), "s_id")
        return pts if prefix is None else pts.orderBy("s_id").limit(prefix)


def network(spark: SparkSession, sf_dir: str, carrier: str = "customer", jitter: int = JITTER) -> Network:
    """Lay a table's rows out as a street lattice; links to the right and upper neighbour are kept by residues."""
    k, v, g, label = CARRIERS[carrier]
    rows = spark.read.parquet(f"{sf_dir}/{carrier}.parquet")
    n = rows.count()
    c = isqrt(n - 1) + 1 if n else 1
    span = 2 * jitter + 1
    base = rows.select(
        F.expr(k).cast("long").alias("k"), F.round(F.expr(v) * 100).cast("long").alias("v"), F.expr(g).cast("long").alias("g"), F.expr(label).alias("label")
    )
    nodes = base.select(
        "k", "v", "g", "label", (F.col("k") % c).alias("col"), idiv("k", c).alias("r"),
        ((F.col("k") % c) * BLOCK + (F.col("v") + 100000) % span - jitter).alias("x"),
        (idiv("k", c) * BLOCK + (((F.col("k") * F.col("k")) % 10007) * 31 + F.col("g") * 97) % span - jitter).alias("y"),
    )
    # Merged, here and in points(): the size of a compressed table says too little of its rows' to broadcast them.
    far = nodes.select(F.col("k").alias("b"), F.col("r").alias("br"), F.col("x").alias("bx"), F.col("y").alias("by")).hint("merge")
    step = F.explode(F.array(
        F.struct((F.col("k") + 1).alias("b"), F.lit(0).alias("up"), ((F.col("k") * 7 + F.col("g")) % 10 < 8).alias("open")),
        F.struct((F.col("k") + c).alias("b"), F.lit(1).alias("up"), ((F.col("k") * 3 + F.col("g") * 5 + F.col("v")) % 10 < 8).alias("open")),
    ))
    near = nodes.select("k", "r", "x", "y", step.alias("s")).where("s.open").select("k", "r", "x", "y", "s.b", "s.up")
    segments = near.join(far, "b").where("up = 1 or r = br").select(
        (F.col("k") * 2 + F.col("up")).alias("seg_id"), F.col("k").alias("a"), "b", F.col("x").alias("ax"), F.col("y").alias("ay"), "bx", "by"
    )
    return Network(nodes, segments, c, n)


def map_list(spark: SparkSession, sf_dir: str, nets: dict[int, Network]) -> DataFrame:
    """Two maps for each nation, one an area; the nation's region is the service that made it.

    ``map_id, service, area, mpp`` (millimetres a pixel) ``, scale_known, col0, row0``. Service 0 gives no scale.
    """
    nation = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").cast("long").alias("n"), F.col("n_regionkey").cast("int").alias("service"))
    parts = [
        nation.select(
            (F.col("n") + 25 * area).cast("int").alias("map_id"), "service", F.lit(area).alias("area"), (1200 + (F.col("n") * 537) % 12881).alias("mpp"),
            (F.col("service") != 0).alias("scale_known"),
            ((F.col("n") * 7 + area * 3) % max(1, net.columns - WIN_W + 1)).alias("col0"),
            ((F.col("n") * 5 + area) % max(1, net.size // net.columns - WIN_H + 1)).alias("row0"),
        ) for area, net in nets.items()
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def plant(maps: DataFrame, area: int, points: DataFrame) -> DataFrame:
    """Points of the maps of one area: about 75 % of the window's intersections, 8 m of noise, 5 % spurious.

    ``map_id, m_id, px, py`` (thousandths of a pixel, y down) ``, degree, mask, label, mpp``; a
    planted point keeps its intersection's id, a spurious one has a negative id.
    """
    here = F.broadcast(maps.where(F.col("area") == area))
    k = F.col("s_id")
    inside = points.join(here, F.col("col").between(F.col("col0"), F.col("col0") + WIN_W - 1) & F.col("r").between(F.col("row0"), F.col("row0") + WIN_H - 1))
    left, top = F.col("col0") * BLOCK - BLOCK // 2, (F.col("row0") + WIN_H) * BLOCK - BLOCK // 2
    true_x, true_y = F.col("x") + (k * 37) % 16001 - 8000 - left, top - (F.col("y") + (k * 53) % 16001 - 8000)
    kinds = F.array(
        F.struct(k.alias("m_id"), true_x.alias("gx"), true_y.alias("gy"), ((k * 13) % 20 >= 5).alias("there")),
        F.struct((-k - 1).alias("m_id"), ((k * 1009) % (WIN_W * BLOCK)).alias("gx"), ((k * 3011) % (WIN_H * BLOCK)).alias("gy"), (k % 20 == 0).alias("there")),
    )
    return inside.withColumn("t", F.explode(kinds)).where("t.there").select(
        "map_id", F.col("t.m_id").alias("m_id"), idiv(F.col("t.gx") * 1000, F.col("mpp")).alias("px"), idiv(F.col("t.gy") * 1000, F.col("mpp")).alias("py"),
        "degree", "mask", "label", "mpp",
    )


def distort(segments: DataFrame, columns: int) -> DataFrame:
    """The network as a map whose geometry is about 11 m off, by an amount that changes slowly over the area."""
    def moved(node: str, x: str, y: str):
        col, row = F.col(node) % columns, idiv(node, columns)
        return (F.col(x) + 9000 + 40 * col + (row * row) % 2000).alias(x), (F.col(y) - 7000 + 30 * row).alias(y)

    return segments.select("seg_id", "a", "b", *moved("a", "ax", "ay"), *moved("b", "bx", "by"))
