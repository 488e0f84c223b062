"""Objects on a generated road network: a jittered grid with a share of its vertical streets."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions.draw import chosen, h
from ..model import Rect
from ..session import staged
from ..sources.testdata import table

#: Vertical streets kept, in thousandths, for edge-node ratios like those of three real maps.
SHAPES = {"sparse": 152, "dense": 370, "fine": 274}
HALF_BOX = 632.0


@dataclass
class Network:
    nodes: DataFrame
    edges: DataFrame
    objects: DataFrame  # id, edge, src, dst, len, at (travelled), speed, x, y, vx, vy
    side: int
    adjacency: DataFrame
    name: str = "network"

    def queries(self, at: DataFrame | None = None, rate: float = 0.5, tick: int = 0) -> DataFrame:
        return Rect(HALF_BOX, HALF_BOX).over((self.objects if at is None else at).where(chosen(f"q{tick}", rate)))

    def step(self, at: DataFrame, tick: int, rate: float = 0.5) -> tuple[DataFrame, DataFrame]:
        """For the tick loop: riders of tick + 1 and their updates; turns are forced by the streets, not by `rate`."""
        moved, ups = step(Network(self.nodes, self.edges, at, self.side, self.adjacency), tick + 1)
        return moved.objects, ups


def _along(k: str):
    """Velocity along a street from (ax, ay) to (bx, by), in whole units."""
    way = F.col("b" + k) - F.col("a" + k)
    return F.when(F.col("len") > 0, F.round(F.col("speed") * way / F.col("len"))).otherwise(F.lit(0.0)).alias("v" + k)


def build(spark: SparkSession, sf_dir: str, shape: str = "sparse") -> Network:
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node"))
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"))
    n, count = c.count(), o.count()
    side, w = math.floor(316 * math.sqrt(count)), math.ceil(math.sqrt(n))
    cell = side // w
    jitter = lambda salt: h(salt, "node") % (cell // 2)
    row = F.floor(F.col("node") / w)
    nodes = staged(c.select("node", ((F.col("node") % w) * cell + cell // 4 + jitter("nx")).cast("double").alias("x"), (row * cell + cell // 4 + jitter("ny")).cast("double").alias("y")), "nodes")
    right = nodes.where((F.col("node") % w < w - 1) & (F.col("node") + 1 < n)).select(F.col("node").alias("src"), (F.col("node") + 1).alias("dst"))
    up = nodes.where((F.col("node") + w < n) & ((F.col("node") % w == 0) | (h("ne", "node") % 1000 < SHAPES[shape]))).select(F.col("node").alias("src"), (F.col("node") + w).alias("dst"))
    # Edge numbers follow (src, dst): streets of a node are few, so counts per block of nodes give the offsets.
    e = right.unionByName(up).withColumn("block", F.floor(F.col("src") / 1024))
    before = e.groupBy("block").agg(F.count(F.lit(1)).alias("n")).withColumn("before", F.sum("n").over(W.orderBy("block").rowsBetween(W.unboundedPreceding, -1))).select("block", F.coalesce("before", F.lit(0)).alias("before"))
    e = e.join(before, "block").withColumn("edge", F.col("before") + F.row_number().over(W.partitionBy("block").orderBy("src", "dst")) - 1)
    a, b = (nodes.select(*[F.col(k).alias(p + k) for k in ("node", "x", "y")]) for p in "ab")
    e = e.join(a, F.col("src") == F.col("anode")).join(b, F.col("dst") == F.col("bnode"))
    edges = staged(e.select("edge", "src", "dst", F.hypot(F.col("bx") - F.col("ax"), F.col("by") - F.col("ay")).alias("len"), "ax", "ay", "bx", "by"), "edges")
    m = edges.count()
    placed = o.withColumn("edge", h("oe") % m).join(edges, "edge").withColumn("f", (h("of") % 1000) / F.lit(1000.0))
    at = lambda k: F.round(F.col("a" + k) + (F.col("b" + k) - F.col("a" + k)) * F.col("f")).alias(k)
    speed = (F.lit(20) * (1 + h("v0s") % 10)).cast("double")
    placed = placed.withColumn("speed", speed)
    objects = staged(placed.select("id", "edge", "src", "dst", "len", (F.col("f") * F.col("len")).alias("at"), "speed", at("x"), at("y"), _along("x"), _along("y")), "riders")
    both = edges.select(F.col("src").alias("node"), F.struct("edge", F.col("dst").alias("to")).alias("way")).unionByName(edges.select(F.col("dst").alias("node"), F.struct("edge", F.col("src").alias("to")).alias("way")))
    adjacency = both.groupBy("node").agg(F.array_sort(F.collect_list("way")).alias("ways"))
    return Network(nodes, edges, objects, side, staged(adjacency, "adjacency"))


def step(net: Network, tick: int) -> tuple[Network, DataFrame]:
    """The tick that ends at `tick`: riders advance; who reaches a node takes a drawn street there at a new speed.

    Riders move by whole units along their street. Who reaches a node is put right there by a
    position update with the new velocity (the second result), for moving and static methods alike.
    """
    o = net.objects.withColumn("at", F.col("at") + F.col("speed")).withColumn("x", F.col("x") + F.col("vx")).withColumn("y", F.col("y") + F.col("vy"))
    arrive = o.where("at >= len").join(net.adjacency, F.col("dst") == F.col("node"))
    way = F.element_at("ways", (h(f"n{tick}") % F.size("ways") + 1).cast("int"))
    turned = arrive.select("id", way.alias("way"), F.col("dst").alias("src"), (F.lit(20) * (1 + h(f"v{tick}s") % 10)).cast("double").alias("speed"))
    turned = turned.join(net.edges.select("edge", "len"), F.col("way.edge") == F.col("edge")).select("id", "edge", "src", F.col("way.to").alias("dst"), "len", F.lit(0.0).alias("at"), "speed")
    a, b = (net.nodes.select(*[F.col(k).alias(p + k) for k in ("node", "x", "y")]) for p in "ab")
    turned = turned.join(a, F.col("src") == F.col("anode")).join(b, F.col("dst") == F.col("bnode"))
    names = ["id", "edge", "src", "dst", "len", "at", "speed"]
    turned = turned.select(*names, F.col("ax").alias("x"), F.col("ay").alias("y"), _along("x"), _along("y"), F.lit(True).alias("_turned"))
    on = o.where("at < len").select(*names, "x", "y", "vx", "vy", F.lit(False).alias("_turned"))
    moved = staged(on.unionByName(turned), "riders")
    fixes = moved.where("_turned").select(F.lit(tick).alias("tick"), F.lit(1).cast("long").alias("seq"), F.lit("position").alias("kind"), "id", "x", "y", "vx", "vy")
    return Network(net.nodes, net.edges, moved.drop("_turned"), net.side, net.adjacency), fixes
