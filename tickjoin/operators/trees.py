"""Packed trees as node tables, and the joins that descend them level by level.

A tree is a members table (leaf, the member's box and columns) and, per level, a node table
(node, parent, box, n). Members are cut into slabs by x (quantiles), numbered by y within a slab, and
runs of `capacity` form leaves; runs of `fanout` nodes form the nodes above. Nothing is
sorted globally: slabs are ranges, numbers are windows within a slab.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..model import BOX, inside, usable
from ..session import small, staged

#: Slabs at most; more members make slabs longer, not more of them.
SLABS = 1024
_SLAB = 1 << 32


@dataclass
class Tree:
    members: DataFrame
    nodes: list[DataFrame]  # leaves first, the root last
    counts: list[int]

    @property
    def height(self) -> int:
        return len(self.nodes)


def bucket(v: Column, bounds: list[float]) -> Column:
    """Number of bounds below or at v, as a balanced tree of comparisons."""

    def pick(a: int, z: int) -> Column:
        if a == z:
            return F.lit(a)
        m = (a + z) // 2
        return F.when(v >= F.lit(bounds[m]), pick(m + 1, z)).otherwise(pick(a, m))

    return pick(0, len(bounds))


def _levels(sizes: dict[int, int], capacity: int, fanout: int) -> tuple[list[int], int]:
    """(nodes of each level, leaves first; the last level whose nodes lie within slabs) from the members of each slab."""
    runs = {slab: -(-size // capacity) for slab, size in sizes.items()}
    counts, inner = [sum(runs.values())], 0
    while max(runs.values(), default=1) > 1:
        runs = {slab: -(-run // fanout) for slab, run in runs.items()}
        counts.append(sum(runs.values()))
        inner += 1
    slabs = set(runs)
    while len(slabs) > 1:
        slabs = {slab // fanout for slab in slabs}
        counts.append(len(slabs))
    return counts, inner


def pack(boxes: DataFrame, key: str, capacity: int = 64, fanout: int = 64) -> Tree:
    """Tree over boxes (key, box columns, others); members are ordered by box centre.

    A node's number on every level follows from its leaf's slab and run, and the height from the
    sizes of the slabs, so all levels are one table made by one job. The root is number 0.
    """
    n = boxes.count()
    leaves = max(1, -(-n // capacity))
    slabs = min(SLABS, max(1, round(leaves ** 0.5)))
    mid = boxes.withColumn("_cx", F.col("xlo") + F.col("xhi")).withColumn("_cy", F.col("ylo") + F.col("yhi"))
    bounds = sorted(set(mid.approxQuantile("_cx", [i / slabs for i in range(1, slabs)], 0.25 / slabs))) if slabs > 1 and n else []
    at = F.row_number().over(W.partitionBy("_slab").orderBy("_cy", key)) - 1
    members = mid.withColumn("_slab", bucket(F.col("_cx"), bounds).cast("long")).withColumn("_at", at)
    members = staged(members.withColumn("leaf", F.col("_slab") * _SLAB + F.floor(F.col("_at") / capacity)).drop("_cx", "_cy", "_at", "_slab"), "members")
    sizes = dict(members.groupBy(F.floor(F.col("leaf") / _SLAB)).count().collect())  # a row a slab
    counts, inner = _levels(sizes, capacity, fanout)
    slab, run = F.floor(F.col("leaf") / _SLAB), F.col("leaf") % _SLAB

    def number(level: int) -> Column:
        if level == len(counts) - 1:
            return F.lit(0).cast("long")
        return (slab * _SLAB + F.floor(run / fanout**level) if level <= inner else F.floor(slab / fanout ** (level - inner)) * _SLAB).cast("long")

    box = [F.min("xlo").alias("xlo"), F.max("xhi").alias("xhi"), F.min("ylo").alias("ylo"), F.max("yhi").alias("yhi")]
    above = lambda level: number(level + 1) if level + 1 < len(counts) else F.lit(None).cast("long")
    each = [F.struct(F.lit(k).alias("level"), number(k).alias("node"), above(k).alias("parent")) for k in range(len(counts))]
    nodes = members.groupBy("leaf").agg(*box, F.count(F.lit(1)).alias("n")).select(F.explode(F.array(*each)).alias("at"), *BOX, "n")
    nodes = staged(nodes.groupBy("at.level", "at.node", "at.parent").agg(*box, F.sum("n").alias("n")), "nodes", "level")
    if len(counts) == 1:
        members = members.withColumn("leaf", F.lit(0).cast("long"))
    return Tree(members, [nodes.where(F.col("level") == k).select("node", *BOX, "n", "parent") for k in range(len(counts))], counts)


def point_tree(points: DataFrame, capacity: int = 64, fanout: int = 64) -> Tree:
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", F.col("x").alias("xlo"), F.col("x").alias("xhi"), F.col("y").alias("ylo"), F.col("y").alias("yhi"))
    return pack(p, "pid", capacity, fanout)


def _named(df: DataFrame, prefix: str) -> DataFrame:
    return df.select(*[F.col(c).alias(prefix + c) for c in df.columns])


def _meets(a: str, b: str) -> Column:
    c = F.col
    return (c(a + "xlo") <= c(b + "xhi")) & (c(a + "xhi") >= c(b + "xlo")) & (c(a + "ylo") <= c(b + "yhi")) & (c(a + "yhi") >= c(b + "ylo"))


def _root(tree: Tree) -> Column:
    """The root's number, 0 in packing order, as a column of each query: so the first level is a keyed join too."""
    return F.col("qid").bitwiseAND(F.lit(0).cast("long"))


def probe(tree: Tree, queries: DataFrame) -> DataFrame:
    """Every box descends the tree; at each level one equi-join on the parent with the box test."""
    front = queries.select("qid", *BOX).withColumn("at", _root(tree))
    for level in range(tree.height - 2, -1, -1):
        kids = _named(tree.nodes[level].select("node", "parent", *BOX), "k")
        front = front.join(small(kids, tree.counts[level]), (F.col("at") == F.col("kparent")) & _meets("", "k")).select("qid", *BOX, F.col("knode").alias("at"))
    return front.join(tree.members.select("leaf", "pid", "x", "y"), F.col("at") == F.col("leaf")).where(inside()).select("qid", "pid")


def packed_tree(points: DataFrame, queries: DataFrame, *, capacity: int = 64, fanout: int = 64) -> DataFrame:
    return probe(point_tree(points, capacity, fanout), queries)


def _scaled(v: Column, lo: str, hi: str, top: int) -> Column:
    span = F.col(hi) - F.col(lo)
    return F.when(span > 0, F.least(F.greatest((v - F.col(lo)) / span, F.lit(0.0)), F.lit(1.0)) * top).otherwise(F.lit(0.0))


def _codes(boxes: str, frame: str, top: int, column) -> list[Column]:
    """A box on the scale of a frame, rounded outwards, in the order of BOX."""
    return [getattr(F, r)(_scaled(column(boxes + c), frame + c[0] + "lo", frame + c[0] + "hi", top)) for c, r in zip(BOX, ("floor", "ceil") * 2, strict=True)]


def quantise(tree: Tree, qbytes: int = 2) -> list[DataFrame]:
    """Per level, leaves first: a row a node with its exact box and its children as codes within it.

    Codes are written once. A child's exact box is found in its own row only; the members of a
    leaf, which have no row of their own, keep their point beside the codes. A row holds at
    most `capacity` or `fanout` children.
    """
    top = (1 << (8 * qbytes)) - 1
    kind = {1: "short", 2: "int", 4: "long"}[qbytes]

    def coded(level: int) -> DataFrame:
        if level:
            kids, more = tree.nodes[level - 1].select(F.col("node").alias("kid"), F.col("parent").alias("up"), *BOX), []
        else:
            kids, more = tree.members.select(F.col("pid").alias("kid"), F.col("leaf").alias("up"), *BOX, "x", "y"), ["x", "y"]
        frame = small(_named(tree.nodes[level].select("node", *BOX), "f"), tree.counts[level])
        kids = kids.join(frame, F.col("up") == F.col("fnode"))
        code = [c.cast(kind).alias("c" + n) for c, n in zip(_codes("", "f", top, F.col), BOX, strict=True)]
        row = F.struct("kid", *code, *more)
        return staged(kids.groupBy(F.col("fnode").alias("node"), *["f" + c for c in BOX]).agg(F.collect_list(row).alias("kids")), "codes")

    with ThreadPoolExecutor(tree.height) as levels:
        return list(levels.map(coded, range(tree.height)))


def quantised_candidates(tree: Tree, queries: DataFrame, qbytes: int = 2) -> DataFrame:
    """Query-point candidates of the descent on boxes quantised within their parents; x and y come along.

    One equi-join a level: a box meets a node's row, is put on the scale of the node's box, and
    is compared with the codes of its children.
    """
    top = (1 << (8 * qbytes)) - 1
    front = queries.select("qid", *BOX).withColumn("at", _root(tree))
    for level, rows in reversed(list(enumerate(quantise(tree, qbytes)))):
        asked = front.join(small(rows, tree.counts[level] * 64), (F.col("at") == F.col("node")) & _meets("", "f"))
        scaled = [c.cast("long").alias("q" + n) for c, n in zip(_codes("", "f", top, F.col), BOX, strict=True)]
        front = asked.select("qid", *BOX, *scaled, F.inline("kids")).where(_meets("q", "c"))
        front = front.select("qid", *BOX, F.col("kid").alias("at"), *([] if level else ["x", "y"]))
    return front.withColumnRenamed("at", "pid")


def quantised_tree(points: DataFrame, queries: DataFrame, *, capacity: int = 64, fanout: int = 64, qbytes: int = 2) -> DataFrame:
    return quantised_candidates(point_tree(points, capacity, fanout), queries, qbytes).where(inside()).select("qid", "pid")


def twin_tree(points: DataFrame, queries: DataFrame, *, capacity: int = 64, fanout: int = 64, node_join: str = "nested") -> DataFrame:
    """Packed trees on boxes and points, descended in step; the taller one descends alone at first.

    node_join: `nested` tests all pairs of children of a meeting pair; `clip` first drops
    children that miss the other pair's node; `sweep` lets pairs through that overlap in x and tests y after.
    """
    with ThreadPoolExecutor(2) as both:  # the two trees do not need each other
        of_points = both.submit(point_tree, points, capacity, fanout)
        qt = pack(queries.select("qid", *BOX), "qid", capacity, fanout)
        pt = of_points.result()
    front = _named(qt.nodes[-1].select("node", *BOX), "q").join(F.broadcast(_named(pt.nodes[-1].select("node", *BOX), "p")), _meets("q", "p"))
    dq, dp = qt.height - 1, pt.height - 1
    while dq > 0 or dp > 0:
        go_q, go_p = dq >= dp, dp >= dq
        if go_q:
            kids = _named(qt.nodes[dq - 1].select("node", "parent", *BOX), "k")
            on = F.col("qnode") == F.col("kparent")
            if node_join == "clip" or not go_p:
                on = on & _meets("k", "p")
            elif node_join == "sweep":
                on = on & (F.col("kxlo") <= F.col("pxhi")) & (F.col("kxhi") >= F.col("pxlo"))
            front = front.join(small(kids, qt.counts[dq - 1]), on).select(*[F.col("k" + c).alias("q" + c) for c in ("node", *BOX)], *["p" + c for c in ("node", *BOX)])
        if go_p:
            kids = _named(pt.nodes[dp - 1].select("node", "parent", *BOX), "k")
            on = (F.col("pnode") == F.col("kparent")) & _meets("q", "k")
            front = front.join(small(kids, pt.counts[dp - 1]), on).select(*["q" + c for c in ("node", *BOX)], *[F.col("k" + c).alias("p" + c) for c in ("node", *BOX)])
        dq, dp = dq - go_q, dp - go_p
    j = front.select("qnode", "pnode").join(qt.members.select(F.col("leaf").alias("qnode"), "qid", *BOX), "qnode")
    return j.join(pt.members.select(F.col("leaf").alias("pnode"), "pid", "x", "y"), "pnode").where(inside()).select("qid", "pid")
