"""Connected components of a distributed graph, by contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import salted_join, staged

#: A node of very many edges, or a label of very many nodes, is looked up under this many keys.
SALTS = 8


def looked_up(df: DataFrame, key: str, table: DataFrame, out: str) -> DataFrame:
    """df with column `out`: table's `value` for `key`, or the key itself where the table has none."""
    named = table.select(F.col("key").alias(key), F.col("value").alias("_v"))
    return salted_join(df, named, key, salts=SALTS).withColumn(out, F.coalesce("_v", key)).drop("_v")


def _low(column: str, salt: int):
    """Order of nodes in one round: a seeded hash, then the node."""
    return F.struct(F.xxhash64(F.col(column), F.lit(salt)).alias("h"), F.col(column).alias("n"))


def components(edges: DataFrame) -> DataFrame:
    """node, root for the nodes of the edges (a, b); root is the smallest node of the component.

    Each round orders the nodes by a fresh hash, points every node at the least one among itself
    and its neighbours and from there once more, and contracts the edges by that. As the order is
    new each time, what is left shrinks by a factor a round whatever the nodes' numbers are, also
    on long paths. Rounds are written to the shared folder. Loops and repeated edges are allowed,
    null ends are left out.
    """
    left = staged(edges.where("a is not null and b is not null and a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    maps = []
    while not left.isEmpty():
        salt = len(maps)
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up = staged(both.groupBy("a").agg(F.min(_low("b", salt)).alias("m")).select(F.col("a").alias("key"), F.least(_low("a", salt), "m")["n"].alias("value")), "up")
        far = staged(looked_up(up, "value", up, "to").select("key", F.col("to").alias("value")), "far")
        maps.append(far)
        moved = looked_up(looked_up(left, "a", far, "x").select("x", "b"), "b", far, "y")
        left = staged(moved.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "edges")
    if not maps:
        return left.select(F.col("a").alias("node"), F.col("b").alias("root"))
    last = maps[-1]
    for k, far in enumerate(reversed(maps[:-1])):
        last = looked_up(far, "value", last, "to").select("key", F.col("to").alias("value"))
        if k % 4 == 3:
            last = staged(last, "roots")
    last = staged(last, "roots")
    least = last.groupBy("value").agg(F.min("key").alias("root"))
    return salted_join(last, least, "value", "inner", SALTS).select(F.col("key").alias("node"), "root")
