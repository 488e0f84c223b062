"""Updates of base data, the same for every method, and what methods are told."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import KINDS


def for_static(updates: DataFrame) -> DataFrame:
    """Static methods know no velocities: motion becomes a delete and an insert of the object."""
    kinds = F.when(F.col("kind").isin("position", "velocity"), F.array(F.lit("delete"), F.lit("insert"))).otherwise(F.array("kind"))
    return updates.withColumn("_kinds", kinds).select("tick", "seq", F.posexplode("_kinds").alias("part", "kind"), "id", "x", "y", "vx", "vy")


def last_of_each(updates: DataFrame) -> DataFrame:
    """The update in force for each id: the one with the greatest (tick, seq)."""
    row = F.struct(*[F.col(c) for c in ("tick", "seq", "kind", "x", "y", "vx", "vy")])
    return updates.groupBy("id").agg(F.max_by(row, F.struct("tick", "seq")).alias("u")).select("id", "u.*")


def applied(objects: DataFrame, updates: DataFrame) -> DataFrame:
    """Base data after a tick's updates (id, x, y, vx, vy).

    Deletes go, inserts of a present id replace it, position and velocity updates of unknown ids
    change nothing; a null field of an update keeps the old value.
    """
    u = last_of_each(updates).select(F.col("id").alias("_id"), *[F.col(c).alias("_" + c) for c in ("kind", "x", "y", "vx", "vy")])
    j = objects.join(u, F.col("id") == F.col("_id"), "full_outer")
    j = j.where((F.col("id").isNotNull() | (F.col("_kind") == "insert")) & (F.col("_kind").isNull() | (F.col("_kind") != "delete")))
    return j.select(F.coalesce("id", "_id").alias("id"), *[F.coalesce("_" + c, c).alias(c) for c in ("x", "y", "vx", "vy")])


def unknown(objects: DataFrame, updates: DataFrame) -> DataFrame:
    """Per kind, updates of ids that are not there (counted in the ledger, never an error)."""
    return updates.where(F.col("kind") != "insert").join(objects.select("id"), "id", "left_anti").groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


def advanced(objects: DataFrame, side: float, ticks: int = 1) -> DataFrame:
    """Objects moved on the torus."""
    return objects.select("id", *[F.pmod(F.col(c) + F.col("v" + c) * ticks, F.lit(float(side))).alias(c) for c in "xy"], "vx", "vy")


def by_kind(updates: DataFrame) -> dict[str, DataFrame]:
    """The hooks of a method: one bulk frame per kind."""
    return {k: updates.where(F.col("kind") == k) for k in KINDS}
