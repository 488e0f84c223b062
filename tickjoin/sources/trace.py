"""One stored form for all workloads: objects at tick 0, queries and updates by tick."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import QUERY, UPDATE


def write(path: str, objects: DataFrame, queries: list[DataFrame], updates: list[DataFrame], mode: str = "errorifexists") -> None:
    """objects0/, queries/tick=.., updates/tick=.. as Parquet."""
    objects.write.mode(mode).parquet(f"{path}/objects0")
    for k, q in enumerate(queries):
        q.write.mode(mode).parquet(f"{path}/queries/tick={k}")
    for k, u in enumerate(updates):
        u.withColumnRenamed("tick", "at_tick").write.mode(mode).parquet(f"{path}/updates/tick={k}")


class Trace:
    """A stored trace; a tick reads its own folder only."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def objects(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/objects0")

    def queries(self, tick: int) -> DataFrame:
        return self.spark.read.schema(QUERY + ", tick int").parquet(f"{self.path}/queries").where(F.col("tick") == tick).drop("tick")

    def updates(self, tick: int) -> DataFrame:
        own = UPDATE.replace("tick int", "at_tick int") + ", tick int"
        u = self.spark.read.schema(own).parquet(f"{self.path}/updates").where(F.col("tick") == tick).drop("tick")
        return u.withColumnRenamed("at_tick", "tick").select(*[c.split()[0] for c in UPDATE.split(", ")])
