"""What becomes of join results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def discard(pairs: DataFrame) -> None:
    pairs.write.format("noop").mode("overwrite").save()


def count(pairs: DataFrame) -> int:
    return pairs.count()


def digest(pairs: DataFrame) -> DataFrame:
    """Order-free digest for regression tests."""
    return pairs.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.col("qid") * 31 + F.col("pid")), F.lit(0)).cast("long").alias("checksum"))


def save(pairs: DataFrame, path: str, tick: int) -> None:
    pairs.write.mode("overwrite").parquet(f"{path}/tick={tick}")


class ContinuousResult:
    """Pairs kept up by deltas, net ones or all events of a tick."""

    def __init__(self, pairs: DataFrame):
        self.pairs = pairs

    def apply(self, deltas: DataFrame) -> ContinuousResult:
        both = self.pairs.select("qid", "pid", F.lit(1).alias("sign")).unionByName(deltas.select("qid", "pid", "sign"))
        return ContinuousResult(both.groupBy("qid", "pid").agg(F.sum("sign").alias("s")).where("s > 0").select("qid", "pid"))


def differ(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of one method that another lacks, either way; empty for exact methods."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))
