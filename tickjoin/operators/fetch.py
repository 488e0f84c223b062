"""Late fetch of attributes, and report operators over results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def fetched(pairs: DataFrame, base: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Pairs with columns of both sides, fetched by id after the join."""
    side = lambda k, p: base.select(F.col(key).alias(k), *[F.col(c).alias(p + c) for c in columns])
    return pairs.join(side("qid", "q_"), "qid").join(side("pid", "p_"), "pid")


def nearest(pairs: DataFrame, points: DataFrame, k: int) -> DataFrame:
    """The k nearest of each querier's reported pairs (itself left out), ties by id."""
    at = lambda n: points.select(F.col("id").alias(n), F.col("x").alias(n[0] + "x"), F.col("y").alias(n[0] + "y"))
    j = pairs.where("qid <> pid").join(at("qid"), "qid").join(at("pid"), "pid")
    d = (F.col("px") - F.col("qx")) ** 2 + (F.col("py") - F.col("qy")) ** 2
    return j.withColumn("d2", d).withColumn("k", F.row_number().over(W.partitionBy("qid").orderBy("d2", "pid"))).where(F.col("k") <= k).select("qid", "k", "pid", "d2")


def densest(cells: DataFrame, k: int) -> DataFrame:
    return cells.orderBy(F.desc("n"), "cx", "cy").limit(k)
