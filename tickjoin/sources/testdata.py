"""Scans of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import spread


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spread(spark.read.parquet(f"{sf_dir}/{name}.parquet"))


def points(df: DataFrame, key: str, x: str, y: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """Any table as points: dates count as days, timestamps as seconds, numbers as doubles."""
    kinds = dict(df.dtypes)

    def number(c: str):
        if kinds.get(c) == "timestamp":
            return (F.unix_micros(c) / 1_000_000).alias(c)
        if kinds.get(c) == "date":
            return F.datediff(F.col(c), F.lit("1970-01-01")).cast("double")
        return F.col(c).cast("double")

    return df.select(F.col(key).cast("long").alias("id"), number(x).alias("x"), number(y).alias("y"), *keep)


def packed_lineitem(df: DataFrame):
    """One long for the four parts of a line's key."""
    return (((F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 100_000 + F.col("l_partkey")) * 10_000 + F.col("l_suppkey")).cast("long")
