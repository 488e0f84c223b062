"""Joins at a future tick."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def shifted(objects: DataFrame, lookahead: int) -> DataFrame:
    """A copy of the points moved by their present velocity; nothing wraps within the lookahead."""
    return objects.withColumn("x", F.col("x") + F.col("vx") * lookahead).withColumn("y", F.col("y") + F.col("vy") * lookahead)


def static(join: Callable[[DataFrame, DataFrame], DataFrame], objects: DataFrame, queriers: DataFrame, window, lookahead: int) -> DataFrame:
    """A static method on the moved copy; boxes stand around the moved queriers."""
    return join(shifted(objects, lookahead), window.over(shifted(queriers, lookahead)))
