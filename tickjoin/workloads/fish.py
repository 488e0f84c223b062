"""Schooling fish: two joins a tick, the second for fish that the first left alone.

A fish turns away from all others within ALPHA, else toward all within RHO; informed fish add
the way to their goal. Boxes stand for discs. Speed, goal weight and space are parameters.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draw import h
from ..model import Rect
from ..operators.keyed import uniform_grid
from ..session import staged
from ..sources.testdata import table
from . import uniform

ALPHA, RHO, GOALS = 25.0, 160.0, 10
Join = Callable[[DataFrame, DataFrame], DataFrame]


def build(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, float]:
    """fish (id, x, y, vx, vy, informed, gx, gy) and the side of the space; goals stand at the first suppliers."""
    u = uniform.build(spark, sf_dir)
    s = table(spark, sf_dir, "supplier").where(F.col("s_suppkey") < GOALS).select(F.col("s_suppkey").alias("goal"))
    goals = s.select("goal", *[(h("g" + c, "goal") % int(u.side)).cast("double").alias("g" + c) for c in "xy"])
    fish = u.objects.withColumn("informed", F.col("id") % 10 == 0).withColumn("goal", (F.floor(F.col("id") / 10) % GOALS).cast("long"))
    return fish.join(F.broadcast(goals), "goal", "left").select("id", "x", "y", "vx", "vy", "informed", "gx", "gy"), u.side


def neighbours(fish: DataFrame, asking: DataFrame, reach: float, join: Join = uniform_grid) -> DataFrame:
    """Pairs (qid, pid) of asking fish and others within the box."""
    return join(fish.select("id", "x", "y"), Rect(reach, reach).over(asking)).where("qid <> pid")


def _pull(fish: DataFrame, pairs: DataFrame) -> DataFrame:
    """Per asking fish, the sum of unit vectors toward its neighbours, and their number."""
    at = lambda k: fish.select(F.col("id").alias(k), F.col("x").alias(k[0] + "x"), F.col("y").alias(k[0] + "y"))
    j = pairs.join(at("qid"), "qid").join(at("pid"), "pid")
    dx, dy = F.col("px") - F.col("qx"), F.col("py") - F.col("qy")
    d = F.hypot(dx, dy)
    unit = lambda v: F.when(d > 0, v / d).otherwise(F.lit(0.0))
    return j.groupBy("qid").agg(F.sum(unit(dx)).alias("sx"), F.sum(unit(dy)).alias("sy"), F.count(F.lit(1)).alias("n"))


def step(fish: DataFrame, side: float, *, alpha: float = ALPHA, rho: float = RHO, speed: float = 20.0, goal_weight: float = 0.5, join: Join = uniform_grid) -> DataFrame:
    """Fish after one tick."""
    away = staged(_pull(fish, neighbours(fish, fish, alpha, join)), "away")
    lonely = fish.join(away, F.col("id") == F.col("qid"), "left_anti")
    toward = _pull(fish, neighbours(fish, lonely, rho, join))
    turn = away.select("qid", (-F.col("sx")).alias("sx"), (-F.col("sy")).alias("sy")).unionByName(toward.select("qid", "sx", "sy"))
    j = fish.join(turn, F.col("id") == F.col("qid"), "left")
    norm = lambda x, y: F.hypot(x, y)
    unit = lambda v, n: F.when(n > 0, v / n).otherwise(F.lit(0.0))
    n = norm(F.col("sx"), F.col("sy"))
    old = norm(F.col("vx"), F.col("vy"))
    # Without a turn (or with one that cancels out) a fish keeps its course.
    base = lambda s, v: F.when(n > 0, unit(F.col(s), n)).otherwise(unit(F.col(v), old))
    gx, gy = F.col("gx") - F.col("x"), F.col("gy") - F.col("y")
    g = norm(gx, gy)
    add = lambda v: F.when(F.col("informed") & (g > 0), v / g * goal_weight).otherwise(F.lit(0.0))
    d = j.withColumn("dx", base("sx", "vx") + add(gx)).withColumn("dy", base("sy", "vy") + add(gy))
    k = norm(F.col("dx"), F.col("dy"))
    d = d.withColumn("vx", F.round(unit(F.col("dx"), k) * speed)).withColumn("vy", F.round(unit(F.col("dy"), k) * speed))
    return d.select("id", *[F.pmod(F.col(c) + F.col("v" + c), F.lit(side)).alias(c) for c in "xy"], "vx", "vy", "informed", "gx", "gy")
