"""Hotspots with rings: points around hotspots, inner rings faster and updated more often.

Ring borders, speeds, periods and the spread are parameters with defaults of our own.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draw import chosen, h
from ..model import square
from ..session import staged
from ..sources.testdata import table


@dataclass(frozen=True)
class Rings:
    """By distance in spreads: top speed and update period of the rings within `borders` and beyond."""

    borders: tuple[float, ...] = (1.0, 2.0)
    speeds: tuple[int, ...] = (200, 100, 50)
    periods: tuple[int, ...] = (2, 4, 8)
    load_ticks: int = 20


@dataclass
class Gaussian:
    """Objects around hotspots. `all` are those of every insertion tick where they begin, `objects` those there at tick 0."""

    all: DataFrame  # id, x, y, vx, vy, hot, ring, speed, period, phase, inserted
    side: float
    sigma: float
    rings: Rings = Rings()
    name: str = "gaussian"

    @property
    def objects(self) -> DataFrame:
        return self.all.where("inserted <= 0")

    def queries(self, at: DataFrame | None = None, rate: float = 0.5, tick: int = 0, box: float = 400) -> DataFrame:
        return square(box).over((self.all if at is None else at).where(chosen(f"q{tick}", rate)))

    def updaters(self, tick: int, at: DataFrame | None = None) -> DataFrame:
        """Objects whose regular turn it is; those not yet inserted wait."""
        return (self.all if at is None else at).where(self._turn(tick))

    def _turn(self, tick: int):
        return (F.col("inserted") <= tick) & ((F.lit(tick) + F.col("phase")) % F.col("period") == 0)

    def step(self, at: DataFrame, tick: int, rate: float = 0.5) -> tuple[DataFrame, DataFrame]:
        """Objects of tick + 1 and the updates between: regular velocity draws at `tick`, insertions at tick + 1.

        Inner rings are faster and take their turn more often, so the share of updaters is the
        rings', not `rate`. There are no walls: objects drift around their hotspots.
        """
        vx, vy = _velocity(tick)
        turn = self._turn(tick) if tick > 0 else F.lit(False)
        new = at.withColumn("_u", turn).withColumn("_vx", vx).withColumn("_vy", vy)
        new = new.withColumn("vx", F.when(F.col("_u"), F.col("_vx")).otherwise(F.col("vx"))).withColumn("vy", F.when(F.col("_u"), F.col("_vy")).otherwise(F.col("vy")))
        moved = new.withColumn("x", F.col("x") + F.col("vx")).withColumn("y", F.col("y") + F.col("vy")).drop("_vx", "_vy")
        come = self.all.where(F.col("inserted") == tick + 1).withColumn("_u", F.lit(False))
        moved = staged(moved.unionByName(come), "gaussian")
        told = lambda d, at, seq, kind: d.select(F.lit(at).alias("tick"), F.lit(seq).cast("long").alias("seq"), F.lit(kind).alias("kind"), "id", "x", "y", "vx", "vy")
        back = moved.withColumn("x", F.col("x") - F.col("vx")).withColumn("y", F.col("y") - F.col("vy"))
        return moved.drop("_u"), told(back.where("_u"), tick, 0, "velocity").unionByName(told(come, tick + 1, 1, "insert"))


def _velocity(tick: int):
    """A tenth to the whole of the ring's speed, any way, in whole units."""
    speed = F.col("speed") * (1 + h(f"v{tick}s") % 10) / 10
    angle = F.radians((h(f"v{tick}d") % 360).cast("double"))
    return F.round(speed * F.cos(angle)), F.round(speed * F.sin(angle))


def build(spark: SparkSession, sf_dir: str, hotspots: int, rings: Rings = Rings(), spread: float = 0.05) -> Gaussian:
    ids = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"))
    side = math.floor(100 * math.sqrt(ids.count()))
    sigma = side * spread
    hot = h("h") % hotspots
    radius = F.sqrt(F.lit(-2.0) * F.log((1 + h("g1")) / F.lit(4294967297.0)))
    theta = F.lit(2 * math.pi) * h("g2") / F.lit(4294967296.0)
    d = ids.withColumn("hot", hot).withColumn("u", radius).withColumn("r", F.lit(sigma) * F.col("u")).withColumn("t", theta)
    x = (h("hx", "hot") % side).cast("double") + F.round(F.col("r") * F.cos("t"))
    y = (h("hy", "hot") % side).cast("double") + F.round(F.col("r") * F.sin("t"))
    ring = sum(((F.col("u") >= b).cast("int") for b in rings.borders), F.lit(0))
    d = d.select("id", x.alias("x"), y.alias("y"), "hot", ring.alias("ring"), (h("in") % rings.load_ticks).cast("int").alias("inserted"), h("ph").alias("_ph"))
    pick = lambda v: F.element_at(F.array(*[F.lit(i) for i in v]), F.col("ring") + 1)
    d = d.withColumn("speed", pick(rings.speeds)).withColumn("period", pick(rings.periods)).withColumn("phase", F.col("_ph") % F.col("period")).drop("_ph")
    vx, vy = _velocity(0)
    return Gaussian(staged(d.withColumn("vx", vx).withColumn("vy", vy), "gaussian"), float(side), sigma, rings)


def embedding_hotspots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two dimensions of the embeddings as offsets around a hotspot for each label."""
    e = table(spark, sf_dir, "embeddings")
    at = lambda salt, i: F.round((h(salt, "label") % 10000).cast("double") + F.element_at("embedding", i).cast("double") * 4000)
    return e.select(F.col("vec_id").alias("id"), at("hx", 1).alias("x"), at("hy", 2).alias("y"))
