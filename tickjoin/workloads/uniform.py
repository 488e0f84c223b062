"""Uniform movers on a torus: objects, queriers, updaters, ticks."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draw import chosen, h
from ..model import square, torus
from ..session import staged
from ..sources.testdata import packed_lineitem, table


@dataclass(frozen=True)
class Preset:
    table: str
    side_factor: float
    speed_step: int
    box: float
    lifetime_moving: int
    lifetime_dual: int


PRESETS = {
    "uniform": Preset("orders", 100, 20, 400, 60, 2),
    "medium": Preset("lineitem", 316.8, 200, 4000, 60, 2),
    "large": Preset("lineitem", 577, 60, 600, 250, 50),
}


@dataclass
class Uniform:
    objects: DataFrame  # id, x, y, vx, vy at tick 0
    n: int
    side: float
    preset: Preset
    seed: str = ""

    @property
    def window(self):
        return square(self.preset.box)

    def queriers(self, at: DataFrame, rate: float = 0.5, tick: int = 0, fixed: bool = False) -> DataFrame:
        """The objects that ask at a tick: drawn anew, or (fixed) those of tick 0 at every tick."""
        return at.where(chosen(f"{self.seed}q{0 if fixed else tick}", rate))

    def queries(self, at: DataFrame, rate: float = 0.5, tick: int = 0, fixed: bool = False) -> DataFrame:
        return self.window.over(self.queriers(at, rate, tick, fixed))

    def velocity(self, tick: int):
        speed = F.lit(self.preset.speed_step) * (1 + h(f"{self.seed}v{tick}s") % 10)
        angle = F.radians((h(f"{self.seed}v{tick}d") % 360).cast("double"))
        return F.round(speed * F.cos(angle)).alias("vx"), F.round(speed * F.sin(angle)).alias("vy")

    def step(self, at: DataFrame, tick: int, rate: float = 0.5) -> tuple[DataFrame, DataFrame]:
        """Objects of tick + 1, and the updates between: velocity draws at `tick`, wraps as positions at tick + 1."""
        vx, vy = self.velocity(tick)
        draws = chosen(f"{self.seed}u{tick}", rate) if tick > 0 else F.lit(False)
        new = at.withColumn("_u", draws).withColumn("_vx", vx).withColumn("_vy", vy)
        new = new.select("id", "x", "y", F.when(F.col("_u"), F.col("_vx")).otherwise(F.col("vx")).alias("vx"), F.when(F.col("_u"), F.col("_vy")).otherwise(F.col("vy")).alias("vy"), "_u")
        # Staged before the move: positions after it are computed again by each reader, alike each time.
        new = staged(new, f"move{tick}")
        moved = new.withColumn("fx", F.col("x") + F.col("vx")).withColumn("fy", F.col("y") + F.col("vy"))
        moved = moved.withColumn("nx", torus(F.col("fx"), self.side)).withColumn("ny", torus(F.col("fy"), self.side))
        fresh = moved.where("_u").select(F.lit(tick).alias("tick"), F.lit(0).cast("long").alias("seq"), F.lit("velocity").alias("kind"), "id", "x", "y", "vx", "vy")
        wraps = moved.where("nx <> fx or ny <> fy").select(F.lit(tick + 1).alias("tick"), F.lit(1).cast("long").alias("seq"), F.lit("position").alias("kind"), "id", F.col("nx").alias("x"), F.col("ny").alias("y"), "vx", "vy")
        return moved.select("id", F.col("nx").alias("x"), F.col("ny").alias("y"), "vx", "vy"), fresh.unionByName(wraps)


def build(spark: SparkSession, sf_dir: str, preset: str = "uniform", n: int | None = None, seed: str = "") -> Uniform:
    """Objects of a preset; n keeps ids below n of `orders` (smaller spaces, same density)."""
    p = PRESETS[preset]
    t = table(spark, sf_dir, p.table)
    ids = t.select(F.col("o_orderkey").alias("id")) if p.table == "orders" else t.select(packed_lineitem(t).alias("id"))
    if n is not None:
        ids = ids.where(F.col("id") < n)
    count = ids.count()
    side = float(math.floor(p.side_factor * math.sqrt(count)))
    u = Uniform(ids, count, side, p, seed)
    vx, vy = u.velocity(0)
    u.objects = staged(ids.select("id", (h(seed + "x") % int(side)).cast("double").alias("x"), (h(seed + "y") % int(side)).cast("double").alias("y"), vx, vy), "objects")
    return u
