"""Schemas, query windows and the torus."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OBJECT = "id long, x double, y double, vx double, vy double, ref_tick int"
QUERY = "qid long, xlo double, xhi double, ylo double, yhi double"
UPDATE = "tick int, seq long, kind string, id long, x double, y double, vx double, vy double"
PAIR = "qid long, pid long"
EVENT = "qid long, pid long, fire_tick long, sign int, gen int"
LEDGER = "run string, method string, workload string, tick int, phase string, seconds double, metrics map<string,double>"
KINDS = ("insert", "delete", "position", "velocity")
BOX = ("xlo", "xhi", "ylo", "yhi")


@dataclass(frozen=True)
class Rect:
    """Window generator: the closed box of half sides (hx, hy) around a point."""

    hx: float
    hy: float

    def over(self, points: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
        return points.select(
            F.col("id").alias("qid"), (F.col("x") - self.hx).alias("xlo"), (F.col("x") + self.hx).alias("xhi"),
            (F.col("y") - self.hy).alias("ylo"), (F.col("y") + self.hy).alias("yhi"), *keep)


def square(side: float, as_radius: bool = False) -> Rect:
    """The window of a workload whose query size is a side (or, `as_radius`, a half side)."""
    h = side if as_radius else side / 2
    return Rect(h, h)


@dataclass(frozen=True)
class PerRow:
    """Window generator with half sides from columns of the points."""

    hx: str
    hy: str

    def over(self, points: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
        x, y = F.col("x"), F.col("y")
        return points.select(F.col("id").alias("qid"), (x - F.col(self.hx)).alias("xlo"), (x + F.col(self.hx)).alias("xhi"),
                             (y - F.col(self.hy)).alias("ylo"), (y + F.col(self.hy)).alias("yhi"), *keep)


def inside(x: Column | str = "x", y: Column | str = "y") -> Column:
    """Closed-box test of a point against the box columns."""
    x, y = (F.col(c) if isinstance(c, str) else c for c in (x, y))
    return (x >= F.col("xlo")) & (x <= F.col("xhi")) & (y >= F.col("ylo")) & (y <= F.col("yhi"))


def usable(points: DataFrame) -> DataFrame:
    """Rows with finite coordinates; others match nothing and ask nothing."""
    ok = lambda c: F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))
    return points.where(ok("x") & ok("y"))


def torus(value: Column, side: float) -> Column:
    return F.pmod(value, F.lit(float(side)))
