"""The ledger of costs, and measures over results."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import LEDGER


#: Stage figures that stand in for a processor profile, and the factor to seconds or bytes.
_FIGURES = {"executorCpuTime": ("cpu_seconds", 1e-9), "executorRunTime": ("task_seconds", 1e-3), "jvmGcTime": ("gc_seconds", 1e-3), "inputBytes": ("input_bytes", 1.0), "shuffleReadBytes": ("shuffle_read_bytes", 1.0), "shuffleWriteBytes": ("shuffle_write_bytes", 1.0), "diskBytesSpilled": ("spill_bytes", 1.0)}


def _stages(spark: SparkSession):
    """Spark's record of stages, and the places in it from the newest stage on."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    got = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    n = got.size()
    newest_first = n < 2 or got.apply(0).stageId() > got.apply(n - 1).stageId()
    return got, range(n) if newest_first else range(n - 1, -1, -1)


@contextmanager
def profile(spark: SparkSession):
    """A dictionary that holds, after the block, what its jobs took: executor CPU, garbage collection, bytes read, shuffled and spilled."""
    got, places = _stages(spark)
    last, out = max((got.apply(i).stageId() for i in places[:1]), default=-1), {}
    yield out
    got, places = _stages(spark)
    out.update({name: 0.0 for name, _ in _FIGURES.values()}, stages=0.0)
    for i in places:
        stage = got.apply(i)
        if stage.stageId() <= last:
            break
        out["stages"] += 1
        for figure, (name, factor) in _FIGURES.items():
            out[name] += getattr(stage, figure)() * factor


class Ledger:
    def __init__(self, run: str, workload: str):
        self.run, self.workload, self.rows = run, workload, []

    @contextmanager
    def phase(self, method: str, tick: int, name: str, **metrics: float):
        began = time.perf_counter()
        yield
        self.rows.append((self.run, method, self.workload, tick, name, time.perf_counter() - began, {k: float(v) for k, v in metrics.items()}))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, LEDGER)


def summarise(ledger: DataFrame) -> DataFrame:
    """Mean, least and greatest total seconds per tick, over runs."""
    ticks = ledger.groupBy("run", "workload", "method", "tick").agg(F.sum("seconds").alias("s"))
    return ticks.groupBy("workload", "method").agg(F.avg("s").alias("mean"), F.min("s").alias("least"), F.max("s").alias("greatest"))


def rollup(ledger: DataFrame) -> DataFrame:
    """Seconds by method and phase with subtotals."""
    return ledger.rollup("method", "phase").agg(F.sum("seconds").alias("seconds"), F.count(F.lit(1)).alias("n"))


def neighbours(pairs: DataFrame) -> DataFrame:
    """Result size of each querier."""
    return pairs.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))


def cells(points: DataFrame, side: float) -> DataFrame:
    """Points per uniform cell."""
    return points.groupBy(F.floor(F.col("x") / side).cast("long").alias("cx"), F.floor(F.col("y") / side).cast("long").alias("cy")).agg(F.count(F.lit(1)).alias("n"))


def replication(copies: DataFrame, total: int) -> float:
    """Copies beyond one, per row."""
    return copies.count() / max(total, 1) - 1


def balance(dealt: DataFrame, leaf: str) -> tuple[float, float]:
    """Greatest and mean rows of the leaves."""
    return dealt.groupBy(leaf).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n"), F.avg("n")).first()
