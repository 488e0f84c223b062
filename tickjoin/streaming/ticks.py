"""Ticks from an event stream: windows, last positions, and a static join for each batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import shared_root, staged

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read(spark: SparkSession, folder: str, schema: str = EVENTS, per_batch: int = 1) -> DataFrame:
    """A stream over the Parquet files of a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(folder)


def tumbling(events: DataFrame, every: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Events per tick; what is later than the watermark is dropped."""
    w = events.withWatermark("ts", late) if events.isStreaming else events
    return w.groupBy(F.window("ts", every)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.unix_seconds("window.start").alias("tick_start"), "n", "total")


def sliding(events: DataFrame, width: str = "1 hour", slide: str = "15 minutes", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late) if events.isStreaming else events
    return w.groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n")).select(F.unix_seconds("window.start").alias("tick_start"), "n")


def sessions(events: DataFrame, gap: str = "4 hours", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late) if events.isStreaming else events
    return w.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_seconds("session_window.start").alias("began"), "n")


def last_positions(events: DataFrame, until) -> DataFrame:
    """As-of: each user's last report up to an instant."""
    return events.where(F.col("ts") <= until).groupBy("user_id").agg(F.max_by(F.struct("event_id", "value"), F.struct("ts", "event_id")).alias("l")).select("user_id", "l.event_id", "l.value")


class LatePositions:
    """Keeps the last position of each object from micro-batches; older reports are counted and dropped."""

    def __init__(self, spark: SparkSession):
        self.spark, self.state, self.dropped, self.ticks = spark, None, 0, []

    def take(self, reports: DataFrame, horizon: int | None = None) -> DataFrame:
        """reports: id, x, y, at (epoch seconds). Reports before `horizon` are late."""
        if horizon is not None:
            self.dropped += reports.where(F.col("at") < horizon).count()
            reports = reports.where(F.col("at") >= horizon)
        both = reports if self.state is None else self.state.unionByName(reports)
        last = both.groupBy("id").agg(F.max_by(F.struct("x", "y", "at"), "at").alias("l")).select("id", "l.*")
        self.state = staged(last, "positions")
        return self.state


def joined_ticks(reports: DataFrame, window, join: Callable[[DataFrame, DataFrame], DataFrame], sink: Callable[[DataFrame, int], None], checkpoint: str | None = None):
    """A query that joins, for each micro-batch, the ids that report with all last positions: rebuild, not maintain."""
    spark = reports.sparkSession
    keep = LatePositions(spark)

    def batch(df: DataFrame, number: int) -> None:
        new = staged(df.select("id", "x", "y", "at"), "batch")
        points = keep.take(new)
        asking = points.join(new.select("id").distinct(), "id", "left_semi")
        sink(join(points.select("id", "x", "y"), window.over(asking)), number)

    path = checkpoint or f"{shared_root(spark)}/stream-{id(keep)}"
    return reports.writeStream.foreachBatch(batch).option("checkpointLocation", path).trigger(availableNow=True).start()
