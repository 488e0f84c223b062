"""What every plan with Python workers needs from the session."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Give this package to the session's Python workers, once per application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    fd, path = tempfile.mkstemp(prefix="tickjoin-", suffix=".zip")
    os.close(fd)
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(path)
    _shipped.add(sc.applicationId)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or where it is unset a local one, if the master is local too."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = os.environ.setdefault("TICKJOIN_SHARED", "file://" + tempfile.mkdtemp(prefix="tickjoin-"))
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def staged(df: DataFrame, tag: str, by: str | None = None) -> DataFrame:
    """df written to the shared folder and read again: the lineage ends here and lost executors do no harm."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    _written.append(path)
    return spark.read.schema(df.schema).parquet(path)


#: Folders of `staged` in the order of writing.
_written: list[str] = []


def mark() -> int:
    """The present moment, for `release`."""
    return len(_written)


def release(spark: SparkSession, since: int, until: int, live: list[DataFrame]) -> int:
    """Remove what was staged between two marks and none of the live frames reads; the number of folders."""
    read = {part for df in live for f in df.inputFiles() for part in f.split("/")}
    gone = 0
    for i in range(since, until):
        path = _written[i]
        if path and path.rsplit("/", 1)[-1] not in read:
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
            _written[i] = ""
            gone += 1
    return gone


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


#: Reads of fewer bytes stay as their files give them.
SPREAD_BYTES = 1 << 20


def spread(df: DataFrame) -> DataFrame:
    """A read, dealt to as many tasks as the session has cores where its files give fewer.

    A file of a few MB is one task, and the box tests behind it are many per byte. Large tables
    have more splits than cores and are returned as they are.
    """
    if plan_bytes(df) < SPREAD_BYTES:
        return df
    want = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= want else df.repartition(want)


#: A side is broadcast by hand only below this many rows of a known count.
BROADCAST_ROWS = 50_000


def small(df: DataFrame, rows: int) -> DataFrame:
    """df with a broadcast hint if its row count, known to the caller, is within the bound."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df
