"""What the operators share: the cluster's shared folder, staged tables, distributed ranks."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..session import ship

#: Bytes of an Arrow batch between Spark and its workers.
BATCH_BYTES = 4 << 20
#: ASCII white space of the word pattern [^\x20\x09-\x0D]+ ; bytes.split() splits at exactly these.
WORD = r"[^\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or where it is unset a local one, if the master is local too."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = os.environ.setdefault("TICKJOIN_LLM_SHARED", "file://" + tempfile.mkdtemp(prefix="tickjoin-"))
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def work_dir(spark: SparkSession, tag: str) -> str:
    return f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"


def staged(df: DataFrame, tag: str) -> DataFrame:
    """df written to the shared folder and read again: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = work_dir(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small_batches(spark: SparkSession, rows: int = 512) -> None:
    """Arrow batches of few rows and bytes, as texts may be long; the workers get this package."""
    ship(spark)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def grouped(batches, size: int = 6 << 20):
    """Arrow batches of a task put together, as tables, up to about `size` bytes."""
    held, n = [], 0
    for b in batches:
        held.append(b)
        n += b.nbytes
        if n >= size:
            yield pa.Table.from_batches(held)
            held, n = [], 0
    if held:
        yield pa.Table.from_batches(held)


def filesystem(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def parts_for(df: DataFrame, part_bytes: int = 64 << 20) -> int:
    """Shuffle partitions by the size of what the plan reads, at least the session's number.

    Inputs without a size (rows from the driver or an RDD) count as nothing.
    """
    spark = df.sparkSession
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    size = sum(s for s in sizes if s < 1 << 60)
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(200_000, size // part_bytes + 1))


def seeded(seed: str, *cols: str | Column) -> Column:
    """Hex digits of a seeded md5; its order is a pseudo-random order that SQL can repeat."""
    return F.md5(F.concat_ws(":", F.lit(seed), *[F.coalesce((F.col(c) if isinstance(c, str) else c).cast("string"), F.lit("~")) for c in cols]))


def ranked(df: DataFrame, keys: list[str], order: str, ties: list[str], rank: str, total: str, slices: int = 4096) -> DataFrame:
    """df with 0-based `rank` by (order, ties) within the keys, and each key's row count `total`.

    `order` is a column of hex digits. A key's rows are cut into up to `slices` slices by the
    leading digits; slices are counted, their counts summed up per key, and rows numbered
    within a slice. No task sorts a whole key, and only the counts of slices are gathered by
    key: at most `slices` rows each.
    """
    cut = F.floor(F.conv(F.substring(order, 1, 8), 16, 10).cast("long") * slices / (1 << 32)).cast("int")
    d = df.withColumn("_slice", cut)
    within = W.partitionBy(*keys)
    counts = (
        d.groupBy(*keys, "_slice").agg(F.count(F.lit(1)).alias("_n"))
        .withColumn("_before", F.sum("_n").over(within.orderBy("_slice").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("_n"))
        .withColumn(total, F.sum("_n").over(within))
        .select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)], F.col("_slice").alias("_ks"), "_before", total)
    )
    on = F.col("_slice") == F.col("_ks")
    for i, k in enumerate(keys):
        on = on & F.col(k).eqNullSafe(F.col(f"_k{i}"))
    number = F.row_number().over(W.partitionBy(*keys, "_slice").orderBy(order, *ties))
    return (
        d.join(counts, on, "left").withColumn(rank, F.col("_before") + number - 1)
        .drop("_slice", "_ks", "_before", *[f"_k{i}" for i in range(len(keys))])
    )


def salted_join(df: DataFrame, table: DataFrame, on: str, how: str = "left", salts: int = 8) -> DataFrame:
    """df joined with a table of one row for each `on`; rows of df with a frequent key are spread over `salts` keys."""
    other = table.withColumnRenamed(on, "_on").withColumn("_t", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    spread = df.withColumn("_s", F.pmod(F.xxhash64(*df.columns), F.lit(salts)).cast("int"))
    return spread.join(other, (F.col(on) == F.col("_on")) & (F.col("_s") == F.col("_t")), how).drop("_s", "_t", "_on")


def runs(sizes: list[int], most: int):
    """Ranges (a, z) of neighbours whose sizes sum up to at most `most`, or of a single larger one."""
    at, held = 0, 0
    for i, s in enumerate(sizes):
        if i > at and held + s > most:
            yield at, i
            at, held = i, 0
        held += s
    if at < len(sizes):
        yield at, len(sizes)


_leave: dict = {}
_last: list[str] = []


def on_leave(operator: str):
    """Decorator: what a worker does about an operator's memory when another operator's task begins in it."""

    def keep(forget):
        _leave[operator] = forget
        return forget

    return keep


def enter(operator: str) -> None:
    """Called as a task begins: workers are used again, and what they remember for others must go, back to the system."""
    if _last and _last[-1] == operator:
        return
    _last[:] = [operator]
    for name, forget in _leave.items():
        if name != operator:
            forget()
    release()


def worker(operator: str):
    """Decorator of a task over Arrow batches: others' memory goes as it begins, and what it has freed as it ends."""

    def wrap(task):
        def run(batches):
            enter(operator)
            try:
                yield from task(batches)
            finally:
                release()

        return run

    return wrap


def one_group(operator: str, work, *tables):
    """work(*tables) for one group, between the same."""
    enter(operator)
    try:
        return work(*tables)
    finally:
        release()


def release() -> None:
    """Give freed memory back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library: it keeps what it keeps
        pass
