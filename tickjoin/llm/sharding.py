"""Proportional stratified interleaving into shards (DataFrame functions only).

Rows are ranked within their source in a seeded pseudo-random order; a row's fractional rank
is (rank + 0.5) / rows of its source. All rows in the order of that fraction are cut into
shards of equal row counts, so that each shard is a contiguous range of fractions and holds
every source in its share of the whole.

Law: `rows`, counts at most one apart. Cases: null text has size 8 and the checksum of
empty bytes; null sources form one source of their own; rows repeated with one doc_id are
ordered by text checksum and size, remaining ties are equal rows; an empty table gives no
rows; further columns are not looked at (their names may clash with nothing, as only the
needed columns are selected first).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import ranked, seeded

SHARDS = 24
SEED = "shard"


def interleave(docs: DataFrame, shards: int = SHARDS, seed: str = SEED, slices: int = 4096) -> DataFrame:
    """doc_id, source, size, text_crc32, shard, slot of every row."""
    n = docs.count()
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    base = docs.select(
        "doc_id", "source",
        (F.octet_length(text).cast("long") + 8).alias("size"),
        F.crc32(text).cast("long").alias("text_crc32"),
        seeded(seed, "doc_id").alias("_draw"),
    )
    by_source = ranked(base, ["source"], "_draw", ["doc_id", "text_crc32", "size"], "_rank", "_of", slices)
    frac = by_source.withColumn("_frac", (F.col("_rank") + 0.5) / F.col("_of"))
    # The same two-step numbering over the whole: slices of equal width in the fraction.
    frac = frac.withColumn("_cut", F.floor(F.col("_frac") * slices).cast("int"))
    counts = frac.groupBy("_cut").agg(F.count(F.lit(1)).alias("_n"))
    # At most `slices` rows in this one window.
    before = counts.select(F.col("_cut").alias("_c"), (F.sum("_n").over(W.orderBy("_cut").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("_n")).alias("_before"))
    order = W.partitionBy("_cut").orderBy("_frac", F.col("source").asc_nulls_last(), "_rank")
    at = frac.join(before, F.col("_cut") == F.col("_c")).withColumn("_at", F.col("_before") + F.row_number().over(order) - 1)
    shard = F.expr(f"(_at * {shards}L) div {max(n, 1)}L")
    first = F.expr(f"(shard * {n}L + {shards - 1}L) div {shards}L")
    return at.withColumn("shard", shard.cast("int")).withColumn("slot", F.col("_at") - first).select(
        "doc_id", "source", "size", "text_crc32", "shard", F.col("slot").cast("long").alias("slot"))


def query(docs: DataFrame) -> DataFrame:
    return interleave(docs).select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


#: The checksum is a fold over the bytes with the 256-entry table of the reflected polynomial.
ORACLE = """
WITH RECURSIVE steps(i, c, k) AS (
  SELECT i, i::UBIGINT, 0 FROM range(256) t(i)
  UNION ALL
  SELECT i, CASE WHEN c % 2 = 1 THEN xor(c // 2, 3988292384::UBIGINT) ELSE c // 2 END, k + 1 FROM steps WHERE k < 8
),
crc(tab) AS MATERIALIZED (SELECT list(c ORDER BY i) FROM steps WHERE k = 8),
d AS (
  SELECT doc_id, source, coalesce(text, '') AS t, md5('shard:' || coalesce(doc_id::VARCHAR, '~')) AS draw FROM documents
),
h AS (
  SELECT doc_id, source, draw, octet_length(encode(t))::BIGINT + 8 AS size,
    xor(4294967295::UBIGINT, list_reduce(
      list_transform(regexp_extract_all(hex(encode(t)), '..'), lambda x: ('0x' || x)::UBIGINT),
      lambda c, b: xor(c // 256, tab[(xor(c, b) % 256)::INTEGER + 1]), 4294967295::UBIGINT))::BIGINT AS text_crc32
  FROM d, crc
),
r AS (
  SELECT *, row_number() OVER (PARTITION BY source ORDER BY draw, doc_id, text_crc32, size) - 1 AS rk, count(*) OVER (PARTITION BY source) AS n FROM h
),
p AS (SELECT *, row_number() OVER (ORDER BY (rk + 0.5::DOUBLE) / n, source NULLS LAST, rk) - 1 AS pos, count(*) OVER () AS total FROM r),
s AS (SELECT *, (pos * 24) // total AS sh FROM p)
SELECT doc_id, size, text_crc32, 'rows' AS law, sh::INTEGER AS shard, (pos - (sh * total + 23) // 24)::BIGINT AS slot, NULL::INTEGER AS grown_shard FROM s
"""
