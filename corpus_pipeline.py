"""A corpus pipeline of five stages over `documents`; each stage reads what the one before wrote."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tickjoin.llm import bpe, jaccard, language, mixing, substrings
from tickjoin.llm.common import read, small_batches, staged, work_dir


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Language identification; documents that it rejects go. Fitted on the learnable rows of its input.

    Null texts and texts without a letter are rejected; short texts are held to the bound of
    short ones; rows with null or repeated ids are judged one by one; further columns stay;
    without a learnable row all go; an empty table stays empty.
    """
    small_batches(spark)
    return language.accepted(docs, language.fit(language.learnable(docs)))


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """N-gram Jaccard join; of each class of near copies the document with the smallest doc_id stays.

    An id comes before none, then the smaller text hash decides, so one row of a class stays also
    where ids are null or repeated; texts without words, null ones too, are classes of their own;
    of equal rows one stays; further columns stay; an empty table stays empty.
    """
    small_batches(spark)
    return jaccard.one_of_each(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Substring deduplication; words of windows that also start earlier go, all documents stay.

    Null, empty and short texts stay as they are; a text that loses words becomes the others
    joined by one space, and n_chars follows; null ids come first, rows with one id and
    different texts count as one document, equal rows get equal results; further columns stay;
    an empty table stays empty.
    """
    small_batches(spark)
    return substrings.deduplicated(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Mixing to target weights; a document stands as often as the mix takes it.

    Texts without words, null ones too, weigh nothing and cannot be taken; they are the only
    ones, beside those above their source's target, that do not come into the mix. Decisions
    are each row's own, found again by a number written beside it, as doc_ids may be null or
    repeated; null sources are one source; further columns stay, whatever their names; an empty
    table stays empty.
    """
    small_batches(spark)
    row, taken_row, times, copy = (_unused(docs, c) for c in ("mix_row", "taken_row", "taken_times", "taken_copy"))
    rows = staged(docs.withColumn(row, F.monotonically_increasing_id()), "mix-rows")
    slim = rows.select("doc_id", "source", "text", row)
    taken = mixing.mix(slim, row=row).where("copies > 0").select(F.col(row).alias(taken_row), F.col("copies").cast("int").alias(times))
    j = rows.join(taken, F.col(row) == F.col(taken_row))
    return j.select(*[rows[c] for c in docs.columns], F.explode(F.sequence(F.lit(1), F.col(times))).alias(copy)).select(*docs.columns)


def _unused(docs: DataFrame, name: str) -> str:
    """A column name that docs has not, in any case of letters."""
    have = {c.lower() for c in docs.columns}
    while name in have:
        name += "_"
    return name


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE of every document, with digests of its ids and of the decoded bytes.

    Every row of the mix has its row, copies too; null and empty texts have no tokens; an empty
    table gives no rows; further columns go, as this is the last stage.
    """
    small_batches(spark)
    return bpe.query(docs, bpe.LEAN)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", known_language),
    ("near_copies", without_near_copies),
    ("repeats", without_repeats),
    ("mix", mixed),
    ("encode", encoded),
]

#: MinHash clusters, knapsack choice and merges are not expressed in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written as Parquet in the shared folder and read again."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = work_dir(spark, f"pipeline-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
