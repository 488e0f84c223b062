"""Language identification by nearest centroid.

A text's vector holds log(1 + count) * idf of its byte 2-grams and 3-grams (lower case, runs
outside letters as spaces), hashed to DIMENSIONS, at length one. Each language is described by
several centroids (spherical k-means over a bounded sample of labelled texts). A text gets the
language of the centroid of greatest cosine, `score` being that cosine between 0 and 1; it is
rejected where that cosine is below a bound for texts of so many n-grams. The bounds are set by
the sample's own cosines, of whole texts and of texts thinned to 1, 2, 4, ... n-grams, since a
few words cannot come near a centroid.

Fitting uses text and non-null lang of learnable rows only: document frequencies over all of
them, centroids from the SAMPLE rows of least seeded draw of each language (SAMPLE_ALL in all,
20 at least of each; rows of equal id and text count once). A language of any size has its
sample. Languages are taken to be few (their counts are gathered).

Cases: null texts and texts without a letter are `und` with score 0 and rejected; any text
with a letter gets a learned language, short or long, rejected or not; equal cosines go to
the language first in code point order; without a learnable row all are `und`; repeated rows
are rows like others; an empty table gives no rows. Texts are read whole.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from .common import small_batches, worker

BITS = 13
DIMENSIONS = 1 << BITS
SAMPLE, SAMPLE_ALL, CLUSTERS, ROUNDS = 600, 6000, 4, 12
#: A text is rejected below this part of the sample's FLOOR quantile of cosines.
REJECT_PART, FLOOR = 0.5, 0.001
#: Sizes of thinned texts: 1 to 2^(THINNED - 1) n-grams.
THINNED = 11
#: Bytes of text that are counted at once.
AT_ONCE = 1 << 19
UND = "und"
_LETTER = regex.compile(r"\p{L}")
_KEEP = np.array([i if i >= 128 or 97 <= i <= 122 else 32 for i in range(256)], np.uint32)


def counts(texts: list[str | None]) -> np.ndarray:
    """One row of hashed n-gram counts for each text."""
    n = len(texts)
    raw = [b"\x20" + (t or "").lower().encode("utf-8", "surrogatepass") + b"\x20" for t in texts]
    doc = np.repeat(np.arange(n, dtype=np.int64), [len(r) for r in raw])
    b = _KEEP[np.frombuffer(b"".join(raw), np.uint8)]
    out = np.zeros(n * DIMENSIONS, np.int64)
    code = b
    for width in (2, 3):
        code = (code[:-1] << np.uint32(8)) | b[width - 1:]
        own = doc[:len(code)]
        good = (own == doc[width - 1:]) & (code != (0x2020 if width == 2 else 0x202020))
        at = (code * np.uint32(2654435761) + np.uint32(width)) >> np.uint32(32 - BITS)
        out += np.bincount(own[good] * DIMENSIONS + at[good], minlength=len(out))
    return out.reshape(n, DIMENSIONS)


def pieces(texts: list[str | None]):
    """Ranges of texts of about AT_ONCE bytes; one text is never split."""
    at, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t or "") + 2
        if size >= AT_ONCE or i - at >= 127:
            yield at, i + 1
            at, size = i + 1, 0
    if at < len(texts):
        yield at, len(texts)


def weighted(c: np.ndarray, idf: np.ndarray) -> np.ndarray:
    v = np.log1p(c.astype(np.float32)) * idf
    return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)


@dataclass
class Model:
    languages: list[str]
    owner: np.ndarray  # language number of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    bounds: np.ndarray  # least cosine of a text of at least 2^k n-grams

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, score and rejection of each text."""
        langs, scores, bound = [UND] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
        if self.languages:
            for a, z in pieces(texts):
                c = counts(texts[a:z])
                cos = weighted(c, self.idf) @ self.centroids.T
                bound[a:z] = self.bounds[np.minimum(np.log2(np.maximum(c.sum(1), 1)).astype(int), len(self.bounds) - 1)]
                best = cos.argmax(1)
                for i, k in enumerate(best):
                    if texts[a + i] and _LETTER.search(texts[a + i]):
                        langs[a + i], scores[a + i] = self.languages[self.owner[k]], min(1.0, max(0.0, float(cos[i, k])))
        und = np.array([x == UND for x in langs], bool)
        return langs, scores, und | (scores < bound)


def cluster(x: np.ndarray, k: int = CLUSTERS, rounds: int = ROUNDS) -> np.ndarray:
    """Centroids of unit rows by spherical k-means, begun with far-apart rows."""
    start = [int(np.argmax(x @ x.mean(0)))]
    near = x @ x[start[0]]
    while len(start) < min(k, len(x)):
        start.append(int(np.argmin(near)))
        near = np.maximum(near, x @ x[start[-1]])
    c = x[start]
    for _ in range(rounds):
        own = (x @ c.T).argmax(1)
        c = np.stack([x[own == i].mean(0) if (own == i).any() else c[i] for i in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c.astype(np.float32)


def least_cosines(samples: list[np.ndarray], idf: np.ndarray, centroids: list[np.ndarray]) -> np.ndarray:
    """For k = 0, 1, ...: REJECT_PART of the FLOOR quantile of the cosines of sampled texts thinned to about 2^k n-grams; whole texts last."""
    rng = np.random.default_rng(0)
    out = []
    for size in [1 << k for k in range(THINNED)] + [None]:
        cos = []
        for c, own in zip(samples, centroids, strict=True):
            if size is not None:
                at = np.nonzero(c)
                thin = np.zeros_like(c)
                thin[at] = rng.binomial(c[at].astype(np.int64), np.minimum(1.0, size / np.maximum(c.sum(1), 1))[at[0]])
                c = thin[thin.any(1)]
            cos.append((weighted(c, idf) @ own.T).max(1, initial=0))
        out.append(float(np.quantile(np.concatenate(cos), FLOOR)) if sum(map(len, cos)) else 0.0)
    # A shorter text is never asked for more than a longer one.
    return REJECT_PART * np.minimum.accumulate(np.array(out)[::-1])[::-1]


def draw_limit(most: int, rows: int) -> int:
    """A signed 64-bit draw is at most this with a chance of 2 most / rows: about twice the rows asked for, so hardly ever fewer."""
    return min((1 << 63) - 1, (1 << 64) * 2 * most // max(rows, 1) - (1 << 63))


def fit(learnable: DataFrame) -> Model:
    """A model of the rows' text and lang; rows without either are left out."""
    spark = learnable.sparkSession
    small_batches(spark)
    rows = learnable.where("text is not null and lang is not null").select("doc_id", "text", F.col("lang").cast("string").alias("lang"))
    drawn = rows.withColumn("draw", F.xxhash64(F.lit("fit"), "doc_id", "text"))
    n_of = {r.lang: r.n for r in drawn.groupBy("lang").agg(F.approx_count_distinct("draw", 0.02).alias("n")).collect()}
    if not n_of:
        return Model([], np.zeros(0, int), np.zeros((0, DIMENSIONS), np.float32), np.zeros(DIMENSIONS, np.float32), np.zeros(1))

    @worker("language")
    def frequencies(batches):
        df, n = np.zeros(DIMENSIONS, np.int64), 0
        for b in batches:
            texts = b["text"].to_pylist()
            for a, z in pieces(texts):
                df += (counts(texts[a:z]) > 0).sum(0)
            n += len(texts)
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(df[at], n))], names=["at", "n"])

    seen = {r["at"]: r.n for r in rows.select("text").mapInArrow(frequencies, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")).collect()}
    df = np.array([seen.get(i, 0) for i in range(DIMENSIONS)], np.float64)
    idf = (np.log((1 + seen[-1]) / (1 + df)) + 1).astype(np.float32)

    most = min(SAMPLE, max(20, SAMPLE_ALL // len(n_of)))
    limit = spark.createDataFrame([(k, draw_limit(most, n)) for k, n in n_of.items()], "_lang string, _limit long")
    low = drawn.join(F.broadcast(limit), F.col("lang") == F.col("_lang")).where(F.col("draw") <= F.col("_limit")).dropDuplicates(["lang", "draw"])
    picked = low.withColumn("_k", F.row_number().over(W.partitionBy("lang").orderBy("draw"))).where(F.col("_k") <= most).select("doc_id", "lang", "text")

    @worker("language")
    def sparse(batches):
        for b in batches:
            texts, at, n = b["text"].to_pylist(), [], []
            for a, z in pieces(texts):
                for c in counts(texts[a:z]):
                    k = np.flatnonzero(c)
                    at.append(k.astype("<u2").tobytes())
                    n.append(c[k].astype("<u4").tobytes())
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["lang"], pa.array(at, pa.binary()), pa.array(n, pa.binary())], names=["doc_id", "lang", "at", "n"])

    id_type = rows.schema["doc_id"].dataType.simpleString()
    sample = sorted(picked.mapInArrow(sparse, f"doc_id {id_type}, lang string, at binary, n binary").collect(), key=lambda r: (r.lang, str(r.doc_id), r["at"]))
    languages, owner, centroids, samples = sorted({r.lang for r in sample}), [], [], []
    for k, lang in enumerate(languages):
        own = [r for r in sample if r.lang == lang]
        c = np.zeros((len(own), DIMENSIONS), np.float32)
        for i, r in enumerate(own):
            c[i, np.frombuffer(r["at"], "<u2")] = np.frombuffer(r.n, "<u4")
        got = cluster(weighted(c, idf))
        owner += [k] * len(got)
        centroids.append(got)
        samples.append(c)
    return Model(languages, np.array(owner), np.concatenate(centroids), idf, least_cosines(samples, idf, centroids))


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score, rejected of every row."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @worker("language")
    def task(batches):
        for b in batches:
            langs, scores, rejected = shared.value.predict(b["text"].to_pylist())
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(langs), pa.array(scores), pa.array(rejected)], names=["doc_id", "lang_pred", "score", "rejected"])

    id_type = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(task, f"doc_id {id_type}, lang_pred string, score double, rejected boolean")


def accepted(docs: DataFrame, model: Model) -> DataFrame:
    """The rows whose text the model does not reject, with all their columns."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    @worker("language")
    def task(batches):
        for b in batches:
            _, _, rejected = shared.value.predict(b.column(at).to_pylist())
            yield b.filter(pa.array(~rejected))

    return docs.mapInArrow(task, T.StructType(docs.schema.fields))


def learnable(docs: DataFrame) -> DataFrame:
    """Rows that may be learned from: crc32(doc_id as text) mod 4 is not 2."""
    return docs.where(~_held(docs))


def _held(docs: DataFrame):
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def query(docs: DataFrame) -> DataFrame:
    out = identify(docs, fit(learnable(docs)))
    return out.select("doc_id", _held(out).alias("held_out"), "lang_pred", "score", "rejected")
