"""Exact top-k search by inner product: tiled matrix products and tree-merged top lists.

Components become floor(64 * x) as integers. Vectors are packed into tiles, rows of one matrix
each: QUERY_TILE queries, TILE candidates. Query tiles are dealt into groups of bounded size
(QUERY_BYTES), candidate tiles into shards, and each group meets each shard in a task: it holds
the group's tiles, takes the shard's tiles one by one, multiplies, keeps the k best of each
product and merges them into one list per query. There are as many shards as keep all tasks
busy; their lists are merged in groups of at most FAN until one list per query is left. No
query goes through the driver.

Cases: vectors that are null, or hold a null, NaN or infinite component, take no part; vectors
meet only vectors of their own length (length 0 scores 0); equal scores go to the smaller
vec_id; a null vec_id takes no part; rows with a repeated vec_id are further candidates, and
each repeated query row gets one and the same list (only rows with another vec_id count as
candidates); fewer than k candidates give shorter lists; no query or no candidate, no rows.
Products are exact: 32-bit floats while sums stay below 2^24, 64-bit ones below 2^53, Python
integers beyond; a score outside the range of a long raises an error.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import enter, parts_for, small_batches, staged, worker

K = 20
EVERY = 20
TILE = 4096
QUERY_TILE = 512
#: Bytes of a group of packed queries, which a task holds.
QUERY_BYTES = 32 << 20
FAN = 64


def quantised(vectors: pa.Array) -> tuple[np.ndarray, dict[int, tuple[np.ndarray, np.ndarray]]]:
    """By vector length: row numbers and the matrix of floor(64 x); without vectors that hold a null or a non-finite number."""
    if isinstance(vectors, pa.ChunkedArray):
        vectors = vectors.combine_chunks()
    vectors = vectors.cast(pa.large_list(pa.float64())) if not pa.types.is_large_list(vectors.type) or vectors.type.value_type != pa.float64() else vectors
    offsets = np.asarray(vectors.offsets)
    flat = vectors.values
    x = np.floor(64.0 * flat.fill_null(np.nan).to_numpy(zero_copy_only=False)) if len(flat) else np.zeros(0)
    valid = np.asarray(vectors.is_valid())
    lengths = np.diff(offsets)
    out = {}
    for n in np.unique(lengths[valid]):
        rows = np.flatnonzero(valid & (lengths == n))
        m = x[offsets[rows][:, None] + np.arange(n)]
        good = np.isfinite(m).all(1)
        if good.any():
            out[int(n)] = rows[good], m[good]
    return valid, out


def products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Exact integer products of the rows of q with those of x."""
    n = q.shape[1]
    bound = n * max(np.abs(q).max(initial=0), 1) * max(np.abs(x).max(initial=0), 1)
    if bound < 1 << 24:
        return (q.astype(np.float32) @ x.astype(np.float32).T).astype(np.int32)
    if bound < 1 << 53:
        return (q @ x.T).astype(np.int64)
    whole = lambda a: np.array([[int(v) for v in r] for r in a], dtype=object).reshape(a.shape)
    s = whole(q) @ whole(x).T if n else np.zeros((len(q), len(x)), object)
    if any(not -(1 << 63) <= v < 1 << 63 for v in s.flat):
        raise OverflowError("a score is outside the range of a long")
    return s.astype(np.int64)


def best(scores: np.ndarray, ids: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best of one query's scores over rows in ascending id order, ties to the smaller id."""
    keep = ids != own
    if not keep.all():
        scores, ids = scores[keep], ids[keep]
    if len(ids) > k:
        limit = np.partition(scores, len(scores) - k)[len(scores) - k]
        above = np.flatnonzero(scores > limit)
        at = np.sort(np.concatenate([above, np.flatnonzero(scores == limit)[: k - len(above)]]))
        scores, ids = scores[at], ids[at]
    order = np.argsort(-scores.astype(np.int64), kind="stable")[:k]
    return scores[order].astype(np.int64), ids[order]


def merge(a, b, k: int):
    s, i = np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
    order = np.lexsort((i, -s))[:k]
    return s[order], i[order]


LISTS = "tile long, part long, query_id array<long>, n array<int>, score array<long>, vec_id array<long>"


def _lists(tile: int, part: int, queries, tops) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([
        pa.array([tile], pa.int64()), pa.array([part], pa.int64()), pa.array([list(queries)], pa.list_(pa.int64())),
        pa.array([[len(t[0]) for t in tops]], pa.list_(pa.int32())),
        pa.array([np.concatenate([t[0] for t in tops])], pa.list_(pa.int64())), pa.array([np.concatenate([t[1] for t in tops])], pa.list_(pa.int64())),
    ], names=[f.split()[0] for f in LISTS.split(", ")])


def _unpack(row) -> list:
    n = np.asarray(row["n"], dtype=np.int64)
    ends = np.cumsum(n)
    s, i = np.asarray(row["score"], dtype=np.int64), np.asarray(row["vec_id"], dtype=np.int64)
    return [(s[e - c:e], i[e - c:e]) for e, c in zip(ends, n, strict=True)]


PACKED = "block long, width int, kind string, ids binary, data binary"


def tiles(vectors: DataFrame, rows: int) -> DataFrame:
    """Matrices of at most `rows` vectors of one length, in the narrowest numbers that hold them."""

    def row(me: int, k: int, width: int, ids: list, parts: list) -> pa.RecordBatch:
        order = np.argsort(np.concatenate(ids), kind="stable")
        i, m = np.concatenate(ids)[order], np.concatenate(parts)[order]
        most = np.abs(m).max(initial=0)
        kind = "<i2" if most < 1 << 15 else "<i4" if most < 1 << 31 else "<f8"
        values = ((me << 32) + k, width, kind, i.astype("<i8").tobytes(), m.astype(kind).tobytes())
        types = (pa.int64(), pa.int32(), pa.string(), pa.binary(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, types, strict=True)], names=[f.split()[0] for f in PACKED.split(", ")])

    @worker("topk")
    def pack(batches):
        from pyspark import TaskContext

        enter("topk")
        me, k, held = TaskContext.get().partitionId(), 0, {}
        for b in batches:
            vid = b["vec_id"].to_numpy()
            for width, (at, m) in quantised(b["embedding"])[1].items():
                ids, parts = held.setdefault(width, ([], []))
                ids.append(vid[at])
                parts.append(m)
                while (n := sum(map(len, ids))) >= rows:
                    i, m = np.concatenate(ids), np.concatenate(parts)
                    yield row(me, k, width, [i[:rows]], [m[:rows]])
                    k += 1
                    ids[:], parts[:] = ([i[rows:]], [m[rows:]]) if n > rows else ([], [])
        for width, (ids, parts) in held.items():
            if ids:
                yield row(me, k, width, ids, parts)
                k += 1

    some = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").where("vec_id is not null and embedding is not null")
    return some.mapInArrow(pack, PACKED)


def search(vectors: DataFrame, queries: DataFrame, k: int = K, group_bytes: int = QUERY_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score: both frames have vec_id and embedding."""
    spark = vectors.sparkSession
    small_batches(spark)
    asked = staged(tiles(queries, QUERY_TILE), "queries")
    size = asked.agg(F.sum(F.length("data") + F.length("ids"))).first()[0]
    if size is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    groups = -(-size // group_bytes)
    shards = max(1, -(-parts_for(vectors) // groups))
    deal = lambda of: F.pmod(F.xxhash64("block"), F.lit(of)).cast("int")
    every = lambda of: F.explode(F.sequence(F.lit(0), F.lit(of - 1)))
    left = asked.withColumn("g", deal(groups)).withColumn("h", every(shards)).withColumn("what", F.lit(0))
    right = tiles(vectors, TILE).withColumn("h", deal(shards)).withColumn("g", every(groups)).withColumn("what", F.lit(1))
    key = ["g", "h", "what", "block"]
    names = [*key, "width", "kind", "ids", "data"]
    met = left.select(*names).unionByName(right.select(*names)).repartition(groups * shards, "g", "h").sortWithinPartitions(*key)

    @worker("topk")
    def multiply(batches):
        now, held, tops = None, [], {}

        def lists():
            for tile, _, qids, _ in held:
                yield _lists(tile, now[1], qids, tops[tile])

        for b in batches:
            for g, h, what, block, width, kind, ids, data in zip(*(b[c].to_pylist() for c in names), strict=True):
                if (g, h) != now:
                    yield from lists()
                    now, held, tops = (g, h), [], {}
                i = np.frombuffer(ids, "<i8")
                m = np.frombuffer(data, kind).astype(np.float64).reshape(len(i), width)
                if what == 0:
                    held.append((block, width, i, m))
                    tops[block] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(i)
                    continue
                for tile, n, qids, q in held:
                    if n == width:
                        s = products(q, m)
                        tops[tile] = [merge(old, best(s[x], i, qids[x], k), k) for x, old in enumerate(tops[tile])]
        yield from lists()

    def reduce(group: pa.Table) -> pa.Table:
        rows = group.to_pylist()
        tops = _unpack(rows[0])
        for r in rows[1:]:
            tops = [merge(a, b, k) for a, b in zip(tops, _unpack(r), strict=True)]
        return pa.Table.from_batches([_lists(rows[0]["tile"], rows[0]["part"] // FAN, rows[0]["query_id"], tops)])

    lists, parts = met.mapInArrow(multiply, LISTS), shards
    while parts > 1:
        lists = lists.withColumn("_to", F.floor(F.col("part") / FAN)).groupBy("tile", "_to").applyInArrow(lambda t: reduce(t.drop_columns(["_to"])), LISTS)
        parts = -(-parts // FAN)

    @worker("topk")
    def flat(batches):
        for b in batches:
            for r in b.to_pylist():
                tops = _unpack(r)
                n = [len(t[0]) for t in tops]
                yield pa.RecordBatch.from_arrays([
                    pa.array(np.repeat(np.asarray(r["query_id"], np.int64), n)), pa.array(np.concatenate([np.arange(1, c + 1) for c in n]).astype(np.int32)),
                    pa.array(np.concatenate([t[1] for t in tops])), pa.array(np.concatenate([t[0] for t in tops])),
                ], names=["query_id", "rank", "vec_id", "score"])

    return lists.mapInArrow(flat, "query_id long, rank int, vec_id long, score long")


def query(embeddings: DataFrame) -> DataFrame:
    return search(embeddings, embeddings.where(F.col("vec_id") % EVERY == 0))


ORACLE = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 20
"""
