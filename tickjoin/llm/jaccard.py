"""N-gram Jaccard join: MinHash bands, then exact verification on full n-gram sets.

A text's set holds the hashes of its runs of SHINGLE words (runs without ASCII white space;
a shorter text is one run). Texts with equal sets are copies and one node of the join, numbered
apart from any doc_id; the smallest doc_id among them is only its label. Signatures are cut into
bands whose number and rows are chosen for RECALL at the threshold, and nodes are shuffled on
their band hashes. Nodes that share one are joined, in the form of stars around the smallest,
into candidate clusters, and each cluster is verified the way that compares fewer pairs:

* as a whole, where that is no more than its buckets hold (families of near copies, all clusters
  of up to BLOCK nodes), so that each set is sent once for each block of the cluster; or
* bucket by bucket, where texts that are not alike chain into a large cluster. Buckets of equal
  members count once, and a pair belongs to the first band it shares. Sketches (a byte of each
  MinHash value) are compared first, and only nodes with a partner whose sketch is not below
  what the threshold lets expect (missed less than once in 10^9) send their sets.

Either way sets are compared in blocks of about BLOCK nodes and GRAMS n-grams against such
blocks, by products of incidence matrices: tasks of bounded memory, no list of pairs.

Result: for each row its copy class (the representative), its class (smallest doc_id of the
component of verified links) and its number of links (other rows of similarity at or over
the threshold, copies included).

Cases: texts without words have no links and are their own class; null texts count as such;
rows with a null doc_id are linked like others but never stand for a class that has an id; a
class without any id is null; rows that repeat a doc_id, with one text or with several, are rows
like others (a link each, each text with its own node); an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts_for, runs, salted_join, small_batches, staged, worker
from .components import SALTS as _SALTS
from .components import components
from .substrings import _U, mixed, spans, words

SHINGLE = 5
THRESHOLD = Fraction(4, 5)
RECALL, MOST_BANDS = 0.99999, 24
#: Nodes, and n-grams in all, of a block as expected; nodes are dealt to blocks by a hash.
BLOCK, GRAMS = 256, 1 << 20
#: Chance that a pair at the threshold is taken for less by its sketch.
MISS = 1e-9
#: Rows of one copy class are spread over this many keys where they meet its row.
COPY_SALTS = 32
#: Bytes of text whose words are hashed together.
AT_ONCE = 1 << 20


def banding(threshold: Fraction = THRESHOLD, recall: float = RECALL, most: int = MOST_BANDS) -> tuple[int, int]:
    """(bands, rows): the most rows a band whose number of bands for the recall is within `most`.

    Where not even one row a band is within it, one row and as many bands as the recall needs.
    """
    best = None
    for rows in range(1, 17):
        p = float(threshold) ** rows
        bands = 1 if p >= 1 else math.ceil(math.log(1 - recall) / math.log(1 - p))
        if best is None or bands <= most:
            best = (bands, rows)
    return best


def least_equal(hashes: int, threshold: Fraction = THRESHOLD, miss: float = MISS) -> int:
    """Equal MinHash values that a pair at the threshold has, but for a chance of `miss`."""
    p, below = float(threshold), 0.0
    for k in range(hashes + 1):
        below += math.comb(hashes, k) * p**k * (1 - p) ** (hashes - k)
        if below > miss:
            return k
    return hashes


def shingle_sets(texts: list[str | None], width: int = SHINGLE) -> list[np.ndarray]:
    """Sorted different n-gram hashes of each text."""
    w, n = words(texts)
    g = spans(w, width)
    out, at = [], 0
    for k in n:
        if k >= width:
            out.append(np.unique(g[at:at + k - width + 1]))
        elif k:
            out.append(spans(w[at:at + k], int(k)))
        else:
            out.append(np.zeros(0, _U))
        at += k
    return out


def _multipliers(n: int) -> tuple[np.ndarray, np.ndarray]:
    x = mixed(np.arange(1, 2 * n + 1, dtype=_U))
    return x[:n] | _U(1), x[n:]


def minima(s: np.ndarray, hashes: int) -> np.ndarray:
    """The set's MinHash signature."""
    a, c = _multipliers(hashes)
    low = np.full(hashes, ~_U(0))
    for at in range(0, len(s), 2048):
        low = np.minimum(low, (s[at:at + 2048, None] * a + c).min(0))
    return low


def band_hashes(low: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One hash for each band of a signature."""
    out = np.arange(bands, dtype=_U)
    for r in range(rows):
        out = mixed(out * _U(0x9E3779B97F4A7C15) + low[r::rows])
    return out


def digest(s: np.ndarray) -> str | None:
    return hashlib.blake2b(s.tobytes(), digest_size=16).hexdigest() if len(s) else None


def _text_runs(b: pa.RecordBatch):
    """Ranges of a batch's rows of about AT_ONCE bytes of text, with their texts."""
    size = pc.binary_length(b["text"]).fill_null(0).to_pylist()
    for a, z in runs(size, AT_ONCE):
        yield a, z, b["text"].slice(a, z - a).to_pylist()


SIGNED = "doc_id long, h long, digest string, bands array<long>, sketch binary, size int, salt int"


def signatures(docs: DataFrame, threshold: Fraction = THRESHOLD, recall: float = RECALL, width: int = SHINGLE) -> DataFrame:
    """Of every row: hash of the text, digest of the set (null if empty), band hashes, low bytes of the signature, size of the set, a salt that spreads equal rows."""
    bands, rows = banding(threshold, recall)

    @worker("jaccard")
    def task(batches):
        at = 0
        for b in batches:
            for a, z, texts in _text_runs(b):
                sets = shingle_sets(texts, width)
                low = [minima(s, bands * rows) if len(s) else None for s in sets]
                salt = np.arange(at, at + len(sets), dtype=np.int64) % COPY_SALTS
                at += len(sets)
                yield pa.RecordBatch.from_arrays([
                    b["doc_id"].slice(a, z - a), b["h"].slice(a, z - a), pa.array([digest(s) for s in sets], pa.string()),
                    pa.array([None if v is None else band_hashes(v, bands, rows).astype(np.int64) for v in low], pa.list_(pa.int64())),
                    pa.array([None if v is None else v.astype(np.uint8).tobytes() for v in low], pa.binary()),
                    pa.array([len(s) for s in sets], pa.int32()), pa.array(salt.astype(np.int32)),
                ], names=[f.split()[0] for f in SIGNED.split(", ")])

    small_batches(docs.sparkSession)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("h"), "text")
    return d.mapInArrow(task, SIGNED)


def candidates(reps: DataFrame) -> DataFrame:
    """Edges (a, b) of stars: each node with the smallest one of every band it shares."""
    keys = reps.select("node", F.explode("bands").alias("band"))
    stars = (
        keys.groupBy("band").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1")
        .select(F.col("band").alias("_band"), "least", F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1))).alias("_t"))
    )
    salted = keys.withColumn("_s", F.pmod(F.xxhash64("node"), F.lit(_SALTS)).cast("int"))
    j = salted.join(stars, (F.col("band") == F.col("_band")) & (F.col("_s") == F.col("_t")))
    return j.where("node <> least").select(F.col("node").alias("a"), F.col("least").alias("b"))


def common(sets: list[np.ndarray], split: int) -> np.ndarray:
    """Sizes of the intersections of sets[:split] with sets[split:] (with themselves if split is their number)."""
    size = np.array([len(s) for s in sets])
    owner = np.repeat(np.arange(len(sets), dtype=np.int32), size)
    _, col, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    number = np.cumsum(times > 1) - 1
    shared = times[col] > 1
    owner, col = owner[shared], number[col[shared]]
    order = np.argsort(col, kind="stable")
    owner, col = owner[order], col[order]
    same = split == len(sets)
    out = np.zeros((split, len(sets) if same else len(sets) - split), np.int64)
    width = 4096
    for at in range(0, int(number[-1]) + 1 if len(number) else 0, width):
        a, z = np.searchsorted(col, [at, at + width])
        m = np.zeros((len(sets), width), np.float32)
        m[owner[a:z], col[a:z] - at] = 1
        out += (m[:split] @ (m if same else m[split:]).T).astype(np.int64)
    return out


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest index of each index's component."""
    root = np.arange(n)
    while True:
        new = root.copy()
        np.minimum.at(new, a, root[b])
        np.minimum.at(new, b, root[a])
        new = new[new]
        if (new == root).all():
            return root
        root = new


def _equal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Number of equal columns of every row of x with every row of y."""
    out = np.zeros((len(x), len(y)), np.int16)
    for c in range(x.shape[1]):
        out += x[:, c, None] == y[None, :, c]
    return out


def _groups(batches, width: int, work):
    """work(key, rows) for the rows of each key, the first `width` columns, of sorted batches; its results that are not empty."""
    key, rows = None, []
    for t in batches:
        for row in zip(*(x.to_pylist() for x in t.columns), strict=True):
            if row[:width] != key:
                if rows and (out := work(key, rows)) is not None and out.num_rows:
                    yield out
                key, rows = row[:width], []
            if not rows or rows[-1][:2] != row[width:width + 2]:  # a node's row may be repeated
                rows.append(row[width:])
    if rows and (out := work(key, rows)) is not None and out.num_rows:
        yield out


def _split(key, rows) -> int | None:
    """How many rows come first, those of block i, or None where block i or j has none; block i against itself if that is all."""
    i, j = key[2:]
    first = len(rows) if i == j else sum(r[0] == i for r in rows)
    return None if first == 0 or (i != j and first == len(rows)) else first


def placed(members: DataFrame) -> DataFrame:
    """Rows of members (unit, band, blocks, node and more) once for each pair (i, j) of blocks that has the block `mine` of the node's."""
    d = members.withColumn("mine", F.pmod(F.xxhash64("node", F.lit("block")), F.col("blocks")).cast("int")).withColumn("_other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return d.withColumn("i", F.least("mine", "_other")).withColumn("j", F.greatest("mine", "_other")).drop("_other", "blocks")


def _dealt(pairs: DataFrame, parts: int, *more: str) -> DataFrame:
    """Rows sorted by unit and block pair in the tasks that work on them."""
    key = ["unit", "band", "i", "j"]
    return pairs.select(*key, "mine", "node", *more).repartition(parts, *key).sortWithinPartitions(*key, "mine", "node")


def needed(members: DataFrame, parts: int, threshold: Fraction = THRESHOLD) -> DataFrame:
    """unit, band, i, j, mine, node for the nodes that have a partner to be verified in the unit's band, by bands and sketches."""

    def work(key, rows):
        unit, band, i, j = key
        split = _split(key, rows)
        if split is None:
            return None
        hashes = np.array([r[2] for r in rows], np.int64)
        sketch = np.frombuffer(b"".join(r[3] for r in rows), np.uint8).reshape(len(rows), -1)
        other, least = 0 if i == j else split, least_equal(sketch.shape[1], threshold)
        open_ = (_equal(hashes[:split, :band], hashes[other:, :band]) == 0) & (_equal(sketch[:split], sketch[other:]) >= least)
        if i == j:
            np.fill_diagonal(open_, False)
        want = np.zeros(len(rows), bool)
        want[:split] |= open_.any(1)
        want[other:] |= open_.any(0)
        k = np.flatnonzero(want)
        fixed = [np.full(len(k), v) for v in key]
        return pa.RecordBatch.from_arrays([
            pa.array(fixed[0], pa.int64()), *(pa.array(v.astype(np.int32)) for v in fixed[1:]), pa.array([rows[x][0] for x in k], pa.int32()), pa.array([rows[x][1] for x in k], pa.int64()),
        ], names=["unit", "band", "i", "j", "mine", "node"])

    @worker("jaccard")
    def task(batches):
        yield from _groups(batches, 4, work)

    return _dealt(placed(members), parts, "bands", "sketch").mapInArrow(task, "unit long, band int, i int, j int, mine int, node long")


def verified(pairs: DataFrame, parts: int, threshold: Fraction = THRESHOLD) -> DataFrame:
    """a, b, links: for each member (a, b null) links in part, and star edges (a, b) of verified components.

    pairs: unit, band, i, j, mine, node, copies, bands (null in a cluster that is compared as a
    whole, where band is -1), grams; only pairs that share no band before `band` count.
    """
    p, q = threshold.numerator, threshold.denominator

    def work(key, rows):
        unit, band, i, j = key
        split = _split(key, rows)
        if split is None:
            return None
        sets = [np.frombuffer(r[4], _U) for r in rows]
        size = np.array([len(s) for s in sets])
        node, copies = np.array([r[1] for r in rows], np.int64), np.array([r[2] for r in rows], np.int64)
        both, other = common(sets, split), 0 if i == j else split
        near = both * q >= p * (size[:split, None] + size[None, other:] - both)
        if band > 0:
            hashes = np.array([r[3] for r in rows], np.int64)
            near &= _equal(hashes[:split, :band], hashes[other:, :band]) == 0
        if i == j:
            np.fill_diagonal(near, False)
        links = np.zeros(len(sets), np.int64)
        links[:split] += near @ copies[other:]
        if i != j:
            links[split:] += copies[:split] @ near
        a, b = np.nonzero(near)
        root = _forest(len(sets), a, b + other)
        k, e = np.flatnonzero(links), np.flatnonzero(root != np.arange(len(sets)))
        return pa.RecordBatch.from_arrays([
            pa.array(np.concatenate([node[k], node[e]])), pa.array(np.concatenate([np.zeros(len(k), np.int64), node[root[e]]]), mask=np.arange(len(k) + len(e)) < len(k)),
            pa.array(np.concatenate([links[k], np.zeros(len(e), np.int64)])),
        ], names=["a", "b", "links"])

    @worker("jaccard")
    def task(batches):
        yield from _groups(batches, 4, work)

    return _dealt(pairs, parts, "copies", "bands", "grams").mapInArrow(task, "a long, b long, links long")


def _blocks(nodes: str, grams: str):
    """Blocks for so many nodes and n-grams."""
    return F.greatest(F.ceil(F.col(nodes) / BLOCK), F.ceil(F.col(grams) / GRAMS), F.lit(1)).cast("int")


def buckets(members: DataFrame) -> DataFrame:
    """unit (band hash), band, n, g, root of the buckets of members (root, node, size, bands), one of those with the same members."""
    keys = members.select("root", "node", "size", F.posexplode("bands").alias("band", "unit"))
    same = [F.count(F.lit(1)).alias("n"), F.sum(F.col("size").cast("long")).alias("g"), F.bit_xor(F.xxhash64("node")).alias("x1"), F.bit_xor(F.xxhash64("node", F.lit("second"))).alias("x2")]
    all_ = keys.groupBy("unit").agg(F.min("band").alias("band"), F.min("root").alias("root"), *same).where("n > 1")
    one = all_.groupBy("root", "n", "x1", "x2").agg(F.min(F.struct("band", "unit", "g")).alias("pick"))
    return one.select("pick.unit", "pick.band", "n", "pick.g", "root")


def chained(member: DataFrame, reps: DataFrame, info: DataFrame) -> tuple[DataFrame, DataFrame] | None:
    """Roots of the clusters that are cheaper by buckets, and the members (unit, band, blocks, node, bands, sketch) of these buckets; None where no cluster is."""
    large = info.where(F.col("m") > BLOCK)
    if large.isEmpty():
        return None
    inside = salted_join(member.select("root", "node", "size"), large.select("root", "m"), "root", "inner")
    signed = staged(inside.join(reps.select(F.col("node").alias("_node"), "bands", "sketch"), F.col("node") == F.col("_node")).drop("_node"), "large")
    found = staged(buckets(signed), "buckets")
    load = found.groupBy("root").agg(F.sum(F.col("n").cast("double") * F.col("n")).alias("load"))
    m = F.col("m").cast("double")
    roots = staged(large.select("root", "m").join(load.withColumnRenamed("root", "_root"), F.col("root") == F.col("_root")).where(m * m > F.col("load")).select("root"), "chained")
    if roots.isEmpty():
        return None
    chosen = salted_join(found.select("unit", "band", "root", _blocks("n", "g").alias("blocks")), roots, "root", "inner").drop("root")
    keys = signed.select("node", "bands", "sketch", F.explode("bands").alias("unit"))
    return roots, salted_join(keys, chosen, "unit", "inner")


def _gram_task(names: list[str], width: int):
    """Sets of the chosen texts, one row of each node."""

    @worker("jaccard")
    def grams(batches):
        seen = set()  # rows that repeat a doc_id and text come with one node
        for b in batches:
            b = b.take(pa.array([k for k, v in enumerate(b["node"].to_pylist()) if v not in seen], pa.int64()))
            for a, z, texts in _text_runs(b):
                part, sets, keep = b.slice(a, z - a), shingle_sets(texts, width), []
                for k, (v, d) in enumerate(zip(part["node"].to_pylist(), part["digest"].to_pylist(), strict=True)):
                    if v not in seen and digest(sets[k]) == d:  # not another text of the same hash
                        seen.add(v)
                        keep.append(k)
                part = part.take(pa.array(keep, pa.int64()))
                yield pa.RecordBatch.from_arrays([*(part[c] for c in names), pa.array([sets[k].tobytes() for k in keep], pa.binary())], names=[*names, "grams"])

    return grams


def links(docs: DataFrame, reps: DataFrame, threshold: Fraction = THRESHOLD, width: int = SHINGLE) -> DataFrame:
    """a, b, links as of `verified` for the nodes (node, digest, rep, rep_h, copies, bands, sketch, size) of docs."""
    parts = parts_for(docs)
    cluster = staged(components(candidates(reps)).select(F.col("node").alias("_node"), "root"), "clusters")
    member = staged(cluster.join(reps, F.col("_node") == F.col("node")).select("root", "node", "digest", "rep", "rep_h", "copies", "size"), "members")
    info = staged(member.groupBy("root").agg(F.count(F.lit(1)).alias("m"), F.sum(F.col("size").cast("long")).alias("g")), "sizes")
    by_bucket = chained(member, reps, info)
    whole = info.select("root", _blocks("m", "g").alias("blocks"))
    if by_bucket is not None:
        whole = whole.join(by_bucket[0], "root", "left_anti")
        wanted = staged(needed(by_bucket[1], parts, threshold), "needed")
    # The chosen nodes with their cluster's blocks, none for nodes that go by buckets; texts are dealt once for all.
    names = ["root", "blocks", "node", "copies", "digest"]
    chosen = salted_join(member, whole, "root", "inner").select(*names, "rep", "rep_h")
    if by_bucket is not None:
        some = wanted.select(F.col("node").alias("_node")).distinct().join(member, F.col("_node") == F.col("node"))
        chosen = chosen.unionByName(some.select("root", F.lit(None).cast("int").alias("blocks"), "node", "copies", "digest", "rep", "rep_h"))
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("h"), "text").where("text is not null")
    texts = slim.join(chosen.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("rep")) & (F.col("h") == F.col("rep_h"))).select(*names, "text")
    sets = texts.mapInArrow(_gram_task(names[:-1], width), "root long, blocks int, node long, copies long, grams binary")
    if by_bucket is not None:
        sets = staged(sets, "sets")
    none = F.lit(None).cast("array<long>").alias("bands")
    pairs = placed(sets.where("blocks is not null").select(F.col("root").alias("unit"), F.lit(-1).alias("band"), "blocks", "node", "copies", none, "grams"))
    if by_bucket is not None:
        own = sets.where("blocks is null").select(F.col("node").alias("_node"), "copies", "grams")
        bands = by_bucket[1].select(F.col("node").alias("_key"), "bands").dropDuplicates(["_key"])
        signed = wanted.join(bands, F.col("node") == F.col("_key")).drop("_key")
        pairs = pairs.unionByName(signed.join(own, F.col("node") == F.col("_node")).select(*pairs.columns))
    return staged(verified(pairs, parts, threshold), "verified")


def classed(docs: DataFrame, threshold: Fraction = THRESHOLD, recall: float = RECALL, width: int = SHINGLE) -> DataFrame:
    """doc_id, h, digest, root, copy_class, class_id, n_links of every row; root (null: no links) names its class."""
    signed = staged(signatures(docs, threshold, recall, width), "signatures")
    # A digest's node is its number; the row that gives its text is that of the smallest doc_id (null last) and text hash.
    pick = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "h")).alias("pick")
    grouped = signed.where("digest is not null").groupBy("digest").agg(pick, F.count(F.lit(1)).alias("copies"), *[F.first(c).alias(c) for c in ("bands", "sketch", "size")])
    reps = staged(
        grouped.select(F.monotonically_increasing_id().alias("node"), "digest", F.col("pick.doc_id").alias("rep"), F.col("pick.h").alias("rep_h"), "copies", "bands", "sketch", "size"), "reps")
    found = links(docs, reps, threshold, width)
    root = staged(components(found.where("b is not null").select("a", "b")).withColumnRenamed("node", "_node"), "roots")
    others = found.where("b is null").groupBy("a").agg(F.sum("links").alias("others"))
    linked = staged(
        reps.select("digest", "node", "rep", "copies").join(others, F.col("node") == F.col("a"), "left").join(root, F.col("node") == F.col("_node"), "left")
        .where("copies > 1 or others is not null")
        .select("digest", "rep", "copies", F.coalesce("others", F.lit(0)).alias("others"), F.coalesce("root", "node").alias("root")), "linked")
    labels = linked.groupBy("root").agg(F.min("rep").alias("label"))
    info = salted_join(linked, labels, "root", "inner").select(
        F.col("digest").alias("_digest"), "rep", "copies", "others", "root", "label", F.explode(F.sequence(F.lit(0), F.lit(COPY_SALTS - 1))).alias("_t"))
    j = signed.select("doc_id", "h", "digest", "salt").join(info, (F.col("digest") == F.col("_digest")) & (F.col("salt") == F.col("_t")), "left")
    return j.select(
        "doc_id", "h", "digest", "root", F.coalesce("rep", "doc_id").alias("copy_class"), F.coalesce("label", "doc_id").alias("class_id"),
        F.coalesce(F.col("copies") - 1 + F.col("others"), F.lit(0)).cast("long").alias("n_links"))


def joined(docs: DataFrame, threshold: Fraction = THRESHOLD, recall: float = RECALL, width: int = SHINGLE) -> DataFrame:
    """doc_id, copy_class, class_id, n_links of every row."""
    return classed(docs, threshold, recall, width).select("doc_id", "copy_class", "class_id", "n_links")


def query(docs: DataFrame) -> DataFrame:
    return joined(docs)


def one_of_each(docs: DataFrame) -> DataFrame:
    """docs with all columns, one row of each class: that of the smallest doc_id (null last) and text hash.

    Texts without words are classes of their own and stay; where they repeat a doc_id, one of equal rows stays.
    """
    found = staged(classed(docs).select("doc_id", "h", "digest", "root"), "joined")
    times = found.where("root is not null").groupBy("root", "doc_id", "h").agg(F.count(F.lit(1)).alias("n"))
    first = times.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "h", "n")).alias("pick"))
    alone = found.where("root is null").groupBy("doc_id", "h").agg(F.when(F.col("doc_id").isNull(), 1).otherwise(F.count(F.lit(1))).alias("n"))
    stay = staged(
        first.select("pick.doc_id", "pick.h", "pick.n").unionByName(alone).groupBy("doc_id", "h").agg(F.max("n").alias("n"))
        .select(F.col("doc_id").alias("_id"), F.col("h").alias("_h"), F.col("n").alias("_n")), "stay")

    def rows(kept: DataFrame) -> DataFrame:
        return docs.join(kept, F.col("doc_id").cast("long").eqNullSafe(F.col("_id")) & (F.xxhash64("text") == F.col("_h")), "left_semi").select(*docs.columns)

    repeated = stay.where("_n > 1")
    if repeated.isEmpty():
        return rows(stay)
    return rows(stay.where("_n = 1")).unionByName(rows(repeated).dropDuplicates(["doc_id", "text"]))


ORACLE = r"""
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (
  SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: hash(array_to_string(w[i:i + 4], ' '))) ELSE [hash(array_to_string(w, ' '))] END)) AS s
  FROM t WHERE len(w) > 0
),
c AS (SELECT s, min(doc_id) AS rep, count(*)::BIGINT AS copies, len(s)::BIGINT AS n FROM g GROUP BY s),
x AS (SELECT rep, n, copies, unnest(s) AS h FROM c),
p AS (
  SELECT a.rep AS a, b.rep AS b, any_value(b.copies) AS copies FROM x a JOIN x b ON a.h = b.h AND a.rep <> b.rep
  GROUP BY a.rep, b.rep HAVING count(*) * 9 >= 4 * (any_value(a.n) + any_value(b.n))
),
walk(node, root) AS (SELECT rep, rep FROM c UNION SELECT p.b, walk.root FROM walk JOIN p ON p.a = walk.node),
cls AS (SELECT node, min(root) AS root FROM walk GROUP BY node),
l AS (SELECT a, sum(copies)::BIGINT AS others FROM p GROUP BY a)
SELECT d.doc_id, coalesce(c.rep, d.doc_id) AS copy_class, coalesce(cls.root, d.doc_id) AS class_id, coalesce(c.copies - 1 + coalesce(l.others, 0), 0)::BIGINT AS n_links
FROM documents d LEFT JOIN g ON g.doc_id = d.doc_id LEFT JOIN c ON c.s = g.s LEFT JOIN cls ON cls.node = c.rep LEFT JOIN l ON l.a = c.rep
"""
