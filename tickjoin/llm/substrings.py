"""Substring deduplication by super-k-mer partitioning.

Words are runs without ASCII white space; a window is WINDOW consecutive words of one
document. A window's minimiser is its run of SEED words of least hash; consecutive windows
with the minimiser at the same place form a super-k-mer. Equal windows have equal minimisers,
so they meet in the bucket that the minimiser's hash names.

1. Minimisers only are sent to their buckets, one for each block of documents; a super-k-mer
   whose minimiser occurs nowhere else holds no repeated window and is done with.
2. The others travel as one packed string of word hashes (48 bits each) to the bucket; there
   all windows are sorted, by hash, then document and start. Neighbours of equal hash are
   compared word by word, so windows are told apart exactly (up to the word hashes).
3. Every window that also starts earlier goes back to its document, which drops the words
   such windows cover.

A passage that very many documents share is reduced before each shuffle: a block of documents
sends one copy of a minimiser or window and settles its own repeats itself.

Cases: null and empty texts have no words; texts below WINDOW words lose none; documents are
ordered by doc_id, null first; rows with one doc_id and different texts count as one
document's windows in the order of their starts, equal rows get equal results and do not
remove each other's first occurrence; an empty table gives no rows; further columns are kept
by `deduplicated` and ignored by `query`.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


from .common import grouped, one_group, parts_for, small_batches, worker

WINDOW, SEED = 20, 5
#: Documents of one group that meet their requests or cuts in a task, in bytes of input files.
GROUP_BYTES = 6 << 20
#: Bytes of input files of a bucket, and of text of a block of documents.
BUCKET_BYTES, BLOCK_BYTES = 16 << 20, 3 << 20
_U = np.uint64
_BYTE, _WORD, _LOW24 = _U(0x9E3779B97F4A7C15), _U(0xD6E8FEB86659FD93), _U((1 << 24) - 1)
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
_pow: dict = {}
NONE = -(1 << 63)


def _powers(base: np.uint64, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse modulo 2^64."""
    have = _pow.get(base)
    if have is None or len(have[0]) < n:
        inv = _U(pow(int(base), -1, 1 << 64))
        make = lambda b: np.concatenate([np.ones(1, _U), np.cumprod(np.full(max(n, 1 << 16), b, _U))])
        _pow[base] = have = make(base), make(inv)
    return have


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(31))) * _U(0x7FB5D329728EA185)
    x = (x ^ (x >> _U(27))) * _U(0x81DADEF4BC2DD44D)
    return x ^ (x >> _U(33))


def _sums(x: np.ndarray, base: np.uint64) -> np.ndarray:
    p, _ = _powers(base, len(x))
    return np.concatenate([np.zeros(1, _U), np.cumsum(x * p[:len(x)])])


def spans(x: np.ndarray, width: int, base: np.uint64 = _WORD) -> np.ndarray:
    """Mixed hash of each run of `width` values."""
    if len(x) < width:
        return np.zeros(0, _U)
    s = _sums(x, base)
    n = len(x) - width + 1
    return mixed((s[width:] - s[:n]) * _powers(base, len(x))[1][:n])


def words(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """48-bit hashes of all words, and each text's number of words."""
    out, n = [], []
    at, size = 0, 0
    raws = [(t or "").encode("utf-8", "surrogatepass") + b" " for t in texts]
    for i, r in enumerate(raws):
        size += len(r)
        if size >= 1 << 20 or i == len(raws) - 1:
            part = raws[at:i + 1]
            b = np.frombuffer(b" ".join([b"", *part]), np.uint8)
            space = _IS_SPACE[b]
            edge = np.diff(space.view(np.int8))
            start, end = np.flatnonzero(edge == -1) + 1, np.flatnonzero(edge == 1) + 1
            s = _sums(b.astype(_U) + _U(1), _BYTE)
            h = mixed((s[end] - s[start]) * _powers(_BYTE, len(b))[1][start] + (end - start).astype(_U))
            out.append(h >> _U(16))
            bounds = np.cumsum([1 + len(p) for p in part])
            n.append(np.diff(np.searchsorted(start, np.concatenate([[0], bounds]))))
            at, size = i + 1, 0
    return (np.concatenate(out) if out else np.zeros(0, _U)), (np.concatenate(n) if n else np.zeros(0, np.int64))


#: Values whose places fit beside them in one integer.
PACKED = 1 << 24


def _leftmost_least(h: np.ndarray, w: int) -> np.ndarray:
    """Place of the leftmost least of each w neighbouring values; their low 24 bits are 0."""
    step, at = 1, np.arange(len(h), dtype=np.int64)
    if len(h) <= PACKED:
        least = h | at.astype(_U)
        while step < w:
            hop = min(step, w - step)
            least = np.minimum(least[:-hop], least[hop:])
            step += hop
        return (least & _LOW24).astype(np.int64)
    while step < w:  # a longer text: values and places apart
        hop = min(step, w - step)
        right = h[hop:] < h[:-hop]
        h, at = np.where(right, h[hop:], h[:-hop]), np.where(right, at[hop:], at[:-hop])
        step += hop
    return at


class Block:
    """Super-k-mers of some documents: per super-k-mer its document, first window, windows and minimiser."""

    def __init__(self, texts: list[str | None]):
        self.words, self.n = words(texts)
        first = np.cumsum(self.n) - self.n
        w = WINDOW - SEED + 1
        empty = np.zeros(0, np.int64)
        self.first, self.doc, self.at, self.count, self.key = first, empty, empty, empty, np.zeros(0, _U)
        if len(self.words) < WINDOW:
            return
        g = spans(self.words, SEED)
        place = _leftmost_least(g & ~_LOW24, w)
        doc = np.repeat(np.arange(len(self.n)), self.n)
        window = np.flatnonzero(doc[:len(place)] == doc[WINDOW - 1:])  # first words of windows
        if not len(window):
            return
        place, own = place[window], doc[window]
        new = np.flatnonzero(np.concatenate([[True], (place[1:] != place[:-1]) | (own[1:] != own[:-1])]))
        self.doc, self.at = own[new], window[new] - first[own[new]]
        self.count = np.diff(np.append(new, len(window)))
        self.key = g[place[new]]


def pack(**columns: np.ndarray) -> bytes:
    """Columns as one compressed string."""
    head = ";".join(f"{k},{v.dtype.str},{len(v)}" for k, v in columns.items()).encode()
    return zstandard.ZstdCompressor(level=1).compress(len(head).to_bytes(4, "little") + head + b"".join(v.tobytes() for v in columns.values()))


def unpack(blob: bytes) -> dict[str, np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    n = int.from_bytes(raw[:4], "little")
    at, out = 4 + n, {}
    for part in raw[4:at].decode().split(";"):
        k, kind, rows = part.split(",")
        d = np.dtype(kind)
        out[k] = np.frombuffer(raw, d, int(rows), at)
        at += int(rows) * d.itemsize
    return out


def _ids(column) -> np.ndarray:
    return np.array([NONE if i is None else i for i in column.to_pylist()], np.int64)


def _by(order_key: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """Row numbers of each different key, in order."""
    order = np.argsort(order_key, kind="stable")
    cut = np.flatnonzero(np.diff(order_key[order])) + 1
    return [(int(order_key[p[0]]), p) for p in np.split(order, cut)] if len(order) else []


SENT = "bucket int, kind int, blob binary"
BACK = "part int, blob binary"


def _sent(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["bucket", "kind", "blob"])


def part_of(ids: np.ndarray, groups: int) -> np.ndarray:
    """pmod(xxhash64(id), groups) as Spark has it; null ids (NONE) hash to the seed."""
    p1, p2, p3, p4, p5 = (_U(v) for v in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda x, n: (x << _U(n)) | (x >> _U(64 - n))
    h = np.full(len(ids), _U(42 + 8)) + p5
    h ^= turn(ids.astype(_U) * p2, 31) * p1
    h = turn(h, 27) * p1 + p4
    h = (h ^ (h >> _U(33))) * p2
    h = (h ^ (h >> _U(29))) * p3
    h = (h ^ (h >> _U(32))).astype(np.int64)
    h[ids == NONE] = 42
    return h % groups


def _back(doc: np.ndarray, digest: np.ndarray, start: np.ndarray, groups: int):
    """Rows of BACK: one packed string for each group of documents."""
    rows = [(k, pack(doc=doc[p], digest=digest[p], at=start[p].astype(np.uint32))) for k, p in _by(part_of(doc, groups))]
    for a in range(0, len(rows), 256):
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows[a:a + 256]], pa.int32()), pa.array([r[1] for r in rows[a:a + 256]], pa.binary())], names=["part", "blob"])


def _returned(blobs) -> dict[tuple[int, int], np.ndarray]:
    """Starts by (document, digest) from the packed strings of one group."""
    got = [unpack(b) for b in blobs.to_pylist()]
    if not got:
        return {}
    doc, digest, at = (np.concatenate([g[k] for g in got]) for k in ("doc", "digest", "at"))
    order = np.lexsort((digest, doc))
    doc, digest, at = doc[order], digest[order], at[order]
    cut = np.flatnonzero((np.diff(doc) != 0) | (np.diff(digest) != 0)) + 1
    begin = np.concatenate([[0], cut])
    return {(int(doc[i]), int(digest[i])): starts for i, starts in zip(begin, np.split(at, cut), strict=True)}


def _digest(text: str | None) -> int:
    return int.from_bytes(hashlib.blake2b((text or "").encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True)


def minimisers(docs: DataFrame, groups: int, buckets: int) -> DataFrame:
    """Super-k-mers that may hold repeated windows, as rows of BACK (digest 0)."""

    @worker("substrings")
    def send(batches):
        for t in grouped(batches, BLOCK_BYTES):
            ids = _ids(t["doc_id"])
            b = Block(t["text"].to_pylist())
            _, first, back, times = np.unique(b.key, return_index=True, return_inverse=True, return_counts=True)
            known = times[back] > 1
            rows = [(int(k), 0, pack(key=b.key[p], doc=np.diff(ids[b.doc[p]], prepend=0), at=b.at[p].astype(np.uint32))) for k, p in _by_rows((b.key % _U(buckets)).astype(np.int64), first)]
            rows += [(k, 1, pack(doc=ids[b.doc[p]], at=b.at[p].astype(np.uint32))) for k, p in _by_rows(ids[b.doc] % buckets, np.flatnonzero(known))]
            if rows:
                yield _sent(rows)

    @worker("substrings")
    def meet(batches):
        got: dict[int, list] = {0: [], 1: []}
        for b in batches:
            for kind, blob in zip(b["kind"].to_pylist(), b["blob"].to_pylist(), strict=True):
                got[kind].append(unpack(blob))
        doc = [g["doc"] for g in got[1]]
        at = [g["at"] for g in got[1]]
        if got[0]:
            key = np.concatenate([g["key"] for g in got[0]])
            _, back, times = np.unique(key, return_inverse=True, return_counts=True)
            seen = times[back] > 1
            doc.append(np.concatenate([np.cumsum(g["doc"]) for g in got[0]])[seen])
            at.append(np.concatenate([g["at"] for g in got[0]])[seen])
        if doc:
            doc, at = np.concatenate(doc), np.concatenate(at)
            yield from _back(doc, np.zeros(len(doc), np.int64), at, groups)

    return docs.mapInArrow(send, SENT).repartition(buckets, "bucket").mapInArrow(meet, BACK)


def _by_rows(keys: np.ndarray, rows: np.ndarray) -> list[tuple[int, np.ndarray]]:
    rows = np.sort(rows)
    return [(k, rows[p]) for k, p in _by(keys[rows])]


def _equal_runs(w: np.ndarray, at: np.ndarray, h: np.ndarray, doc: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Which windows (first words at `at`) also start earlier, by (doc, start)."""
    order = np.lexsort((start, doc, h))
    same = h[order[1:]] == h[order[:-1]]
    span = np.arange(WINDOW)
    for a in range(0, len(same), 1 << 16):
        k = a + np.flatnonzero(same[a:a + (1 << 16)])
        if (w[at[order[k + 1]][:, None] + span] != w[at[order[k]][:, None] + span]).any():
            # Two different windows share a hash: let the words themselves be the order.
            cols = w[at[:, None] + span]
            _, h = np.unique(cols, axis=0, return_inverse=True)
            order = np.lexsort((start, doc, h.ravel()))
            h = h.ravel()
            same = h[order[1:]] == h[order[:-1]]
            break
    lead = np.concatenate([[True], ~same])
    first = order[np.maximum.accumulate(np.where(lead, np.arange(len(order)), 0))]
    out = np.zeros(len(order), bool)
    out[order] = (doc[first] < doc[order]) | ((doc[first] == doc[order]) & (start[first] < start[order]))
    return out


def _windows(at: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of `count` windows from `at`: each window's place, and its run."""
    run = np.repeat(np.arange(len(at)), count)
    return at[run] + np.arange(len(run)) - np.repeat(np.cumsum(count) - count, count), run


def repeated(docs: DataFrame, requests: DataFrame, groups: int, buckets: int) -> DataFrame:
    """Starts of windows that also start earlier, as rows of BACK."""

    def send(docs: pa.Table, asked: pa.Table) -> pa.Table:
        want = {i: at for (i, _), at in _returned(asked["blob"]).items()}
        ids = _ids(docs["doc_id"])
        take = [k for k, i in enumerate(ids) if int(i) in want]
        rows = []
        texts = docs["text"].take(pa.array(take, pa.int64())).to_pylist()
        for a, z in _stretches(texts):
            rows += _packed(texts[a:z], ids[take[a:z]], want, buckets)
        return pa.Table.from_batches([_sent(rows)]) if rows else pa.Table.from_batches([], pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())]))

    @worker("substrings")
    def meet(batches):
        settled, sent = [], []
        for b in batches:
            for kind, blob in zip(b["kind"].to_pylist(), b["blob"].to_pylist(), strict=True):
                (sent if kind == 0 else settled).append(unpack(blob))
        doc, digest, at = ([s[k] for s in settled] for k in ("doc", "digest", "at"))
        if sent:
            col = {k: np.concatenate([s[k] for s in sent]) for k in ("doc", "digest", "at", "count", "low", "high")}
            w = col["low"].astype(_U) | (col["high"].astype(_U) << _U(32))
            size = col["count"].astype(np.int64) + WINDOW - 1
            place, run = _windows(np.cumsum(size) - size, col["count"].astype(np.int64))
            start = place - (np.cumsum(size) - size)[run] + col["at"][run]
            h = spans(w, WINDOW)[place]
            gone = _equal_runs(w, place, h, col["doc"][run], start)
            doc.append(col["doc"][run][gone])
            digest.append(col["digest"][run][gone])
            at.append(start[gone])
        if doc:
            yield from _back(np.concatenate(doc), np.concatenate(digest), np.concatenate(at), groups)

    packed = docs.groupBy("part").cogroup(requests.groupBy("part")).applyInArrow(lambda d, r: one_group("substrings", send, d, r), SENT)
    return packed.repartition(buckets, "bucket").mapInArrow(meet, BACK)


def _stretches(texts):
    at, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t or "")
        if size >= BLOCK_BYTES or i == len(texts) - 1:
            yield at, i + 1
            at, size = i + 1, 0


def _packed(texts, ids, want, buckets) -> list[tuple[int, int, bytes]]:
    """Rows of SENT for the asked super-k-mers of some documents: packed strings and settled repeats."""
    b = Block(texts)
    digest = np.array([_digest(t) for t in texts], np.int64)
    asked = np.zeros(len(b.doc), bool)
    for k, p in _by(b.doc):
        asked[p] = np.isin(b.at[p], want[int(ids[k])])
    rows = np.flatnonzero(asked)
    if not len(rows):
        return []
    place, run = _windows((b.first[b.doc] + b.at)[rows], b.count[rows])
    doc = b.doc[rows][run]
    start = place - b.first[doc]
    h = spans(b.words, WINDOW)[place]
    gone = _equal_runs(b.words, place, h, ids[doc], start)
    out = [(int(k), 1, pack(doc=ids[doc[p]], digest=digest[doc[p]], at=start[p].astype(np.uint32))) for k, p in _by_rows(ids[doc] % buckets, np.flatnonzero(gone))]
    left = np.flatnonzero(~gone)
    # Runs of windows that are left, each within its super-k-mer.
    new = np.concatenate([[True], (np.diff(left) != 1) | (np.diff(run[left]) != 0)])
    head = left[np.flatnonzero(new)]
    count = np.diff(np.append(np.flatnonzero(new), len(left)))
    for k, p in _by((b.key[rows][run[head]] % _U(buckets)).astype(np.int64)):
        c = count[p]
        w = b.words[_windows(place[head[p]], c + WINDOW - 1)[0]]
        out.append((k, 0, pack(doc=ids[doc[head[p]]], digest=digest[doc[head[p]]], at=start[head[p]].astype(np.uint32), count=c.astype(np.uint32), low=(w & _U(0xFFFFFFFF)).astype(np.uint32), high=(w >> _U(32)).astype(np.uint16))))
    return out


def kept(text: str | None, starts: np.ndarray | None) -> tuple[list[bytes], int]:
    """The words that stay, and how many there were."""
    ws = (text or "").encode("utf-8", "surrogatepass").split()
    if starts is None:
        return ws, len(ws)
    at = starts.astype(np.int64)
    change = np.bincount(at, minlength=len(ws) + 1)[:len(ws) + 1] - np.bincount(at + WINDOW, minlength=len(ws) + 1)[:len(ws) + 1]
    stay = np.cumsum(change)[:len(ws)] == 0
    return [w for w, s in zip(ws, stay, strict=True) if s], len(ws)


def _applied(docs: DataFrame, finish, schema) -> DataFrame:
    """docs with their cuts, group by group: finish(table, starts of each row) makes the result."""
    small_batches(docs.sparkSession)
    groups = parts_for(docs, GROUP_BYTES)
    buckets = parts_for(docs, BUCKET_BYTES)
    part = F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(groups)).cast("int").alias("part")
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    asked = minimisers(slim, groups, buckets)
    cuts = repeated(slim.select(part, "doc_id", "text"), asked, groups, buckets)
    name = "part_"
    while name in docs.columns:
        name += "_"

    def join(docs: pa.Table, cuts: pa.Table) -> pa.Table:
        of = _returned(cuts["blob"])
        some = {i for i, _ in of}
        starts = [of.get((int(i), _digest(t.as_py()))) if int(i) in some else None for i, t in zip(_ids(docs["doc_id"]), docs["text"], strict=True)]
        return finish(docs, starts)

    full = docs.select(part.alias(name), *docs.columns) if finish is not _digests else slim.select(part, "doc_id", "text").withColumnRenamed("part", name)
    return full.groupBy(name).cogroup(cuts.withColumnRenamed("part", "cut_part").groupBy("cut_part")).applyInArrow(lambda d, c: one_group("substrings", join, d, c), schema)


def _digests(docs: pa.Table, starts: list[np.ndarray | None]) -> pa.Table:
    n, gone, sha = [], [], []
    for t, s in zip(docs["text"].to_pylist(), starts, strict=True):
        stay, all_ = kept(t, s)
        n.append(all_)
        gone.append(all_ - len(stay))
        sha.append(hashlib.sha256(b" ".join(stay)).hexdigest())
    return pa.table({"doc_id": docs["doc_id"].cast(pa.int64()), "n_words": pa.array(n, pa.int64()), "n_removed": pa.array(gone, pa.int64()), "kept_sha256": pa.array(sha, pa.string())})


def query(docs: DataFrame) -> DataFrame:
    return _applied(docs, _digests, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def deduplicated(docs: DataFrame) -> DataFrame:
    """All columns of docs; texts that lose words become their kept words, joined by one space, and n_chars follows."""
    fields = docs.schema.fields

    def finish(t: pa.Table, starts: list[np.ndarray | None]) -> pa.Table:
        texts = t["text"].to_pylist()
        for k, s in enumerate(starts):
            if s is not None:
                texts[k] = b" ".join(kept(texts[k], s)[0]).decode("utf-8", "surrogatepass")
        out = {}
        for f in fields:
            col = t[f.name]
            if f.name == "text":
                col = pa.array(texts, pa.string())
            elif f.name == "n_chars":
                col = pa.array([c if s is None else len(x) for c, s, x in zip(col.to_pylist(), starts, texts, strict=True)], col.type)
            out[f.name] = col
        return pa.table(out)

    return _applied(docs, finish, T.StructType(fields))


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
x AS (SELECT doc_id, len(w)::BIGINT AS n, w FROM d),
win AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 19], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, n - 18)) AS i FROM x WHERE n >= 20)),
dup AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS k FROM win) WHERE k > 1),
gone AS (SELECT DISTINCT doc_id, i + j AS p FROM dup, range(20) t(j)),
l AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id),
k AS (
  SELECT x.doc_id, n, CASE WHEN ps IS NULL THEN w ELSE list_transform(list_filter(list_zip(w, range(1, n + 1)), lambda z: NOT list_contains(ps, z[2])), lambda z: z[1]) END AS kept
  FROM x LEFT JOIN l ON x.doc_id = l.doc_id
)
SELECT doc_id, n AS n_words, (n - len(kept))::BIGINT AS n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM k
"""
