"""Document fingerprints from prefix polynomial hashes.

A text's code points c_0, c_1, ... give the prefix array P[i] = sum of c_j * B^j for j < i,
modulo a prime; the hash of the span [i, i + w) is (P[i + w] - P[i]) * B^-i, the same wherever
the span stands. So any two spans are compared in constant time, and the longest common
extension of two positions is found by binary search.

A fingerprint is the hashes of a text's spans of SPAN code points (one span for a shorter text,
none for the empty one) with the hash of the whole text. It is written `length.whole.sketch`:
the number of code points, the hash of the whole text under two primes, and the SKETCH
smallest mixed span hashes. The likeness of two fingerprints is 1 if they are equal, else
2 |A and B| / (|A| + |B|) over their different spans. `neighbours` has both texts at hand and
counts all spans; `likeness` estimates the same from two written fingerprints (standard error
about 0.05 near a half). `neighbours` also gives how far the texts agree from their beginnings:
the longest common extension of the edited text is sought from its seam on.

Cases: null is the empty text; the empty text has likeness 1 to the empty text and 0 to
others; equal texts have equal fingerprints; a text of any length is worked on in blocks of
BLOCK code points; with one document the next document is itself; rows with one doc_id, or
none, follow each other in the order of a hash of their texts, in as many tasks as they need;
null doc_ids come first; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts_for, small_batches, worker

#: Two primes and a base for each; products of a code point and a power stay in 64 bits.
PRIMES = (2147483647, 2147483629)
BASES = (1000003, 1414213)
SPAN = 12
SKETCH = 128
BLOCK = 1 << 18
#: Odd multiplier that mixes span hashes before the smallest are kept.
MIX = np.uint64(0x9E3779B97F4A7C15)

_powers: dict[int, np.ndarray] = {}


def points(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), np.uint32)


def powers(which: int, n: int, inverse: bool = False) -> np.ndarray:
    """B^0 .. B^(n-1), or of the inverse of B, modulo the prime."""
    key = 2 * which + inverse
    have = _powers.get(key)
    if have is None or len(have) < n:
        p = PRIMES[which]
        b = pow(BASES[which], -1, p) if inverse else BASES[which]
        out = np.ones(1, np.uint64)
        while len(out) < n:
            out = np.concatenate([out, out * np.uint64(pow(b, len(out), p)) % np.uint64(p)])
        _powers[key] = have = out
    return have[:n]


class Prefix:
    """Prefix array of code points: equality of spans and longest common extensions."""

    def __init__(self, c: np.ndarray, which: int = 0):
        p = np.uint64(PRIMES[which])
        self.which, self.n, self.p = which, len(c), p
        terms = (c.astype(np.uint64) + np.uint64(1)) * powers(which, len(c)) % p
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms) % p])

    def span(self, at: int, width: int) -> int:
        p = int(self.p)
        raw = (int(self.sums[at + width]) - int(self.sums[at])) % p
        return raw * int(powers(self.which, at + 1, True)[at]) % p


def prefixes(c: np.ndarray) -> list[Prefix]:
    return [Prefix(c, k) for k in range(len(PRIMES))]


def equal(a: list[Prefix], i: int, b: list[Prefix], j: int, width: int) -> bool:
    """Whether two spans are equal, under every prime for which arrays are given."""
    return all(x.span(i, width) == y.span(j, width) for x, y in zip(a, b, strict=True))


def extension(a: list[Prefix], i: int, b: list[Prefix], j: int) -> int:
    """Length of the longest common extension of position i of a and position j of b: by doubling, then halving."""
    most, low, step = min(a[0].n - i, b[0].n - j), 0, 1
    while low + step <= most and equal(a, i + low, b, j + low, step):
        low, step = low + step, 2 * step
    while step:
        if low + step <= most and equal(a, i + low, b, j + low, step):
            low += step
        step //= 2
    return low


def common_extension(x: np.ndarray, i: int, y: np.ndarray, j: int) -> int:
    """The same for code points of any length, block by block."""
    at = 0
    while True:
        p, q = x[i + at:i + at + BLOCK], y[j + at:j + at + BLOCK]
        got = extension(prefixes(p), 0, prefixes(q), 0)
        at += got
        if got < BLOCK:
            return at


def spans(c: np.ndarray) -> np.ndarray:
    """Mixed hashes of the spans of SPAN code points, in order (one of the whole text if it is shorter)."""
    if not len(c):
        return np.zeros(0, np.uint64)
    w, out, p = min(SPAN, len(c)), [], np.uint64(PRIMES[0])
    for at in range(0, len(c) - w + 1, BLOCK):
        part = c[at:at + BLOCK + w - 1]
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((part.astype(np.uint64) + np.uint64(1)) * powers(0, len(part)) % p) % p])
        n = len(part) - w + 1
        raw = (sums[w:] + p - sums[:n]) % p * powers(0, n, True) % p
        raw = (raw ^ (raw >> np.uint64(15))) * MIX
        out.append(raw ^ (raw >> np.uint64(32)))
    return np.concatenate(out)


def whole(c: np.ndarray) -> tuple[int, int]:
    """Hashes of the whole text under both primes, block by block."""
    got = [0, 0]
    for k, p in enumerate(PRIMES):
        for at in range(0, len(c), BLOCK):
            part = c[at:at + BLOCK].astype(np.uint64) + np.uint64(1)
            got[k] = (got[k] + int((part * powers(k, len(part)) % np.uint64(p)).sum()) * pow(BASES[k], at, p)) % p
    return got[0], got[1]


def smallest(h: np.ndarray) -> np.ndarray:
    """The SKETCH smallest different values, ascending."""
    return np.unique(h)[:SKETCH]


def shared(a: np.ndarray, b: np.ndarray) -> float:
    """Likeness of two sets of span hashes, each ascending and different."""
    return 2 * np.intersect1d(a, b, assume_unique=True).size / (len(a) + len(b)) if len(a) and len(b) else 0.0


def written(n: int, hashes: tuple[int, int], sketch: np.ndarray) -> str:
    return f"{n}.{hashes[0]:08x}{hashes[1]:08x}.{sketch.astype('>u8').tobytes().hex()}"


def fingerprint(text: str | None) -> str:
    c = points(text)
    return written(len(c), whole(c), smallest(spans(c)))


def _overlap(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) or not len(b):
        return 0.0
    both = np.intersect1d(a, b, assume_unique=True)
    # Below the sketch size a sketch is the whole set; above it the smallest of the union count.
    union = np.union1d(a, b)
    if max(len(a), len(b)) >= SKETCH:
        union = union[:SKETCH]
    j = np.count_nonzero(both <= union[-1]) / len(union)
    return 2 * j / (1 + j)


def likeness(a: str, b: str) -> float:
    """0 to 1; 1 for equal fingerprints."""
    if a == b:
        return 1.0
    x, y = (np.frombuffer(bytes.fromhex(f.rsplit(".", 1)[1]), ">u8").astype(np.uint64) for f in (a, b))
    return _overlap(x, y)


class _Doc:
    """One document with what its own and its neighbour's rows need of it."""

    def __init__(self, doc_id, text):
        self.doc_id, self.text = doc_id, text or ""
        self.c = points(self.text)
        self.spans = spans(self.c)
        self.set = np.unique(self.spans)
        self.print = written(len(self.c), whole(self.c), self.set[:SKETCH])
        self.prefixes = prefixes(self.c) if len(self.c) <= BLOCK else None

    def extension(self, i: int, other: _Doc) -> int:
        """How far the text from position i agrees with the beginning of the other."""
        if self.prefixes and other.prefixes:
            return extension(self.prefixes, i, other.prefixes, 0)
        return common_extension(self.c, i, other.c, 0)


def _row(a: _Doc, b: _Doc) -> tuple:
    n = len(a.c)
    half, cut = n // 2, n - n // 2
    edited = a.text[:cut] + b.text[:half]
    c = np.concatenate([a.c[:cut], b.c[:half]])
    if cut >= SPAN and min(half, len(b.c)) >= SPAN:
        # Spans of the parts are known; only those across the seam are new.
        took = len(c) - cut
        seam = spans(c[cut - SPAN + 1:cut + SPAN - 1])
        h = np.concatenate([a.spans[:cut - SPAN + 1], seam, b.spans[:took - SPAN + 1]])
    else:
        h = spans(c)
    h = np.unique(h)
    mark = written(len(c), whole(c), h[:SKETCH])
    return (a.doc_id, n, hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), a.print, mark,
            1.0 if mark == a.print else shared(a.set, h), 1.0 if a.print == b.print else shared(a.set, b.set),
            cut + min(a.extension(cut, b), len(c) - cut), a.extension(0, b))


FIELDS = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, prefix_edited long, prefix_next long"


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "string": pa.string(), "double": pa.float64()}
    names, types = zip(*(f.split() for f in FIELDS.split(", ")), strict=True)
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, k in zip(zip(*rows, strict=True), types, strict=True)], names=list(names))


def with_next(docs: DataFrame) -> DataFrame:
    """Documents in stretches of ascending (doc_id, h), h a hash of the text; a stretch also gets the first document of the one after it.

    Columns: stretch, ahead (1 for that further document), doc_id, h, text. Stretches start at
    pairs of a sample that occur in the table, so their first documents are known without a
    look at them.
    """
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("h"), "text")
    parts = parts_for(d, 16 << 20)
    rows, least = d.agg(F.count(F.lit(1)), F.min(F.struct(F.col("doc_id").isNotNull().alias("some"), F.coalesce("doc_id", F.lit(0)).alias("doc_id"), "h"))).first()
    # About ten pairs a partition; the first document of all is a start in any case.
    rate = min(1 << 62, int(2.0**63 * min(1.0, 20 * parts / max(rows, 1))))
    drawn = F.xxhash64(F.lit("stretch"), "doc_id", "h")
    few = d.where((drawn >= 0) & (drawn < rate) | F.lit(rate >= 1 << 62)).select("doc_id", "h").distinct()
    pairs = sorted(((r.doc_id is not None, r.doc_id or 0, r.h) for r in few.collect()))
    starts = sorted({*([tuple(least)] if rows else []), *pairs[::max(1, len(pairs) // (4 * parts))]})
    total = max(1, len(starts))

    @worker("fingerprints")
    def where(batches):
        for b in batches:
            out = []
            for i, h in zip(b["doc_id"].to_pylist(), b["h"].to_pylist(), strict=True):
                key = (i is not None, i or 0, h)
                s = bisect_right(starts, key) - 1
                out.append([s, (s - 1) % total] if key == starts[s] else [s])
            flat = [(x, int(k > 0)) for o in out for k, x in enumerate(o)]
            take = pa.array([k for k, o in enumerate(out) for _ in o], pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in flat], pa.int64()), pa.array([f[1] for f in flat], pa.int32()), *(b[c].take(take) for c in ("doc_id", "h", "text"))], names=["stretch", "ahead", "doc_id", "h", "text"])

    spread = d.mapInArrow(where, "stretch long, ahead int, doc_id long, h long, text string")
    return spread.repartition(parts, "stretch").sortWithinPartitions("stretch", "ahead", "doc_id", "h")


def neighbours(docs: DataFrame) -> DataFrame:
    """The rows of FIELDS: each document with its edited text and the next document."""
    small_batches(docs.sparkSession)

    @worker("fingerprints")
    def walk(batches):
        rows, last, stretch, done = [], None, None, False
        for b in batches:
            for s, ahead, doc_id, text in zip(*(b[c].to_pylist() for c in ("stretch", "ahead", "doc_id", "text")), strict=True):
                if s != stretch:
                    stretch, last, done = s, None, False
                if done or (ahead and last is None):
                    continue  # only the first document ahead counts
                doc = _Doc(doc_id, text)
                if last is not None:
                    rows.append(_row(last, doc))
                last, done = doc, bool(ahead)
            if rows:
                yield _batch(rows)
                rows = []

    return with_next(docs).mapInArrow(walk, FIELDS)


def query(docs: DataFrame) -> DataFrame:
    return neighbours(docs)
