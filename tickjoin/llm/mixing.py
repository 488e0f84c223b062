"""Mixing sources to target weights by subset-sum fitting of a word budget.

A source's target is its share, by weight, of `budget` times all words, at most `most` times
its own words; what is above is shared out again by weight. A target of at least the source's
words takes every document once; the rest of the target is a budget that documents are chosen
for: they are counted by exact length, lengths are first filled in proportion to their counts,
then largest first while they fit, and bounded-knapsack dynamic programming over the counts
that are left fits what remains; where a gap is left, the programme chooses anew with more
words of its own. Of each length the documents with the smallest seeded draws are taken.

Cases: null or word-less texts have size 0 and are never counted; null sources form one
source, last; targets of empty sources are 0; rows repeated with one doc_id are separate
rows, and which of those with one doc_id and size are taken is left open unless a row number
is given (how many are taken is fixed); an empty table gives an empty mix; further columns are
ignored. Reruns agree, as draws are seeded hashes of doc_id.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ranked, seeded, small_batches, staged, worker

#: Weights repeat over the sources in code point order, null last.
WEIGHTS = (5, 2, 1)
BUDGET = Fraction(3, 2)
MOST = 2
SEED = "mix"
#: Words of a budget that the dynamic programme covers in the end: the whole of smaller budgets, which it meets as nearly as any choice could.
DP_WORDS = 1 << 18


def targets(sizes: list[int], weights: list[int], budget: Fraction = BUDGET, most: int = MOST) -> list[Fraction]:
    """Water-filling: shares by weight, capped, the excess shared again until none is above its cap."""
    left, out = budget * sum(sizes), [Fraction(0)] * len(sizes)
    open_ = set(range(len(sizes)))
    while open_:
        w = sum(weights[i] for i in open_)
        over = {i for i in open_ if left * weights[i] > most * sizes[i] * w}
        if not over:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in over:
            out[i] = Fraction(most * sizes[i])
        left -= sum(out[i] for i in over)
        open_ -= over
    return out


def fit(lengths: np.ndarray, counts: np.ndarray, budget: int) -> np.ndarray:
    """How many documents of each length to take so that their words come as near below the budget as they can.

    Lengths are taken in proportion to their counts first and what is left is fitted by the
    dynamic programme. Where that leaves a gap, the programme chooses anew: all documents if
    the budget is at most DP_WORDS, so that no choice is nearer, else the last DP_WORDS words.
    """
    order = np.argsort(-lengths, kind="stable")
    size, have = [int(v) for v in lengths[order]], [int(v) for v in counts[order]]
    total = sum(s * c for s, c in zip(size, have, strict=True))
    budget = min(budget, total)
    out = np.zeros(len(lengths), np.int64)
    if total == 0 or budget <= 0:
        return out
    best, gap = None, budget + 1
    # Words filled in proportion, and words that are left to the programme at least.
    for kept, free in ((budget, min(DP_WORDS, 4 * max(size))), (max(0, budget - DP_WORDS), DP_WORDS)):
        take = [c * kept // total for c in have]
        left = budget - sum(s * t for s, t in zip(size, take, strict=True))
        for i, s in enumerate(size):
            if s and left > free:
                n = min(have[i] - take[i], (left - free) // s)
                take[i] += n
                left -= n * s
        left = _filled(size, have, take, left)
        if left < gap:
            best, gap = take, left
        if gap == 0:
            break
    out[order] = best
    return out


def _filled(size: list[int], have: list[int], take: list[int], left: int) -> int:
    """Bounded-knapsack dynamic programming over the documents not taken yet: `take` grows by the best sum; returns the gap."""
    reach, mask = 1, (1 << (left + 1)) - 1
    first = np.full(left + 1, -1, np.int64)  # the item by which a sum was first reached
    items: list[tuple[int, int]] = []
    for i, s in enumerate(size):
        n, chunk = min(have[i] - take[i], left // s if s else 0), 1
        while n > 0 and not reach >> left & 1:
            chunk = min(chunk, n)
            new = ((reach << (s * chunk)) & mask) & ~reach
            if new:
                raw = np.frombuffer(new.to_bytes(left // 8 + 1, "little"), np.uint8)
                first[np.flatnonzero(np.unpackbits(raw, bitorder="little")[: left + 1])] = len(items)
                reach |= new
            items.append((i, chunk))
            n -= chunk
            chunk *= 2
    at = top = reach.bit_length() - 1
    while at > 0:
        i, n = items[first[at]]
        take[i] += n
        at -= n * size[i]
    return left - top


def sizes_of(docs: DataFrame, row: str | None = None) -> DataFrame:
    """doc_id, source, size, draw and the long column `row` if named, written once, as several passes need them."""
    more = [row] if row else []
    small_batches(docs.sparkSession)

    @worker("mixing")
    def count(batches):
        for b in batches:
            n = [0 if t is None else len(t.encode().split()) for t in b["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["source"], b["draw"], pa.array(n, pa.int64()), *(b[c] for c in more)], names=["doc_id", "source", "draw", "size", *more])

    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), seeded(SEED, "doc_id").alias("draw"), "text", *more)
    return staged(d.mapInArrow(count, ", ".join(["doc_id long, source string, draw string, size long", *(f"{c} long" for c in more)])), "mix")


def plan(sized: DataFrame, budget: Fraction = BUDGET, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """source, source_size, target, whole: one row per source (sources are few: names of corpora)."""
    spark = sized.sparkSession
    rows = sized.groupBy("source").agg(F.sum("size").alias("s")).collect()
    rows = sorted(rows, key=lambda r: (r.source is None, r.source or ""))
    got = targets([r.s for r in rows], [weights[i % len(weights)] for i in range(len(rows))], budget, most)
    out = [(r.source, r.s, float(t), int(t // r.s) if r.s else 0, round(t - (t // r.s if r.s else 0) * r.s)) for r, t in zip(rows, got, strict=True)]
    return spark.createDataFrame(out, "source string, source_size long, target double, whole long, rest long")


def mix(docs: DataFrame, budget: Fraction = BUDGET, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, row: str | None = None) -> DataFrame:
    """doc_id, source, size, source_size, target, copies of every row (copies 0 to `most`), and its `row` if named."""
    more = [row] if row else []
    sized = sizes_of(docs, row)
    by_source = plan(sized, budget, weights, most)
    lengths = sized.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n"))

    def solve(t: pa.Table) -> pa.Table:
        size, n = t["size"].to_numpy(), t["n"].to_numpy()
        order = np.argsort(size, kind="stable")
        take = np.zeros(len(size), np.int64)
        take[order] = fit(size[order], n[order], t["rest"][0].as_py())
        return pa.table({"s": t["source"], "z": t["size"], "extra": pa.array(take), "whole": t["whole"], "source_size": t["source_size"], "target": t["target"]})

    # One row per source and length: counts, not documents, are gathered by source.
    chosen = (
        lengths.join(F.broadcast(by_source.withColumnRenamed("source", "_s")), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
        .groupBy("source").applyInArrow(solve, "s string, z long, extra long, whole long, source_size long, target double")
    )
    numbered = ranked(sized, ["source", "size"], "draw", ["doc_id", *more], "at", "of", 256)
    j = numbered.join(chosen, F.col("source").eqNullSafe(F.col("s")) & (F.col("size") == F.col("z")), "left")
    copies = F.when(F.col("size") == 0, 0).otherwise(F.col("whole") + (F.col("at") < F.col("extra")).cast("long"))
    return j.select("doc_id", "source", "size", "source_size", "target", copies.alias("copies"), *more)


def query(docs: DataFrame) -> DataFrame:
    return mix(docs).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies")
