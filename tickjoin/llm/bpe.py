"""Byte-level BPE encoding and decoding by recursive DuckDB queries inside each task.

The rank file gives token bytes in merge order. The merge table holds every split of a token
into two tokens. A piece (one match of the pattern) that is a token itself is that token;
else its bytes become rows (piece, position, token, next token, rank of that pair) and a
recursive query contracts each piece's leftmost pair of least rank until no pair of any
piece is in the table; the rows of a finished piece, in the order of their positions, are its
ids. A worker remembers the space-delimited chunks of text it has seen, within a bound, so a
word is contracted once for many occurrences. Documents are decoded by an ordered aggregation
over (document, position, token) rows joined with the tokens' bytes.

Pieces of more than LONG bytes take a second form of the query, which contracts in one step
all of a piece's occurrences of its least rank, leftmost first, where no pair with the merged
token can have a lower rank (else the first occurrence only). It needs a step for each rank
that a piece uses, not for each merge, but five times the time on short pieces (0.25 and
1.3 seconds for 40 000 pieces of 9.7 bytes).

Cases: null or empty texts have no ids and decode to no bytes; rows are independent, so
repeated rows, ties and tables of any size need no more; a text is encoded whole, a text of
over DECODE_ROWS tokens is decoded in stretches; other columns are ignored.
"""

from __future__ import annotations

import base64
import gc
import hashlib
import re
from itertools import chain

import numpy as np
from tickjoin import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import grouped, on_leave, small_batches, worker

RANKS = "byte_bpe_multi_50k.tiktoken"
#: Positions of the first form fit one byte.
LONG = 250
#: Chunks a worker remembers (beyond it the memory starts anew) and bytes of text that are encoded together:
#: some 400 MB a worker, or 250 MB at a tenth more time where a pipeline's earlier stages have filled the executor.
AMPLE, LEAN = (800_000, 6 << 20), (200_000, 3 << 19)
#: Pieces of one recursive query, token rows that are decoded together.
PIECES, DECODE_ROWS = 20_000, 200_000

_workers: dict = {}
_TWO_SPACES = re.compile(r"\s\s").search

CONTRACT = """
WITH RECURSIVE s(word, pos, tok, next_pos, next_tok, pair, done) AS (
  SELECT b.word, b.pos, b.tok, b.next_pos, b.next_tok, m.merged::BIGINT * 65536 + b.pos::BIGINT * 256 + b.next_pos, false
  FROM begin_rows b LEFT JOIN merges m ON m.l = b.tok AND m.r = b.next_tok
  UNION ALL
  SELECT x.word, x.pos, x.tok, x.next_pos, x.next_tok, CASE WHEN x.fresh IS NULL THEN x.pair ELSE m.merged::BIGINT * 65536 + x.pos::BIGINT * 256 + x.next_pos END, x.done
  FROM (
    SELECT s.word, s.pos, s.pair, g.word IS NULL AS done,
      CASE WHEN s.pos = g.spot THEN g.merged ELSE s.tok END AS tok,
      CASE WHEN s.pos = g.spot THEN g.next_pos ELSE s.next_pos END AS next_pos,
      CASE WHEN s.pos = g.spot THEN g.next_tok WHEN s.next_pos = g.spot THEN g.merged ELSE s.next_tok END AS next_tok,
      CASE WHEN s.pos = g.spot OR s.next_pos = g.spot THEN 1 END AS fresh
    FROM s LEFT JOIN (
      SELECT b.word, (b.least // 65536)::INTEGER AS merged, (b.least // 256 % 256)::UTINYINT AS spot, q.pos AS gone, q.next_pos, q.next_tok
      FROM (SELECT word, min(pair) AS least FROM s GROUP BY word HAVING min(pair) IS NOT NULL) b
      JOIN s q ON q.word = b.word AND q.pos = (b.least % 256)::UTINYINT
    ) g ON g.word = s.word
    WHERE s.pos IS DISTINCT FROM g.gone AND NOT s.done
  ) x LEFT JOIN merges m ON m.l = CASE WHEN x.fresh = 1 THEN x.tok END AND m.r = x.next_tok
)
SELECT word, tok FROM s WHERE done ORDER BY word, pos
"""
CONTRACT_MANY = """
WITH RECURSIVE s(word, pos, tok, next_tok, pair, done) AS (
  SELECT b.word, b.pos, b.tok, b.next_tok, m.merged, false FROM begin_rows b LEFT JOIN merges m ON m.l = b.tok AND m.r = b.next_tok
  UNION ALL
  SELECT x.word, x.pos, x.tok, x.next_tok, CASE WHEN x.fresh THEN m.merged ELSE x.pair END, x.least IS NULL
  FROM (
    SELECT word, pos, least, pair, take OR coalesce(take_next, false) AS fresh, CASE WHEN take THEN least ELSE tok END AS tok,
      CASE WHEN CASE WHEN take THEN take_after ELSE take_next END THEN least WHEN take THEN tok_after ELSE next_tok END AS next_tok
    FROM (
      SELECT *, lag(take) OVER w AS gone, lead(take) OVER w AS take_next, lead(take, 2) OVER w AS take_after, lead(next_tok) OVER w AS tok_after
      FROM (
        SELECT r.*, r.hit AND CASE WHEN o.tok IS NULL THEN row_number() OVER (PARTITION BY word, run, hit ORDER BY pos) % 2 = 1 ELSE r.pos = r.first_hit END AS take
        FROM (
          SELECT *, sum(CASE WHEN hit THEN 0 ELSE 1 END) OVER (PARTITION BY word ORDER BY pos) AS run, min(CASE WHEN hit THEN pos END) OVER (PARTITION BY word) AS first_hit
          FROM (SELECT *, coalesce(pair = least, false) AS hit FROM (SELECT *, min(pair) OVER (PARTITION BY word) AS least FROM s WHERE NOT done))
        ) r LEFT JOIN singly o ON o.tok = r.least
      ) WINDOW w AS (PARTITION BY word ORDER BY pos)
    ) WHERE gone IS DISTINCT FROM true
  ) x LEFT JOIN merges m ON x.fresh AND m.l = x.tok AND m.r = x.next_tok
)
SELECT word, tok FROM s WHERE done ORDER BY word, pos
"""
DECODE = "SELECT d.doc, array_to_string(list(t.raw ORDER BY d.pos), '') FROM token_rows d JOIN tokens t ON t.tok = d.tok GROUP BY d.doc ORDER BY d.doc"


class Coder:
    def __init__(self, path: str):
        import duckdb

        self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
        self.single = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        self.find = regex.compile(_tokenizer_assets.PATTERN).findall
        splits = [(self.ranks[t[:i]], self.ranks[t[i:]], r) for t, r in self.ranks.items() for i in range(1, len(t)) if t[:i] in self.ranks and t[i:] in self.ranks]
        merges = pa.table(dict(zip(("l", "r", "merged"), (pa.array(c, pa.int32()) for c in zip(*splits, strict=True)), strict=True)))
        # A byte as the character of its number: any bytes make a string.
        tokens = pa.table({"tok": pa.array(self.ranks.values(), pa.int32()), "raw": [t.decode("latin-1") for t in self.ranks]})
        self.db = duckdb.connect(":memory:", config={"threads": 1, "memory_limit": "300MB", "temp_directory": ""})
        self.db.execute("SET preserve_insertion_order = false")
        self.db.register("m", merges).execute("CREATE TABLE merges AS SELECT * FROM m")
        self.db.register("t", tokens).execute("CREATE TABLE tokens AS SELECT * FROM t")
        # Tokens that are a part of a token of lower rank: a merge that makes one may call for another at once.
        self.db.execute("CREATE TABLE singly AS SELECT tok FROM (SELECT l AS tok, merged FROM merges UNION ALL SELECT r, merged FROM merges) GROUP BY tok HAVING min(merged) < tok")
        self.db.unregister("m").unregister("t")
        self.chunks: dict[str, bytes] = {}
        self.most = AMPLE[0]

    def contract(self, words: list[bytes], many: bool = False) -> list[bytes]:
        """Ids of pieces, all by the first form of the query or all by the second."""
        n = np.array([len(w) for w in words])
        tok = self.single[np.frombuffer(b"".join(words), np.uint8)]
        first = np.cumsum(n) - n
        pos = np.arange(len(tok)) - np.repeat(first, n)
        last = np.zeros(len(tok), bool)
        last[first + n - 1] = True
        place = pos.astype(np.int64) if many else pos.astype(np.uint8)
        rows = pa.table({
            "word": np.repeat(np.arange(len(words), dtype=np.int32), n), "pos": place, "tok": tok, "next_pos": pa.array(place + place.dtype.type(1), mask=last),
            "next_tok": pa.array(np.append(tok[1:], 0).astype(np.int32), mask=last)})
        if many:  # a long piece's rows are all in memory, some 250 bytes for each of its bytes
            self.db.execute(f"SET memory_limit = '{300 + len(tok) // 4000}MB'")
        self.db.register("begin_rows", rows)
        got = self.db.execute(CONTRACT_MANY if many else CONTRACT).fetchnumpy()
        self.db.unregister("begin_rows")
        ids, cut = got["tok"].astype("<u4").tobytes(), (4 * np.searchsorted(got["word"], np.arange(len(words) + 1))).tolist()
        return [ids[a:z] for a, z in zip(cut, cut[1:], strict=False)]

    def pieces(self, new: set[str]) -> dict[str, bytes]:
        """Ids of each piece that is no chunk already known."""
        out, short, long = {}, [], []
        for p in new:
            raw = p.encode()
            if (r := self.ranks.get(raw)) is not None:
                out[p] = r.to_bytes(4, "little")
            else:
                (short if len(raw) <= LONG else long).append((p, raw))
        for many, part in [*((False, short[at:at + PIECES]) for at in range(0, len(short), PIECES)), *((True, [w]) for w in long)]:
            out.update(zip((p for p, _ in part), self.contract([raw for _, raw in part], many), strict=True))
        return out

    def learn(self, new: set[str], whole: set[str]) -> None:
        """Chunks are cut by the pattern; pieces of texts that were cut as a whole are as they are."""
        known = self.chunks
        cut = {c: self.find(c) for c in new}
        cut.update((p, [p]) for p in whole)
        ids = self.pieces(set(chain.from_iterable(cut.values())).difference(known))
        get = lambda p: ids.get(p) or known[p]
        known.update([(c, get(ps[0]) if len(ps) == 1 else b"".join(map(get, ps))) for c, ps in cut.items()])

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Packed ids (32-bit, little-endian) of each text.

        A space between two characters that are no white space always begins a new piece, so
        a text without other white space is encoded chunk by chunk, each with the space before
        it; any other text is cut by the pattern as a whole.
        """
        if len(self.chunks) > self.most:
            self.chunks.clear()
        split, whole = [], set()
        for t in texts:
            if not t:
                split.append([])
            elif t[0].isspace() or t[-1].isspace() or "\0" in t or _TWO_SPACES(t):
                split.append(self.find(t))
                whole.update(split[-1])
            else:
                split.append(t.replace(" ", "\0 ").split("\0"))
        new = set().union(*split).difference(self.chunks)
        whole &= new
        self.learn(new - whole, whole)
        return [b"".join(map(self.chunks.__getitem__, ps)) for ps in split]

    def decode(self, ids: list[bytes]) -> list[bytes]:
        """Bytes of packed ids: tokens joined in the order of their positions, DECODE_ROWS rows at a time."""
        n = np.array([len(i) // 4 for i in ids], np.int64)
        tok = np.frombuffer(b"".join(ids), "<u4").astype(np.int32)
        doc = np.repeat(np.arange(len(ids), dtype=np.int32), n)
        out: list[list[bytes]] = [[] for _ in ids]
        for at in range(0, len(tok), DECODE_ROWS):
            part = slice(at, at + DECODE_ROWS)
            self.db.register("token_rows", pa.table({"doc": doc[part], "pos": np.arange(len(tok[part]), dtype=np.int32), "tok": tok[part]}))
            for k, raw in self.db.execute(DECODE).fetchall():
                out[k].append(raw.encode("latin-1"))
            self.db.unregister("token_rows")
        return [b"".join(parts) for parts in out]


def coder(path: str) -> Coder:
    if path not in _workers:
        _workers[path] = Coder(path)
    return _workers[path]


@on_leave("bpe")
def forget() -> None:
    """Close the workers' databases and drop their memory of chunks."""
    for c in _workers.values():
        c.db.close()
    _workers.clear()


def encode(docs: DataFrame, path: str | None = None, memory: tuple[int, int] = AMPLE) -> DataFrame:
    """doc_id, n_tokens, ids (packed 32-bit little-endian) and the decoded bytes of every row."""
    return _coded(docs, path, False, memory)


def _coded(docs: DataFrame, path: str | None, digests: bool, memory: tuple[int, int]) -> DataFrame:
    small_batches(docs.sparkSession)
    path = path or _tokenizer_assets.path(RANKS)
    sha = lambda raw: hashlib.sha256(raw).hexdigest()
    names = ["doc_id", "n_tokens", *(("ids_sha256", "decoded_sha256") if digests else ("ids", "decoded"))]
    kind, arrow = ("string", pa.string()) if digests else ("binary", pa.binary())

    @worker("bpe")
    def task(batches):
        c = coder(path)
        c.most, size = memory
        for t in grouped(batches, size):
            # Nothing here makes reference cycles, and collecting among a million words costs much.
            gc.disable()
            try:
                got = c.encode(t["text"].to_pylist())
                raw = c.decode(got)
            finally:
                gc.enable()
            out = [(sha(i), sha(r)) if digests else (i, r) for i, r in zip(got, raw, strict=True)]
            cols = [t["doc_id"].combine_chunks(), pa.array([len(i) // 4 for i in got], pa.int64()), pa.array([o[0] for o in out], arrow), pa.array([o[1] for o in out], arrow)]
            yield from pa.Table.from_arrays(cols, names=names).to_batches(max_chunksize=512)

    id_type = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(task, f"{names[0]} {id_type}, n_tokens long, {names[2]} {kind}, {names[3]} {kind}")


def query(docs: DataFrame, memory: tuple[int, int] = AMPLE) -> DataFrame:
    """doc_id, n_tokens and the digests of ids and of decoded bytes of every row."""
    return _coded(docs, None, True, memory)
