"""Token-id files: every document's ids as one Zstandard frame under a shared dictionary.

Layout of a file (all numbers little-endian): magic, then the dictionary's SHA-256, then the
frames, then the index (per document: doc_id as a signed 64-bit integer, a byte that is 1
where doc_id is null, ids before the document within the file, ids of it, offset and length
of its frame), then the index's offset, the number of documents and the magic again. A frame
holds the ids in 2 bytes each where the vocabulary allows, else 4. The dictionary stands once
in the folder under its hash. One document is read by its index entry and one ranged read.

Documents lie in ascending doc_id order over the files (null first); rows with one doc_id, or
none, in the order of a hash of their texts, over as many files as they need. Cases: null or empty texts have the end id only; an empty
table gives no file and no rows; further columns are ignored. A task that is run again writes
under a new name, and only the names that finished tasks report are read.

Encoding: white space of the ASCII kind always ends a token of this vocabulary and the
normaliser looks at neither side of it, so a text's ids are those of its words in order. A
worker encodes each different word once by the tokenizers library, as it is written: a word of
plain letters, with or without marks after it, by the library's model alone (only these are
lowered here, as nothing composes with them and no added token is made of letters), any other
by the whole tokenizer, which finds added tokens by case and composes before it lowers.
"""

from __future__ import annotations

import hashlib
import re
import struct
import sys
import uuid
import zlib
from array import array

import numpy as np
from tickjoin import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import filesystem, grouped, on_leave, parts_for, small_batches, work_dir, worker

VOCABULARY = "word_bpe_49k.json"
END = 1
MAGIC = b"TIDS0001"
DICT_BYTES = 64 << 10
#: Documents, by smallest seeded draw, and the most bytes of ids of each that train the dictionary.
DICT_SAMPLE, DICT_SAMPLE_BYTES = 512, 32 << 10
#: Words that a worker remembers; beyond it the memory starts anew.
CACHE_WORDS = 1_000_000
#: Bytes of text whose words are numbered together.
AT_ONCE = 4 << 20
#: Letters whose lower case and composed form need no context, and marks that may follow them.
PLAIN = "abcdefghijklmnopqrstuvwxyzßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ"
_PLAIN = r"^(?P<letters>[A-Za-zß-öø-ÿÀ-ÖØ-Þ]+)(?P<marks>[.,;:!?]*)$"
MOST_TAILS = 10_000
_SPACE = re.compile(r"[\x20\x09-\x0D]").search
ENTRY = np.dtype([("doc_id", "<i8"), ("null", "u1"), ("start", "<u8"), ("n", "<u4"), ("offset", "<u8"), ("length", "<u4")])

_workers: dict = {}


class Encoder:
    """Ids of texts as packed bytes, words looked up in a bounded memory."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        # The file's integers are packed by the machine's own, so its order of bytes must be the file's.
        if sys.byteorder != "little":
            raise RuntimeError("token-id files are written on little-endian machines")
        self.code = next(c for c in "HIL" if array(c).itemsize == self.dtype.itemsize)
        self.tails = {"": b""}
        self.end = np.array([END], self.dtype).tobytes()
        self.known: dict[str, bytes] = {}
        # Letters as the byte-level step of the pre-tokenizer writes them, asked of the library.
        level = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.letters = {ord(c): level.pre_tokenize_str(c)[0][0] for c in PLAIN}

    def learn(self, plain: list[str], other: list[str]) -> None:
        """Ids of lowered runs of letters, by the model, and of whole words, by the tokenizer."""
        known, tokenize, code = self.known, self.tokenizer.model.tokenize, self.code
        for w, s in zip(plain, "\n".join(plain).translate(self.letters).split("\n") if plain else (), strict=True):
            known[w] = array(code, [t.id for t in tokenize(s)]).tobytes()
        for at in range(0, len(other), 4096):
            part = other[at:at + 4096]
            for w, e in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                known[w] = array(code, e.ids).tobytes()

    def _items(self, words: pa.Array) -> tuple[list[bytes], np.ndarray]:
        """Packed ids, and two numbers of them for each word: of its letters in lower case and of the marks after them (or of the word, and of nothing)."""
        cut = pc.extract_regex(words, _PLAIN)
        marks = pc.if_else(cut.is_valid(), cut.field(1), "").dictionary_encode()
        names = marks.dictionary.to_pylist()
        for m in names:
            if m not in self.tails and len(self.tails) < MOST_TAILS:
                self.tails[m] = array(self.code, self.tokenizer.encode(m, add_special_tokens=False).ids).tobytes()
        plain = pc.and_(cut.is_valid(), pa.array(np.array([m in self.tails for m in names], bool)[marks.indices.to_numpy()]))
        keys = pc.if_else(plain, pc.utf8_lower(cut.field(0)), words).dictionary_encode()
        at, good = keys.indices.to_numpy(), plain.to_numpy(zero_copy_only=False)
        letters = np.zeros(len(keys.dictionary), bool)
        letters[at[good]] = True
        known, wanted = self.known, keys.dictionary.to_pylist()
        new = [i for i, w in enumerate(wanted) if w not in known]
        self.learn([wanted[i] for i in new if letters[i]], [wanted[i] for i in new if not letters[i]])
        ids = [known[w] for w in wanted] + [self.tails.get(m, b"") for m in names] + [b""]
        after = np.where(good, len(wanted) + marks.indices.to_numpy(), len(ids) - 1)
        return ids, np.stack([at, after], 1)

    def _gathered(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, without end ids, and where each text's begin (and the last ends).

        Arrow numbers the different words; Python sees each different run of letters once.
        """
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        lists = pc.ascii_split_whitespace(texts)
        words = lists.flatten().dictionary_encode()
        ids, items = self._items(words.dictionary)
        n = np.fromiter(map(len, ids), np.int64, len(ids)) // self.dtype.itemsize
        at, flat, item = np.cumsum(n) - n, np.frombuffer(b"".join(ids), self.dtype), items[words.indices.to_numpy()].reshape(-1)
        n = n[item]
        ends = np.append(0, np.cumsum(n))
        out = flat[np.repeat(at[item] - ends[:-1], n) + np.arange(ends[-1])]
        return out, ends[2 * (np.asarray(lists.offsets) - lists.offsets[0].as_py())]

    def encode(self, texts: pa.Array | list[str | None]) -> list[bytes]:
        """Packed ids of each text with the end id."""
        texts = pa.array(texts, pa.large_string()) if isinstance(texts, list) else texts
        out, size = [], np.asarray(pc.binary_length(texts.fill_null("")))
        at = 0
        while at < len(texts):
            if size[at] > AT_ONCE:  # a long text goes by stretches that end at white space
                parts = self._gathered(pa.array(_stretches(texts[at].as_py()), pa.large_string()))[0]
                out.append(parts.tobytes() + self.end)
                at += 1
                continue
            z = at + max(1, int(np.searchsorted(np.cumsum(size[at:]), AT_ONCE, "right")))
            ids, begin = self._gathered(texts[at:z].fill_null(""))
            out += [ids[a:b].tobytes() + self.end for a, b in zip(begin, begin[1:], strict=False)]
            at = z
        return out


def _stretches(text: str) -> list[str]:
    """A text cut at ASCII white space into parts of about AT_ONCE / 4 characters."""
    out, at = [], 0
    while at < len(text):
        m = _SPACE(text, at + AT_ONCE // 4)
        out.append(text[at:m.start() if m else len(text)])
        at = m.end() if m else len(text)
    return out


def encoder(path: str) -> Encoder:
    if path not in _workers:
        _workers[path] = Encoder(path)
    return _workers[path]


@on_leave("tokens")
def forget() -> None:
    _workers.clear()


def train(docs: DataFrame, path: str) -> bytes:
    """The shared dictionary, trained on the ids of a bounded sample; empty where too little is there."""

    @worker("tokens")
    def ids(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([x[:DICT_SAMPLE_BYTES] for x in encoder(path).encode(b["text"])], pa.binary())], names=["ids"])

    picked = docs.select("doc_id", F.xxhash64(F.lit("dict"), "doc_id").alias("draw")).orderBy("draw", "doc_id").limit(DICT_SAMPLE)
    limit = picked.agg(F.max("draw")).first()[0]
    if limit is None:
        return b""
    sample = docs.where(F.xxhash64(F.lit("dict"), "doc_id") <= limit).select(F.substring("text", 1, DICT_SAMPLE_BYTES).alias("text")).limit(2 * DICT_SAMPLE)
    got = [r.ids for r in sample.mapInArrow(ids, "ids binary").collect()]
    try:
        return zstandard.train_dictionary(DICT_BYTES, sorted(got)).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b""


class Writer:
    """One file: frames as they come, then the index."""

    def __init__(self, store, path: str, dictionary: bytes, dtype: np.dtype):
        self.out, self.path, self.entries, self.ids = store.open_output_stream(path), path, [], 0
        self.dtype, self.at = dtype, 0
        self.coder = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(dictionary)) if dictionary else zstandard.ZstdCompressor(level=3)
        self._put(MAGIC + hashlib.sha256(dictionary).digest() + struct.pack("<B", dtype.itemsize))

    def _put(self, raw: bytes) -> None:
        self.out.write(raw)
        self.at += len(raw)

    def add(self, doc_id: int | None, ids: bytes) -> None:
        frame, n = self.coder.compress(ids), len(ids) // self.dtype.itemsize
        self.entries.append((doc_id or 0, doc_id is None, self.ids, n, self.at, len(frame)))
        self.ids += n
        self._put(frame)

    def close(self) -> None:
        at = self.at
        self._put(np.array(self.entries, ENTRY).tobytes())
        self._put(struct.pack("<QQ", at, len(self.entries)) + MAGIC)
        self.out.close()


class Reader:
    """Random access to one file."""

    def __init__(self, store, path: str, dictionary: bytes):
        self.file = store.open_input_file(path)
        head, tail = self.file.read_at(len(MAGIC) + 33, 0), self.file.read_at(24, self.file.size() - 24)
        if head[:8] != MAGIC or tail[16:] != MAGIC:
            raise ValueError(f"{path} is not a token-id file")
        if head[8:40] != hashlib.sha256(dictionary).digest():
            raise ValueError(f"{path} was written with another dictionary")
        self.dtype = np.dtype(f"<u{head[40]}")
        at, n = struct.unpack("<QQ", tail[:16])
        self.index = np.frombuffer(self.file.read_at(n * ENTRY.itemsize, at), ENTRY)
        self.coder = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary)) if dictionary else zstandard.ZstdDecompressor()

    def ids(self, i: int) -> np.ndarray:
        e = self.index[i]
        got = np.frombuffer(self.coder.decompress(self.file.read_at(int(e["length"]), int(e["offset"]))), self.dtype)
        if len(got) != e["n"]:
            raise ValueError("a frame's length is not the index's")
        return got

    def find(self, doc_id: int) -> list[np.ndarray]:
        """Ids of the documents with this id (of sorted entries, by binary search)."""
        n = int(self.index["null"].sum())
        keys = self.index["doc_id"][n:]
        return [self.ids(n + i) for i in range(np.searchsorted(keys, doc_id), np.searchsorted(keys, doc_id, "right"))]


def write(docs: DataFrame, folder: str, path: str | None = None) -> list[tuple]:
    """Files of all documents under folder, in ascending order: (file, first doc_id, ids, documents)."""
    path = path or _tokenizer_assets.path(VOCABULARY)
    small_batches(docs.sparkSession)
    dictionary = train(docs, path)
    store, root = filesystem(folder)
    store.create_dir(root, recursive=True)
    with store.open_output_stream(f"{root}/{hashlib.sha256(dictionary).hexdigest()}.dict") as f:
        f.write(dictionary)

    @worker("tokens")
    def task(batches):
        store, root = filesystem(folder)
        name, out, first, h = f"{root}/{uuid.uuid4().hex}.tids", None, None, None
        e = encoder(path)
        for b in grouped(batches, AT_ONCE):
            for doc_id, ids in zip(b["doc_id"].to_pylist(), e.encode(b["text"].combine_chunks()), strict=True):
                if out is None:
                    out, first, h = Writer(store, name, dictionary, e.dtype), doc_id, b["h"][0].as_py()
                out.add(doc_id, ids)
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pydict({"file": pa.array([name]), "first": pa.array([first], pa.int64()), "h": pa.array([h], pa.int64()), "ids": pa.array([out.ids], pa.int64()), "docs": pa.array([len(out.entries)], pa.int64())})

    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("h"), "text")
    ordered = d.repartitionByRange(parts_for(d), "doc_id", "h").sortWithinPartitions("doc_id", "h")
    files = ordered.mapInArrow(task, "file string, first long, h long, ids long, docs long").collect()
    return [(r.file, r.first, r.ids, r.docs) for r in sorted(files, key=lambda r: (r.first is not None, r.first or 0, r.h))]


def load(spark, folder: str, files: list[tuple]) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, ids of every document, read from the files."""
    base, todo = 0, []
    for file, _, ids, docs in files:
        todo.append((file, base, docs))
        base += ids

    @worker("tokens")
    def task(batches):
        store, root = filesystem(folder)
        dictionary = None
        for b in batches:
            for file, base, docs in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if dictionary is None:
                    with store.open_input_file(file) as f:
                        name = f.read_at(32, 8).hex()
                    with store.open_input_stream(f"{root}/{name}.dict") as f:
                        dictionary = f.read()
                r = Reader(store, file, dictionary)
                if len(r.index) != docs:
                    raise ValueError(f"{file}: {len(r.index)} documents, {docs} were written")
                for at in range(0, len(r.index), 256):
                    part = r.index[at:at + 256]
                    ids = [r.ids(i) for i in range(at, at + len(part))]
                    crc = [zlib.crc32(x.astype("<u4").tobytes()) for x in ids]
                    yield pa.RecordBatch.from_arrays([
                        pa.array(part["doc_id"].astype(np.int64), mask=part["null"].astype(bool)), pa.array(part["start"].astype(np.int64) + base), pa.array(part["n"].astype(np.int64)),
                        pa.array(crc, pa.int64()), pa.array([x.astype("<u4").tobytes() for x in ids], pa.binary())], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    schema = T.StructType([T.StructField("file", T.StringType()), T.StructField("base", T.LongType()), T.StructField("docs", T.LongType())])
    spread = spark.createDataFrame(todo, schema).repartition(max(1, len(todo)))
    return spread.mapInArrow(task, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def query(docs: DataFrame) -> DataFrame:
    spark = docs.sparkSession
    folder = work_dir(spark, "tokens")
    return load(spark, folder, write(docs, folder)).drop("ids")
