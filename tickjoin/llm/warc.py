"""Zstandard web archives: write, and read one frame per record.

A file starts with a skippable frame that holds the dictionary, then has one Zstandard frame
per record, each a whole WARC/1.1 record. The reader loads the dictionary from the leading
frame, decodes frame by frame and checks the version line, the block length, the digest of
stored payloads and the closing empty lines.

Of pages with equal payloads of at least MIN_PAYLOAD bytes the one with the smallest page_id
is stored (`response`), the others become `revisit` records without a block that name it.

Cases: null html is an empty payload; payloads below the bound are always stored; rows that
repeat the smallest page_id of a payload are all stored; a null page_id is written as `null`
and comes after all numbers when the smallest is sought (a payload seen only on null ids is
always stored); null or odd urls are percent-encoded into the header; an empty table gives an
archive-less, empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import filesystem, small_batches, work_dir, worker

MIN_PAYLOAD = 100
DATE = "2024-01-01T00:00:00Z"
#: Fixed values of the format: a skippable frame's magic number and a data frame's.
SKIPPABLE, FRAME = 0x184D2A5D, 0xFD2FB528
DICT_BYTES = 32 << 10
#: Pages, by smallest seeded draw, whose html trains the dictionary.
DICT_SAMPLE = 256
DICT_SAMPLE_BYTES = 64 << 10
#: A payload that many pages share is looked up under this many keys.
SALTS = 32


class BadArchive(ValueError):
    """A frame, header or length is not as the format asks."""


def record(page_id, url, payload: bytes, size: int, digest: str, refers_to) -> bytes:
    """One record; revisits carry no block, their payload's size stands in a header."""
    kind = "response" if refers_to is None else "revisit"
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'null' if page_id is None else page_id}>", f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {quote(url or '', safe=':/?#[]@!$&()*+,;=%~')}", f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {size}",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
        payload = b""
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(payload)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + payload + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one decoded record."""
    head, gap, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not gap or lines[0] != "WARC/1.1":
        raise BadArchive("no version line or no end of the headers")
    headers = {}
    for line in lines[1:]:
        name, colon, value = line.partition(": ")
        if not colon:
            raise BadArchive(f"header without a value: {line[:80]}")
        headers[name] = value
    try:
        n = int(headers["Content-Length"])
        kind, full, digest = headers["WARC-Type"], int(headers["X-Payload-Length"]), headers["WARC-Payload-Digest"]
        headers["WARC-Record-ID"], headers["WARC-Refers-To" if kind == "revisit" else "WARC-Type"]
    except (KeyError, ValueError) as e:
        raise BadArchive(f"missing or bad header: {e}") from None
    block = rest[:n]
    if len(block) != n or rest[n:] != b"\r\n\r\n":
        raise BadArchive("the block is not as long as its header says")
    if kind == "response" and (n != full or digest != "sha256:" + hashlib.sha256(block).hexdigest()):
        raise BadArchive("the payload is not the one the headers describe")
    return headers, block


def leading(dictionary: bytes) -> bytes:
    return struct.pack("<II", SKIPPABLE, len(dictionary)) + dictionary


def frames(source) -> Iterator[bytes]:
    """Decoded frames of an open archive, in order, with the dictionary of its leading frame."""
    head = source.read(8)
    if len(head) != 8 or struct.unpack("<I", head[:4])[0] != SKIPPABLE:
        raise BadArchive("no leading dictionary frame")
    n = struct.unpack("<I", head[4:])[0]
    dictionary = source.read(n)
    if len(dictionary) != n:
        raise BadArchive("the dictionary is cut off")
    shared = zstandard.ZstdCompressionDict(dictionary) if n else None
    decoder = zstandard.ZstdDecompressor(dict_data=shared) if n else zstandard.ZstdDecompressor()
    rest, part, inner = b"", [], None
    while True:
        if not rest and not (rest := source.read(64 << 10)):
            break
        if inner is None:
            while len(rest) < 4 and (more := source.read(64 << 10)):
                rest += more
            if len(rest) < 4 or struct.unpack("<I", rest[:4])[0] != FRAME:
                raise BadArchive("no frame where one should start")
            inner, part = decoder.decompressobj(), []
        try:
            part.append(inner.decompress(rest))
        except zstandard.ZstdError as e:
            raise BadArchive(str(e)) from None
        rest = b""
        if inner.eof:
            rest, inner = inner.unused_data, None
            yield b"".join(part)
    if inner is not None:
        raise BadArchive("the last frame is cut off")


def train(pages: DataFrame, sample: int = DICT_SAMPLE, size: int = DICT_BYTES) -> bytes:
    """A dictionary from a bounded sample (its first bytes each); empty where too little is there."""
    drawn = pages.where(F.col("html").isNotNull()).withColumn("draw", F.xxhash64(F.lit("dict"), "page_id"))
    # Draws first: tasks then send their few sampled pages, not each as many as the sample has.
    limit = drawn.select("draw").orderBy("draw").limit(sample).agg(F.max("draw")).first()[0]
    if limit is None:
        return b""
    rows = drawn.where(F.col("draw") <= limit).select("draw", F.substring("html", 1, DICT_SAMPLE_BYTES // 4).alias("html")).limit(2 * sample).collect()
    try:
        return zstandard.train_dictionary(size, [r.html.encode() for r in sorted(rows) if r.html]).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b""


def resolved(pages: DataFrame) -> DataFrame:
    """page_id, url, payload, size, digest, refers_to: who is stored, and whom the others revisit."""
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    d = pages.select("page_id", "url", payload.alias("payload"), F.octet_length(payload).cast("long").alias("size"), F.sha2(payload, 256).alias("digest"))
    shared = (
        d.where(F.col("size") >= MIN_PAYLOAD).groupBy("digest").agg(F.min("page_id").alias("_first"), F.count(F.lit(1)).alias("_n"))
        .where("_n > 1 and _first is not null").select(F.col("digest").alias("_digest"), "_first", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_s"))
    )
    # The salt spreads a payload that very many pages share; each page meets one copy of its row.
    d = d.withColumn("_salt", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).cast("int"))
    j = d.join(shared, (F.col("digest") == F.col("_digest")) & (F.col("_salt") == F.col("_s")), "left")
    return j.select("page_id", "url", "payload", "size", "digest",
                    F.when(F.col("page_id").isNull() | (F.col("page_id") != F.col("_first")), F.col("_first")).alias("refers_to"))


def write(pages: DataFrame, folder: str, dictionary: bytes | None = None) -> list[tuple[str, int]]:
    """Archives of all pages under folder; (path, records) of each file. Only finished tasks' files count."""
    if dictionary is None:
        dictionary = train(pages)

    @worker("warc")
    def task(batches):
        import uuid

        store, root = filesystem(folder)
        store.create_dir(root, recursive=True)
        name, n = f"{root}/{uuid.uuid4().hex}.warc.zst", 0
        coder = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(dictionary)) if dictionary else zstandard.ZstdCompressor(level=3)
        out = None
        for b in batches:
            for page_id, url, payload, size, digest, ref in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if out is None:
                    out = store.open_output_stream(name)
                    out.write(leading(dictionary))
                out.write(coder.compress(record(page_id, url, payload, size, digest, ref)))
                n += 1
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pydict({"path": pa.array([name]), "n": pa.array([n], pa.int64())})

    small_batches(pages.sparkSession)
    return [(r.path, r.n) for r in resolved(pages).mapInArrow(task, "path string, n long").collect()]


def _page(uri: str):
    name = uri.removeprefix("<urn:page:").removesuffix(">")
    return None if name == "null" else int(name)


FIELDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, block binary"


def load(spark, folder: str, files: list[tuple[str, int]], blocks: bool = True) -> DataFrame:
    """Rows of the records of these archives; each file's number of records is checked."""
    from pyspark.sql import types as T

    @worker("warc")
    def task(batches):
        store, _ = filesystem(folder)
        for b in batches:
            for path, n in zip(b["path"].to_pylist(), b["n"].to_pylist(), strict=True):
                rows, seen = [], 0
                with store.open_input_stream(path) as f:
                    for raw in frames(f):
                        h, block = parse(raw)
                        seen += 1
                        rows.append((_page(h["WARC-Record-ID"]), int(h["X-Payload-Length"]), h["WARC-Payload-Digest"].removeprefix("sha256:"), h["WARC-Type"], _page(h["WARC-Refers-To"]) if "WARC-Refers-To" in h else None, h["WARC-Target-URI"], block if blocks else None))
                        if len(rows) == 512:
                            yield _batch(rows)
                            rows = []
                if seen != n:
                    raise BadArchive(f"{path}: {seen} records, {n} were written")
                if rows:
                    yield _batch(rows)

    schema = T.StructType([T.StructField("path", T.StringType()), T.StructField("n", T.LongType())])
    todo = spark.createDataFrame(files, schema).repartition(max(1, len(files)))
    return todo.mapInArrow(task, FIELDS)


def _batch(rows) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]
    names = [f.split()[0] for f in FIELDS.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def query(pages: DataFrame) -> DataFrame:
    spark = pages.sparkSession
    folder = work_dir(spark, "warc")
    return load(spark, folder, write(pages, folder), blocks=False).drop("url", "block")


ORACLE = """
WITH d AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
h AS (SELECT page_id, octet_length(b)::BIGINT AS n, sha256(b) AS g FROM d),
f AS (SELECT *, min(page_id) OVER (PARTITION BY g) AS first FROM h)
SELECT page_id, n AS payload_bytes, g AS payload_digest,
  CASE WHEN n >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= 100 AND page_id <> first THEN first END AS refers_to
FROM f
"""
