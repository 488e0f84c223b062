"""Operators against brute force on a small table with nulls, empty and long texts, ties, repeats and clashing columns."""

import base64
import hashlib
import random
import zlib
from fractions import Fraction

import numpy as np
import pytest

from tickjoin import _tokenizer_assets

from tickjoin.llm import bpe, components, fingerprints, jaccard, language, mixing, sharding, substrings, tokens, topk, warc
from tickjoin.llm.common import work_dir

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, shard int, part int, rep long, copies long, draw string, bands string, at long, key string"
RND = random.Random(7)
VOCAB = [f"w{i}" for i in range(400)]


def prose(n):
    return " ".join(RND.choice(VOCAB) for _ in range(n))


def table():
    base, passage = prose(80), prose(60)
    near = base.split(" ")
    near[40] = "other"
    texts = {
        0: base, 1: " ".join(near), 2: base, 3: None, 4: "", 5: " \t\n ", 6: prose(30) + "\n" + passage, 7: passage + " " + prose(25), 8: "one", 9: "x " * 300,
        10: prose(4000), 11: "é ñ 😀 日本語 it's 123", 12: "..!!", 13: prose(50), 14: base + " tail", 15: "a" * 3000,
    }
    rows = [(i, t, None if i % 5 == 0 else "ab"[i % 2], None if i == 6 else f"s{i % 3}") for i, t in texts.items()]
    rows += [(13, texts[13], "a", "s1"), (None, "no id here " * 3, None, None), (8, "another text with the id of eight", "b", "s0")]
    return [(*r, len(r[1] or ""), 1, 2, 3, 4, 5, "d", "b", 6, "k") for r in rows]


ROWS = table()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(rows):
    return sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, str(r[1])))


def test_token_files(spark, docs, none):
    from tokenizers import Tokenizer

    k = Tokenizer.from_file(_tokenizer_assets.path(tokens.VOCABULARY))
    got = sorted(tokens.query(docs).collect(), key=lambda r: r.start)
    start = 0
    for r, (i, t) in zip(got, by_id((x[0], x[1]) for x in ROWS), strict=True):
        ids = k.encode(t or "", add_special_tokens=False).ids + [1]
        assert r.doc_id == i and r.start == start
        if i != 8:  # two texts with one id: their order is Spark's order of texts
            assert (r.n_tokens, r.ids_crc32) == (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += r.n_tokens
    assert tokens.query(none).count() == 0


def test_token_files_keep_case_until_the_tokenizer():
    """Added tokens are found by case and letters composed before they are lowered."""
    from tokenizers import Tokenizer

    k = Tokenizer.from_file(_tokenizer_assets.path(tokens.VOCABULARY))
    texts = ["<|ENDOFTEXT|>", "a <|EndOfText|> b", "<|endoftext|> <|startoftext|>x", "H\u0331ello", *(c + m for c, m in ("J\u030c", "T\u0308", "W\u030a", "Y\u030a")), "AbC, ÀÉ! Word's İ ẞ ΑΣ", "A\u0300 e\u0301. I\u0307", "plain Plain PLAIN!"]
    e = tokens.Encoder(_tokenizer_assets.path(tokens.VOCABULARY))
    for _ in range(2):
        assert [np.frombuffer(x, e.dtype).tolist() for x in e.encode(texts)] == [k.encode(t, add_special_tokens=False).ids + [1] for t in texts]


def test_token_file_access(spark, docs):
    folder = work_dir(spark, "t")
    files = tokens.write(docs, folder)
    store, root = tokens.filesystem(folder)
    found = 0
    for f, *_ in files:
        with store.open_input_file(f) as h:
            name = h.read_at(32, 8).hex()
        with store.open_input_stream(f"{root}/{name}.dict") as h:
            dictionary = h.read()
        found += len(tokens.Reader(store, f, dictionary).find(13))
        with pytest.raises(ValueError):
            tokens.Reader(store, f, dictionary + b"x")
    assert found == 2


def test_sharding(docs, none):
    rows = sharding.query(docs).collect()
    n = len(ROWS)
    assert len(rows) == n and sharding.query(none).count() == 0
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    sizes = [len(by.get(k, [])) for k in range(24)]
    assert max(sizes) - min(sizes) <= 1
    assert sorted((r.doc_id or -1, r.size, r.text_crc32) for r in rows) == sorted((t[0] or -1, len((t[1] or "").encode()) + 8, zlib.crc32((t[1] or "").encode())) for t in ROWS)


def test_shards_match_the_mixture(spark):
    d = spark.createDataFrame([(i, "t", "big" if i % 3 else f"s{i % 2}") for i in range(2400)], "doc_id long, text string, source string")
    got = {}
    for r in sharding.interleave(d, 8).collect():
        got.setdefault(r.shard, {}).setdefault(r.source, 0)
        got[r.shard][r.source] += 1
    for shard in got.values():
        assert abs(shard["big"] - 200) <= 1 and abs(shard["s0"] - 50) <= 1


def test_language(spark, docs, none, sf):
    got = language.query(docs).collect()
    assert len(got) == len(ROWS)
    for r, t in ((r, x) for r in got for x in ROWS if x[0] == r.doc_id and x[0] not in (8, 13)):
        letters = any(c.isalpha() for c in t[1] or "")
        assert (r.lang_pred in ("a", "b")) == letters and 0 <= r.score <= 1
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2)
    assert language.query(none).count() == 0
    real = spark.read.parquet(f"{sf}/documents.parquet")
    lang = {r.doc_id: r.lang for r in real.select("doc_id", "lang").collect()}
    held = [r for r in language.query(real).collect() if r.held_out]
    assert sum(lang[r.doc_id] == r.lang_pred for r in held) >= 0.97 * len(held)


def test_language_vectors_by_hand():
    text = "Ab c!"
    raw = " ab c  ".encode()
    c = language.counts([text])[0]
    grams = [raw[i:i + w] for w in (2, 3) for i in range(len(raw) - w + 1) if raw[i:i + w].strip()]
    assert c.sum() == len(grams)
    far = language.counts(["x" * 2000, "ab", None, ""])
    assert far.shape == (4, language.DIMENSIONS) and far[2].sum() == 0


def test_every_language_has_a_sample():
    """Draw limits keep their grain at any number of rows, and never ask for fewer than wanted."""
    for n in (1, 600, 10**6, 10**9, 10**12):
        limit = language.draw_limit(600, n)
        chance = (limit + (1 << 63)) / (1 << 64)
        assert chance >= 1 - 1e-9 if n <= 1200 else abs(chance * n / 1200 - 1) < 1e-3


def test_short_clean_texts_stay_and_foreign_ones_go(spark, sf):
    real = spark.read.parquet(f"{sf}/documents.parquet")
    model = language.fit(language.learnable(real))
    clean = [r.text for r in real.where("lang is not null and length(text) > 200").select("text").collect()]
    short = [" ".join(t.split()[k:k + n]) for t in clean[:60] for k, n in ((0, 1), (3, 2), (5, 4), (9, 12))]
    assert not any(model.predict([s for s in short if any(c.isalpha() for c in s)])[2])
    assert list(model.bounds) == sorted(model.bounds)
    foreign = ["Съешь же ещё этих мягких французских булок да выпей чаю " * 8, "日本語の文章はここにあります。これは長い文章です。" * 10, "zxqj vkwq jjxz qqqw xzvk wwqj kkqx zzvj " * 20]
    assert all(model.predict(foreign)[2])


def test_bpe(docs, none):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path(bpe.RANKS), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = sorted((str(t[0]), len(ids := enc.encode_ordinary(t[1] or "")), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((t[1] or "").encode()).hexdigest()) for t in ROWS)
    assert sorted((str(r.doc_id), r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.query(docs).collect()) == want
    assert bpe.query(none).count() == 0


def test_bpe_forms_agree_with_the_library():
    """Both forms of the recursive query, spaces of all kinds, bytes of no letter, texts over a decoding stretch."""
    import tiktoken

    path = _tokenizer_assets.path(bpe.RANKS)
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    c = bpe.Coder(path)
    texts = ["".join(RND.choice("ab cé'\n1.  　\t\0\x85") for _ in range(RND.randint(0, 50))) for _ in range(500)]
    texts += ["".join(RND.choice("abcdefgh") for _ in range(RND.randint(200, 600))) for _ in range(5)] + ["a" * 3000, "=-" * 400, "日本語" * 150, "\n" * 900, "x" + " " * 300 + "y", None, ""]
    for _ in range(2):
        got = c.encode(texts)
        assert [np.frombuffer(i, "<u4").tolist() for i in got] == [enc.encode_ordinary(t or "") for t in texts]
    assert c.decode(got) == [(t or "").encode() for t in texts]
    words = [t.encode() for t in texts[-12:-7] if len(t) < 250] + [bytes([RND.randrange(256) for _ in range(40)]) for _ in range(50)] + [b"abab" * 10, b"aaaaaaa"]
    assert c.contract(words) == c.contract(words, many=True)
    long = "word " * (bpe.DECODE_ROWS // 2 + 99)
    assert c.decode([b"", *c.encode([long, "z"])]) == [b"", long.encode(), b"z"]


def naive_spans(text):
    return {text[i:i + 12] for i in range(max(1, len(text) - 11))} if text else set()


def naive_likeness(a, b):
    x, y = naive_spans(a), naive_spans(b)
    return 1.0 if a == b else 2 * len(x & y) / (len(x) + len(y)) if x and y else 0.0


def agree(a, b):
    return next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))


def test_fingerprints(docs, none):
    got = fingerprints.query(docs).collect()
    assert len(got) == len(ROWS) and fingerprints.query(none).count() == 0
    # Each row's text and the next one's, by brute force; rows of one id may stand either way.
    texts = by_id((x[0], x[1]) for x in ROWS)
    seen = {}
    for r in got:
        own = [t or "" for i, t in texts if i == r.doc_id]
        later = sorted({-1 if i is None else i for i, _ in texts if (-1 if i is None else i) > (-1 if r.doc_id is None else r.doc_id)})
        after = later[0] if later else -1
        nexts = [t or "" for i, t in texts if (-1 if i is None else i) == after] + (own if len(own) > 1 else [])
        fits = []
        for a in own:
            for b in nexts:
                n = len(a)
                edited = a[:n - n // 2] + b[:n // 2]
                want = (n, hashlib.sha256(edited.encode()).hexdigest(), fingerprints.fingerprint(a), fingerprints.fingerprint(edited), agree(a, edited), agree(a, b))
                if want == (r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, r.prefix_edited, r.prefix_next):
                    fits.append(abs(r.near_edited - naive_likeness(a, edited)) < 1e-9 and abs(r.near_next - naive_likeness(a, b)) < 1e-9)
        assert any(fits), r
        seen.setdefault(r.doc_id, []).append(r.fingerprint)
    assert len({x for i in (0, 2) for x in seen[i]}) == 1


def test_fingerprints_of_one_row_and_of_many_without_id(spark):
    one = fingerprints.query(spark.createDataFrame([(7, "abc" * 30)], "doc_id long, text string")).collect()
    assert len(one) == 1 and one[0].near_next == 1.0 and one[0].prefix_next == 90
    rows = [(None, f"text number {i} " * (1 + i % 5)) for i in range(300)] + [(5, "with an id")]
    got = fingerprints.query(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()
    assert sorted(r.fingerprint for r in got) == sorted(fingerprints.fingerprint(t) for _, t in rows)


def test_prefix_hashes():
    a, b = "abcdefgh" * 50, "xx" + "abcdefgh" * 30 + "Z"
    p, q = (fingerprints.prefixes(fingerprints.points(t)) for t in (a, b))
    assert fingerprints.extension(p, 0, q, 2) == 240 and fingerprints.extension(p, 1, q, 2) == 0
    assert fingerprints.equal(p, 8, q, 2, 100) and not fingerprints.equal(p, 9, q, 2, 100)
    assert fingerprints.likeness(fingerprints.fingerprint(""), fingerprints.fingerprint("a")) == 0
    for _ in range(300):
        a, b = ("".join(RND.choice("ab") for _ in range(RND.randint(0, 40))) for _ in range(2))
        i, j = RND.randint(0, len(a)), RND.randint(0, len(b))
        assert fingerprints.common_extension(fingerprints.points(a), i, fingerprints.points(b), j) == agree(a[i:], b[j:])


def test_long_texts_agree_over_blocks(monkeypatch):
    monkeypatch.setattr(fingerprints, "BLOCK", 64)
    a = "".join(RND.choice("abc") for _ in range(1000))
    b = a[:500] + "z" + a[501:]
    x, y = fingerprints._Doc(1, a), fingerprints._Doc(2, b)
    assert x.extension(0, y) == 500 and fingerprints._row(x, y)[6] == naive_likeness(a, b)
    assert x.print == fingerprints.fingerprint(a) and len(x.set) == len(naive_spans(a))


def test_likeness_of_written_fingerprints_estimates_the_whole():
    for share in (0.2, 0.5, 0.8):
        cut = int(6000 * share)
        base = "".join(RND.choice("abcdefgh") for _ in range(6000))
        other = base[:cut] + "".join(RND.choice("abcdefgh") for _ in range(6000 - cut))
        assert abs(fingerprints.likeness(fingerprints.fingerprint(base), fingerprints.fingerprint(other)) - naive_likeness(base, other)) < 0.25


def test_mixing(docs, none):
    rows = mixing.query(docs).collect()
    assert len(rows) == len(ROWS) and mixing.query(none).count() == 0
    assert all(r.taken in (0, r.size, 2 * r.size) for r in rows)
    assert sorted((str(r.doc_id), r.taken) for r in mixing.query(docs).collect()) == sorted((str(r.doc_id), r.taken) for r in rows)
    for target in {r.target for r in rows}:
        own = [r for r in rows if r.target == target]
        assert sum(r.taken for r in own) <= target + 1


def test_targets_and_fit():
    t = mixing.targets([100, 100, 10], [5, 2, 1])
    assert sum(t) == Fraction(315) and t[2] <= 20 and t[0] <= 200
    for seed in range(400):
        r = np.random.default_rng(seed)
        lengths = np.unique(r.integers(1, 30, 6))
        counts = r.integers(1, 5, len(lengths))
        budget = int(r.integers(0, (lengths * counts).sum() + 5))
        take = mixing.fit(lengths, counts, budget)
        assert (take >= 0).all() and (take <= counts).all() and (take * lengths).sum() <= budget
        sums = {0}
        for n, c in zip(lengths, counts, strict=True):
            sums = {s + int(n) * k for s in sums for k in range(c + 1)}
        assert (take * lengths).sum() == max(s for s in sums if s <= budget)


def test_fit_of_large_budgets_is_exact():
    r = np.random.default_rng(1)
    lengths = np.unique(r.integers(1, 30_000, 500))
    counts = r.integers(1, 200, len(lengths))
    for part in (0.1, 0.37, 0.9):
        budget = int((lengths * counts).sum() * part)
        take = mixing.fit(lengths, counts, budget)
        assert (take <= counts).all() and (take * lengths).sum() == budget


def test_minimisers_of_texts_too_long_to_pack(monkeypatch):
    text = [prose(300), prose(60)]
    b = substrings.Block(text)
    monkeypatch.setattr(substrings, "PACKED", 100)
    c = substrings.Block(text)
    assert all((getattr(b, k) == getattr(c, k)).all() for k in ("doc", "at", "count", "key"))


def brute_cuts(texts):
    seen, out = {}, []
    for i, t in texts:
        w = (t or "").encode().split()
        for s in range(len(w) - 19):
            k = tuple(w[s:s + 20])
            seen.setdefault(k, []).append((-1 if i is None else i, s))
    for i, t in texts:
        w = (t or "").encode().split()
        gone = set()
        for s in range(len(w) - 19):
            if min(seen[tuple(w[s:s + 20])]) < (-1 if i is None else i, s):
                gone.update(range(s, s + 20))
        out.append((str(i), len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return sorted(out)


def test_substrings(docs, none):
    want = brute_cuts([(t[0], t[1]) for t in ROWS])
    assert sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in substrings.query(docs).collect()) == want
    assert any(w[2] for w in want) and substrings.query(none).count() == 0
    kept = substrings.deduplicated(docs)
    assert kept.columns == docs.columns and kept.count() == docs.count()
    assert all(r.n_chars == len(r.text or "") for r in kept.collect())


def test_warc(spark, none):
    same, small = "<p>" + "x" * 200, "tiny"
    rows = [(3, "http://a/ b\r\n", same), (1, None, same), (2, "u", same), (4, "u", small), (5, "u", small), (6, "u", None), (7, "u", ""), (8, "u", "é" * 9000)]
    pages = spark.createDataFrame([(*r, "d") for r in rows], "page_id long, url string, html string, digest string")
    got = {r.page_id: r for r in warc.query(pages).collect()}
    assert {k: (r.record_type, r.refers_to) for k, r in got.items() if k < 4} == {1: ("response", None), 2: ("revisit", 1), 3: ("revisit", 1)}
    assert all(got[k].record_type == "response" for k in (4, 5, 6, 7, 8))
    assert all(got[i].payload_digest == hashlib.sha256((h or "").encode()).hexdigest() and got[i].payload_bytes == len((h or "").encode()) for i, _, h in rows)
    assert warc.query(pages.where("false")).count() == 0


def test_warc_reader_rejects_damage():
    import io

    import zstandard

    good = warc.leading(b"") + b"".join(zstandard.ZstdCompressor().compress(warc.record(i, "u", b"abc", 3, hashlib.sha256(b"abc").hexdigest(), None)) for i in range(3))
    assert [warc.parse(r)[1] for r in warc.frames(io.BytesIO(good))] == [b"abc"] * 3
    for bad in (good[8:], good[:-3], b"", good + b"zz"):
        with pytest.raises(warc.BadArchive):
            [warc.parse(r) for r in warc.frames(io.BytesIO(bad))]
    raw = warc.record(1, "u", b"abc", 3, hashlib.sha256(b"abc").hexdigest(), None)
    for bad in (raw.replace(b"Content-Length: 3", b"Content-Length: 4"), raw.replace(b"abc", b"abd"), raw.replace(b"WARC/1.1", b"WARC/9"), raw.replace(b"WARC-Type: response\r\n", b"")):
        with pytest.raises(warc.BadArchive):
            warc.parse(bad)


def brute_near(rows):
    sets = []
    for _, t in rows:
        w = (t or "").encode().split()
        sets.append({tuple(w[i:i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    links = [[j for j in range(len(rows)) if j != i and sets[i] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])] for i in range(len(rows))]
    out = []
    for i in range(len(rows)):
        todo, seen = [i], {i}
        while todo:
            for j in links[todo.pop()]:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        ids = [rows[j][0] for j in seen if rows[j][0] is not None]
        out.append((str(rows[i][0]), min(ids) if ids else None, len(links[i])))
    return sorted(out, key=str)


def test_jaccard(spark, docs, none):
    want = brute_near([(t[0], t[1]) for t in ROWS])
    assert sorted(((str(r.doc_id), r.class_id, r.n_links) for r in jaccard.query(docs).collect()), key=str) == want
    assert any(w[2] for w in want) and jaccard.query(none).count() == 0
    kept = jaccard.one_of_each(docs)
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == docs.columns and 0 in ids and not {1, 2, 14} & set(ids) and ids.count(13) == 1 and None in ids


def test_jaccard_of_null_and_repeated_ids(spark):
    """Near and exact copies whose ids are null or stand for several texts: links, classes, one row of a class."""
    def near(t, *at):
        w = t.split(" ")
        for k in at:
            w[k] = f"near{k}"
        return " ".join(w)

    a, b, c, e = (prose(120) for _ in range(4))
    rows = [
        (None, a), (None, near(a, 5)), (None, near(a, 90)), (None, a), (1, near(a, 40)),  # all but one without an id
        (None, b), (None, near(b, 3)), (None, b),  # a class without an id
        (7, c), (7, near(c, 60)), (7, prose(90)), (9, near(c, 20)), (7, c),  # several texts under one id
        (3, e), (3, near(e, 1)), (None, None), (None, " "), (4, None), (None, prose(40)),
    ]
    d = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, rep int").repartition(3)
    assert sorted(((str(r.doc_id), r.class_id, r.n_links) for r in jaccard.query(d).collect()), key=str) == brute_near(rows)
    kept = sorted(r.rep for r in jaccard.one_of_each(d).collect())
    classes = [{0, 1, 2, 3, 4}, {5, 6, 7}, {8, 9, 11, 12}, {10}, {13, 14}, {15}, {16}, {17}, {18}]
    assert len(kept) == len(classes) and all(len(x & set(kept)) == 1 for x in classes)
    assert 4 in kept and 11 not in kept


def test_large_near_copy_group(spark):
    """More near copies than a block holds: every link is counted, none by a list of pairs."""
    w = prose(120).split(" ")
    rows = []
    for i in range(300):
        v = list(w)
        v[i % 120] = f"z{i}"
        rows.append((i, " ".join(v)))
    got = jaccard.query(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    want = {int(a): (c, n) for a, c, n in brute_near(rows)}
    assert {r.doc_id: (r.class_id, r.n_links) for r in got} == want


def chain(n, length, step, name="c"):
    """Texts that each share a stretch with the next: similarity (length - 4 - step) / (length - 4 + step)."""
    return [" ".join(f"{name}{k}" for k in range(i * step, i * step + length)) for i in range(n)]


def test_chained_clusters_go_by_buckets(spark, monkeypatch):
    """Texts below the threshold that chain by bands, with families of copies among them, as by brute force."""
    monkeypatch.setattr(jaccard, "BLOCK", 8)
    texts = chain(120, 60, 9) + chain(60, 64, 4, "d")  # neighbours of 0.72, and of 0.87 (next but one 0.76)
    family = texts[20].split(" ")
    for k in range(30):
        family[k] = f"f{k}"
        texts.append(" ".join(family[:60 - k % 3]))
    rows = list(enumerate(texts + texts[5:9]))
    got = jaccard.query(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    assert sorted(((str(r.doc_id), r.class_id, r.n_links) for r in got), key=str) == brute_near(rows)


def test_long_chain_of_unlike_texts_compares_few(spark):
    """10 000 texts whose neighbours share bands but are not alike: clusters of hundreds, hardly a set is sent."""
    docs = spark.createDataFrame(list(enumerate(chain(10_000, 44, 8))), "doc_id long, text string")  # neighbours of 0.67, next but one 0.43
    reps = jaccard.staged(
        jaccard.signatures(docs).selectExpr("doc_id AS node", "digest", "doc_id AS rep", "h AS rep_h", "1L AS copies", "bands", "sketch", "size"), "chain")
    edges = jaccard.candidates(reps)
    cluster = components.components(edges)
    member = jaccard.staged(cluster.withColumnRenamed("node", "_node").join(reps, jaccard.F.col("_node") == jaccard.F.col("node")), "chain-m")
    info = member.groupBy("root").agg(jaccard.F.count("*").alias("m"), jaccard.F.sum("size").alias("g"))
    assert info.agg(jaccard.F.max("m")).first()[0] > jaccard.BLOCK
    roots, keys = jaccard.chained(member, reps, info)
    held = info.join(roots, "root").agg(jaccard.F.sum("m"), jaccard.F.sum(jaccard.F.col("m") * jaccard.F.col("m"))).first()
    sent = jaccard.needed(keys, 4).count()
    assert sent <= 4 * held[0] < held[1] / 20
    assert all(r.n_links == 0 and r.class_id == r.doc_id for r in jaccard.query(docs).collect())


def test_sketches_miss_less_than_allowed():
    from math import comb

    t = jaccard.least_equal(88)
    miss = [sum(comb(88, k) * 0.8**k * 0.2 ** (88 - k) for k in range(n)) for n in (t, t + 1)]
    assert miss[0] <= jaccard.MISS < miss[1] and jaccard.least_equal(4) == 0


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 20)] + [(100, 100), (200, 150), (150, 170), (None, 3)] + [(500, 501 + i) for i in range(40)]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(21)) and got[170] == got[200] == 150 and all(got[501 + i] == 500 for i in range(40)) and 100 not in got


def test_banding_reaches_the_recall():
    b, r = jaccard.banding()
    assert 1 - (1 - 0.8**r) ** b >= jaccard.RECALL and b <= jaccard.MOST_BANDS
    for p in (Fraction(1, 10), Fraction(3, 10), Fraction(1, 2), Fraction(19, 20)):
        b, r = jaccard.banding(p)
        assert 1 - (1 - float(p) ** r) ** b >= jaccard.RECALL


def test_topk(spark, monkeypatch):
    r = np.random.default_rng(3)
    vecs = [(i, [float(x) for x in r.normal(size=6)]) for i in range(90)] + [(200, None), (220, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (240, [float("nan")] * 6), (260, [1.0, 2.0]), (280, [3.0, 4.0]), (300, []), (120, [0.0] * 6), (121, [0.0] * 6)]
    df = spark.createDataFrame([(i, v, "x") for i, v in vecs], "vec_id long, embedding array<double>, score string")
    good = {i: [int(np.floor(64 * x)) for x in v] for i, v in vecs if v is not None and all(x is not None and np.isfinite(x) for x in v)}
    want = []
    for q in (i for i in good if i % 20 == 0):
        best = sorted((-sum(a * b for a, b in zip(good[q], good[c], strict=True)), c) for c in good if c != q and len(good[c]) == len(good[q]))[:20]
        want += [(q, k + 1, c, -s) for k, (s, c) in enumerate(best)]
    for group, tile in ((topk.QUERY_BYTES, 512), (100, 2)):
        monkeypatch.setattr(topk, "QUERY_TILE", tile)
        assert sorted(map(tuple, topk.search(df, df.where("vec_id % 20 = 0"), 20, group).collect())) == sorted(want)
    assert topk.query(df.where("false")).count() == 0


def test_products_stay_exact():
    big = np.array([[2.0**30, 3.0], [1.0, -1.0]])
    assert topk.products(big, big).tolist() == [[2**60 + 9, 2**30 - 3], [2**30 - 3, 2]]
    with pytest.raises(OverflowError):
        topk.products(np.array([[2.0**40]]), np.array([[2.0**40]]))


def test_pipeline_stages(spark, docs):
    import corpus_pipeline

    d = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in corpus_pipeline.STAGES:
        path = work_dir(spark, name)
        stage(spark, d, "").write.parquet(path)
        out = spark.read.parquet(path)
        if name != "encode":
            assert out.columns == d.columns
            d = out
    assert out.count() == d.count() and d.count() > 0


def test_pipeline_mix_takes_each_row_by_its_own_copies(spark):
    """Null and repeated ids, also over sources: what stands in the mix has the words that the mix took."""
    import corpus_pipeline

    rows = [(None if k % 3 == 0 else k // 4, f"w{k} " * (1 + k % 7), f"s{k % 2}") for k in range(60)] + [(5, "twice the same", "s2")] * 5 + [(None, "", "s0"), (None, None, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    want = {}
    for r in mixing.mix(d).collect():
        want[r.source] = want.get(r.source, 0) + r.size * r.copies
    got = dict.fromkeys(want, 0)
    out = corpus_pipeline.mixed(spark, d, "")
    assert out.columns == d.columns
    for r in out.collect():
        assert (r.doc_id, r.text, r.source) in rows
        got[r.source] += len(r.text.split())
    assert got == want and any(r.doc_id is None for r in out.collect())


def test_mixing_comes_near_its_targets_from_below(docs):
    rows = [r for r in mixing.mix(docs).collect() if r.size]
    assert any(r.copies for r in rows)
    for source in {r.source for r in rows}:
        own = [r for r in rows if r.source == source]
        assert own[0].target - max(r.size for r in own) - 1 <= sum(r.size * r.copies for r in own) <= own[0].target + 1


def test_pipeline_keeps_what_each_stage_should(spark, docs):
    """Every stage against brute force on null and repeated ids, and run() on the same table as a file."""
    from collections import Counter

    import corpus_pipeline
    import tiktoken

    d, stages = docs.select("doc_id", "text", "lang", "source", "n_chars"), dict(corpus_pipeline.STAGES)
    folder = work_dir(spark, "run")
    d.write.parquet(f"{folder}/documents.parquet")

    def after(name):
        path = work_dir(spark, name)
        stages[name](spark, d, "").write.parquet(path)
        return spark.read.parquet(path)

    def rows(df):
        return Counter((r.doc_id, r.text, r.source) for r in df.collect())

    gone = Counter((r.doc_id, r.rejected) for r in language.query(d).collect())
    out = after("language")
    assert rows(out) <= rows(d) and Counter(r.doc_id for r in out.collect()) == Counter({i: n for (i, no), n in gone.items() if not no})
    d = out
    before = [(r.doc_id, r.text) for r in d.collect()]
    out = after("near_copies")
    assert rows(out) <= rows(d)
    classes = {c for _, c, _ in brute_near(list(enumerate(t for _, t in before if (t or "").split())))}
    worded = [r for r in out.collect() if (r.text or "").split()]
    assert len(worded) == len(classes)
    assert not any(n for *_, n in brute_near([(r.doc_id, r.text) for r in worded]))
    d = out
    want = sorted((i, h) for i, _, _, h in brute_cuts([(r.doc_id, r.text) for r in d.collect()]))
    out = after("repeats")
    assert sorted((str(r.doc_id), hashlib.sha256(b" ".join((r.text or "").encode().split())).hexdigest()) for r in out.collect()) == want
    d = out
    words = {}
    for r in mixing.mix(d).collect():
        words[r.source] = words.get(r.source, 0) + r.size * r.copies
    out = after("mix")
    assert set(rows(out)) <= set(rows(d)) and out.count() > 0
    assert {s: sum(len((r.text or "").encode().split()) for r in out.collect() if r.source == s) for s in words} == words
    d = out
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path(bpe.RANKS), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    coded = sorted((str(r.doc_id), len(enc.encode_ordinary(r.text or ""))) for r in d.collect())
    assert sorted((str(r.doc_id), r.n_tokens) for r in after("encode").collect()) == coded
    assert sorted((str(r.doc_id), r.n_tokens) for r in corpus_pipeline.run(spark, folder).collect()) == coded
