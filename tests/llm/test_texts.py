"""JPEG media, toxicity, decontamination and SentencePiece coding."""

import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierfold.llm import media
from tierfold.llm.decontaminate import TestStrings, find_contamination, words_of
from tierfold.llm.pieces import ChunkTable, decode_ids, encode_documents
from tierfold.llm.queries import piece_model
from tierfold.llm.toxicity import TARGETS, THRESHOLD, _Known, fit_chain, score, text_features, train, words_of as toxic_words

SCHEMA = "doc_id bigint, text string"


def test_media_roundtrip():
    rng = random.Random(1)
    payloads = [media.padded(os.urandom(n)) for n in (0, 1, 575, 576, 577, 5000, rng.randint(200_000, 420_000))] + [media.padded(b"\xff" * 3000), media.padded(b"\x00\xff" * 900)]
    stored = media.encode(payloads)
    assert [p for p, _ in media.read_media(stored)] == payloads
    assert [media.encode([p])[0] for p in payloads] == stored  # a batch does not change what is stored
    frames = media.parse(stored[6])
    assert len(frames) > 1 and all(f.width == 192 and f.height <= 65535 for f in frames)


def bits(items):
    out = "".join(items)
    out += "1" * (-len(out) % 8)
    raw = int(out, 2).to_bytes(len(out) // 8, "big")
    return raw.replace(b"\xff", b"\xff\x00")


def test_reader_takes_other_jpegs():
    """Two by one blocks of luminance with two of colour, AC values, no restarts: by a writer of its own."""
    dc = {0: "00", 2: "01", 3: "10", 6: "110"}
    ac = {0x00: "0", 0x11: "10", 0xF0: "110", 0x02: "1110"}

    def block(diff, acs=()):
        size = abs(diff).bit_length()
        out = dc[size] + (format(diff if diff > 0 else diff + (1 << size) - 1, f"0{size}b") if size else "")
        for run, v in acs:
            s = abs(v).bit_length()
            out += ac[run << 4 | s] + format(v if v > 0 else v + (1 << s) - 1, f"0{s}b")
        return out + ac[0]

    import struct

    counts = lambda codes: [sum(len(c) == n for c in codes.values()) for n in range(1, 17)]
    table = lambda kind, codes: bytes([kind, *counts(codes), *sorted(codes, key=lambda s: (len(codes[s]), codes[s]))])
    head = b"\xff\xd8" + media.segment(0xFE, b"a comment") + media.segment(0xDB, bytes([0, 16, *[1] * 63])) + media.segment(0xC0, struct.pack(">BHHB", 8, 8, 16, 3) + bytes([1, 0x21, 0, 2, 0x11, 0, 3, 0x11, 0]))
    head += media.segment(0xC4, table(0, dc) + table(0x10, ac)) + media.segment(0xDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0]))
    data = head + bits([block(5, [(1, 1)]), block(-40, [(0, 2)]), block(3), block(-2)]) + b"\xff\xd9"
    image = media.thumbnails(media.parse(data))[0]
    assert image.tolist() == [[128 + 5 * 16 // 8, 128 - 35 * 16 // 8]]


def test_bad_media_has_reasons(spark):
    rows = [(1, b"no image"), (2, None), (3, media.encode([media.padded(b"abc")])[0]), (4, media.encode([media.padded(b"abc")])[0][:-9])]
    got = {r.id: r for r in media.read_thumbnails(spark.createDataFrame(rows, "id int, m binary"), "id", "m").collect()}
    assert got[3].error is None and got[3].width == 192 and bytes(got[3].thumbnail)[:3] == b"abc"
    assert all(got[i].error and got[i].width is None for i in (1, 2, 4))


def test_media_columns(spark):
    import hashlib
    import zlib

    rows = [(1, "größe"), (2, None), (3, ""), (4, "größe"), (4, "größe"), (5, "x" * 200_000)]
    got = media.media_columns(spark.createDataFrame(rows, SCHEMA), with_media=True).collect()
    for r, (_, t) in zip(sorted(got, key=lambda r: r.doc_id), rows, strict=True):
        want = media.padded((t or "").encode())
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len((t or "").encode()), len(want), hashlib.sha256(want).hexdigest(), zlib.crc32(want[-32:]))
        assert r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest() and r.media_bytes == len(r.media)
    assert media.media_columns(spark.createDataFrame([], SCHEMA)).count() == 0


def test_toxicity_held_out(spark, sf):
    sf = sf.replace("0.001", "0.1")
    docs, labels = (spark.read.parquet(f"{sf}/{n}.parquet").toPandas() for n in ("documents", "labels"))
    both = docs.merge(labels, on="doc_id").drop_duplicates("text").sample(frac=1, random_state=1)
    half = len(both) // 2
    y = np.column_stack([both.quality == 0, both.toxic == 1]).astype(int)
    chain = fit_chain([text_features(t) for t in both.text[:half]], y[:half], ("low_quality", "toxic"))
    known = _Known(chain.weights())
    sums = np.array([np.sum([known[w] or (0.0, 0.0) for w in toxic_words(t)] or [(0.0, 0.0)], axis=0) for t in both.text[half:]])
    guess, truth = chain.probabilities(sums)[:, 1] >= THRESHOLD, y[half:, 1] == 1
    assert (guess & truth).sum() >= 0.85 * truth.sum() and (guess & ~truth).sum() <= 0.01 * (~truth).sum()


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(1, "vile stuff", "x"), (2, None, "x"), (3, "", "x"), (None, "kind stuff", "x"), (1, "vile stuff", "x")], SCHEMA + ", p_toxic string")
    labels = spark.createDataFrame([(1, 1, 1), (3, 0, 0), (4, None, 1)], "doc_id bigint, quality int, toxic int")
    rows = score(docs, train(docs, labels, TARGETS)).collect()
    assert len(rows) == 5 and all(0 <= r.p_toxic <= 1 for r in rows)
    empty = train(docs.limit(0), labels.limit(0), TARGETS)
    assert score(docs, empty).count() == 5 and score(docs.limit(0), empty).count() == 0


def windows_of(words, size):
    """All runs of `size` words; a shorter item, but not an empty one, is one window."""
    return [tuple(words[i : i + size]) for i in range(max(len(words) - size, 0) + 1)] if words else []


def naive_hits(text, items, size=10):
    w, hit, ids = words_of(text), set(), set()
    for item, t in items:
        for win in windows_of(words_of(t), size):
            for i in range(len(w) - len(win) + 1):
                if tuple(w[i : i + len(win)]) == win:
                    hit |= set(range(i, i + len(win)))
                    ids.add(item)
    return len(w), len(hit), ids


@pytest.mark.parametrize("block_chars", [1, 10**7])
def test_decontamination(spark, block_chars):
    rng = random.Random(2)
    text = lambda n: " ".join(rng.choice("ab Ab, É x1 é-B ss".split()) for _ in range(n))
    items = [(str(i), text(rng.choice([0, 1, 3, 12, 30]))) for i in range(12)] + [("null", "zz zz"), ("5", text(14)), ("9", None)]
    docs = [(i, text(rng.randint(0, 80)) + " " + rng.choice(items)[1].__str__()) for i in range(120)] + [(500, None), (501, ""), (501, ""), (502, "zz " * 300)]
    frame = spark.createDataFrame([(None if i == "null" else int(i), t, 0) for i, t in items], "item_id bigint, text string, n_hit int")
    got = find_contamination(spark.createDataFrame(docs, SCHEMA), frame, block_chars=block_chars)
    import hashlib

    want = []
    for d, t in docs:
        n, hit, ids = naive_hits(t, items)
        want.append((d, n, hit, len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), hit > 0))
    assert sorted((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got.collect()) == sorted(want)


def test_decontamination_empty(spark):
    docs = spark.createDataFrame([(1, "a b")], SCHEMA)
    none = spark.createDataFrame([], "item_id bigint, text string")
    assert [(r.n_words, r.contaminated) for r in find_contamination(docs, none).collect()] == [(2, False)]
    assert find_contamination(docs.limit(0), none).count() == 0


def test_searcher_skips():
    s = TestStrings([("1", "a b c d e f g h i j")], 10).searchers[0]
    looks = []
    s.shift = type("D", (dict,), {"get": lambda self, k, d: (looks.append(k), dict.get(self, k, d))[1]})(s.shift)
    assert list(s.find(["x"] * 1000)) == [] and len(looks) <= 1000 / 9 + 1


def test_repeated_items_share_their_windows():
    """A hot window of a thousand items is compared once, and all of them are named."""
    text = " ".join(f"w{i}" for i in range(14))
    t = TestStrings([(str(i), text) for i in range(1000)] + [("x", "w3 w4")], 10)
    assert [len(s.windows) for s in t.searchers] == [1, 5]
    spans, ids = t.hits(("y " + text + " z").split())
    assert spans == [(1, 15)] and len(ids) == 1001


@pytest.fixture(scope="module")
def library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=piece_model())


def test_pieces_equal_the_library(library):
    rng = random.Random(2)
    chunks = ChunkTable(piece_model(), entries=2000)
    texts = ["".join(rng.choice(" \n\t▁aébc.,!:  ；😀<s></s>\x00‍.ñ²_") for _ in range(rng.randint(0, 30))) for _ in range(6000)] + ["a" * 5000, " " * 3000, "x. " * 3000]
    for at in range(0, len(texts), 300):
        for t, (ids, n, back) in zip(texts[at : at + 300], chunks.rows(texts[at : at + 300]), strict=True):
            want = library.encode(t)
            assert ids == ",".join(map(str, want)) and n == len(want) and back == library.decode(want), repr(t)


def test_encode_documents(spark, sf, library):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(9000, None), (9001, ""), (9001, "")], SCHEMA))
    got = encode_documents(docs, piece_model()).collect()
    texts = sorted((r.doc_id, r.text or "") for r in docs.collect())
    assert [(r.doc_id, list(r.ids)) for r in sorted(got, key=lambda r: r.doc_id)] == [(d, library.encode(t)) for d, t in texts]
    back = decode_ids(spark.createDataFrame([(list(r.ids), r.decoded) for r in got], "ids array<int>, want string"), piece_model())
    assert back.where("NOT (decoded <=> want)").count() == 0
    assert encode_documents(docs.limit(0), piece_model()).count() == 0


def test_chain_against_sums_in_plain_python(spark, sf):
    """Every document's probabilities from the fitted weights, word by word, each category after those before it."""
    import math

    from tierfold.llm.toxicity import features
    from tierfold.llm.toxicity import words_of as toxic_words

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(9000, None), (9001, ""), (9002, "x " * 200_000), (9002, "x " * 200_000)], SCHEMA))
    chain = train(docs, spark.read.parquet(f"{sf}/labels.parquet"), TARGETS)
    column = chain.words
    weights = [dict(zip(m.cols.tolist(), m.weights.tolist(), strict=True)) for m in chain.models]
    rows = score(docs.withColumn("p_toxic", F.lit(7)), chain).collect()
    assert len(rows) == docs.count() and any(len(w) for w in weights)
    for r in rows:
        odds = []
        for k, m in enumerate(chain.models):
            z = m.bias + sum(weights[k].get(column[h], 0.0) for w in toxic_words(r.text) for h in features(w) if h in column)
            z += sum(o * e for o, e in zip(odds, m.earlier.tolist(), strict=False))
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))
            assert r[f"p_{chain.categories[k]}"] == pytest.approx(p, abs=2e-6)
            p = min(max(p, 1e-4), 1 - 1e-4)
            odds.append(math.log(p / (1 - p)))


def test_long_texts_and_clashing_names(spark, library):
    from tierfold.llm.lines import dedup_runs

    long = "".join(f"line {i} of a very long text, " for i in range(40_000))
    rows = [(1, long), (2, "own words. " + long), (3, long[:-200])]
    df = spark.createDataFrame([(*r, "x", "y", "z") for r in rows], SCHEMA + ", ids string, n_tokens string, _l string")
    for r in encode_documents(df, piece_model()).collect():
        assert list(r.ids) == library.encode(dict(rows)[r.doc_id])
    left = {r.doc_id: r.text for r in dedup_runs(df.select("doc_id", "text", "ids", "n_tokens")).collect()}
    assert left[1] == long and left[2] == "own words. " and len(left[3]) < 40
