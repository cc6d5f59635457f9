"""Benchmark decontamination by Wu-Manber search over words.

The alphabet is words, a block is two words. A shift table says how far a search may skip after seeing a block; where
the skip is zero, a bucket by the window's last block and first word lists the test strings, which are then compared
word by word. Test strings of one length make one searcher, so short items do not shorten the skips of the others.
"""

from __future__ import annotations

import re
import uuid
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import LOWER_AZ, cut, sha, uncut

WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
#: Test strings are shared with the executors in blocks of items of at most so many characters.
BLOCK_CHARS = 4_000_000


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text.translate(LOWER_AZ)) if text else []


class Searcher:
    """Wu-Manber tables for test strings of one length: rows of word numbers, each different row once."""

    def __init__(self, vocab: dict[str, int], windows: np.ndarray):
        self.vocab, self.size = vocab, windows.shape[1]
        self.block = b = min(2, self.size)
        self.skip = self.size - b + 1
        self.shift: dict[int, int] = {}
        for j in range(self.skip):  # the last block of a string comes last, and its shift is the least
            self.shift |= dict.fromkeys(np.unique(self.keys(windows, j)).tolist(), self.size - b - j)
        # Buckets: strings in order of their last block, then of their first word.
        last = self.keys(windows, self.size - b)
        self.order = np.lexsort((windows[:, 0], last))
        self.windows, self.last = windows[self.order], last[self.order]

    def keys(self, windows: np.ndarray, j: int) -> np.ndarray:
        a = windows[:, j].astype(np.int64)
        return a << 32 | windows[:, j + 1] if self.block == 2 else a

    def find(self, words: list[str]) -> Iterator[tuple[int, int]]:
        """(place, number of the test string) of each occurrence."""
        m, skip, shift, number, n = self.size, self.skip, self.shift.get, self.vocab.get, len(words)
        end = m - 1
        while end < n:
            key = number(words[end], -1)
            if self.block == 2 and key >= 0:
                before = number(words[end - 1], -1)
                key = before << 32 | key if before >= 0 else -1
            step = shift(key, skip)
            if step:
                end += step
                continue
            start = end - m + 1
            lo, hi = np.searchsorted(self.last, [key, key + 1])
            text = np.array([number(w, -1) for w in words[start : end + 1]], np.int32)
            first, beyond = np.searchsorted(self.windows[lo:hi, 0], [text[0], text[0] + 1])
            for k in np.nonzero((self.windows[lo + first : lo + beyond] == text).all(axis=1))[0]:
                yield start, int(self.order[lo + first + k])
            end += 1


class TestStrings:
    """All windows of the items, with a searcher for each length.

    A block of 4 million characters takes some 160 MB and 3 s at most; a worker builds it once (tables_of).
    """

    __test__ = False

    def __init__(self, items: list[tuple[str, str]], size: int):
        vocab: dict[str, int] = {}
        by = defaultdict(list)
        for k, (_, text) in enumerate(items):
            words = words_of(text)
            if words:
                ids = np.array([vocab.setdefault(w, len(vocab)) for w in words], np.int32)
                made = np.lib.stride_tricks.sliding_window_view(ids, min(size, len(ids)))
                by[made.shape[1]].append((np.full(len(made), k, np.int32), made))
        self.ids = [item_id for item_id, _ in items]
        self.searchers, self.owners = [], []
        for _, parts in sorted(by.items()):
            windows, which = np.unique(np.concatenate([w for _, w in parts]), axis=0, return_inverse=True)
            pairs = np.unique(np.stack([which.reshape(-1), np.concatenate([o for o, _ in parts])], axis=1), axis=0)
            self.searchers.append(Searcher(vocab, windows))
            self.owners.append((np.searchsorted(pairs[:, 0], np.arange(len(windows) + 1)), pairs[:, 1]))

    def hits(self, words: list[str]) -> tuple[list[tuple[int, int]], set[str]]:
        spans, ids = [], set()
        for s, (ends, owners) in zip(self.searchers, self.owners, strict=True):
            seen = set()
            for start, k in s.find(words):
                spans.append((start, start + s.size))
                seen.add(k)
            for k in seen:
                ids.update(self.ids[i] for i in owners[ends[k] : ends[k + 1]])
        return merged(spans), ids


_BUILT: dict[str, TestStrings] = {}


def tables_of(key: str, shared, size: int) -> TestStrings:
    """The tables of a shared block; a Python worker keeps those of the block it last saw."""
    if key not in _BUILT:
        _BUILT.clear()
        _BUILT[key] = TestStrings(shared.value, size)
    return _BUILT[key]


def merged(spans: list) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted((x[0], x[1]) for x in spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def item_blocks(items: DataFrame, item_id: str, item_text: str, block_chars: int) -> Iterator[list[tuple[str, str]]]:
    """The items in blocks whose texts hold at most block_chars characters (or one item)."""
    block, held = [], 0
    for row in items.select(F.coalesce(F.col(item_id).cast("string"), F.lit("null")), F.coalesce(item_text, F.lit(""))).toLocalIterator():
        if block and held + len(row[1]) > block_chars:
            yield block
            block, held = [], 0
        block.append((row[0], row[1]))
        held += len(row[1])
    yield block


def find_contamination(df: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", size: int = 10, carry: tuple[str, ...] = (), block_chars: int = BLOCK_CHARS) -> DataFrame:
    """One row per document: id, n_words, n_hit, n_items, items_sha256, contaminated, spans (array of word ranges), then `carry`.

    A window is `size` consecutive words of an item; a shorter item is one window and an empty one none. Null texts have
    no words. A null item id is written as "null". Repeated rows stay repeated; columns not in `carry` are not carried.
    The items go to the executors in blocks of bounded size; with several blocks each pass adds to what was found.
    """
    spark = df.sparkSession
    carry = tuple(c for c in carry if c != id_col)
    kinds = {c: df.schema[c].dataType.simpleString() for c in (id_col, *carry)}
    base = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), *(F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)))
    state = "_spans array<struct<a:int,b:int>>, _items array<string>, _n bigint"
    shape = f"_id {kinds[id_col]}, _text string" + "".join(f", _c{i} {kinds[c]}" for i, c in enumerate(carry))
    cur = base.withColumn("_spans", F.expr("cast(array() as array<struct<a:int,b:int>>)")).withColumn("_items", F.expr("cast(array() as array<string>)")).withColumn("_n", F.lit(0).cast("bigint"))
    last = None
    for k, block in enumerate(item_blocks(items, item_id, item_text, block_chars)):
        shared, key = spark.sparkContext.broadcast(block), uuid.uuid4().hex
        if k:
            before, last = last, cut(cur, "decontaminate")
            uncut(before)
            cur = last
            used.destroy()
        used = shared

        def search(batches, shared=shared, key=key):
            tests = tables_of(key, shared, size)
            names = None
            for batch in batches:
                names = batch.schema.names
                for at in range(0, batch.num_rows, 500):
                    part = batch.slice(at, 500)
                    texts, old, ids_old = (part.column(names.index(c)) for c in ("_text", "_spans", "_items"))
                    spans, ids, counts = [], [], []
                    for i in range(part.num_rows):
                        words = words_of(texts[i].as_py())
                        counts.append(len(words))
                        found, who = tests.hits(words)
                        if before := old[i].as_py():
                            found = merged(found + [(x["a"], x["b"]) for x in before])
                        spans.append([{"a": a, "b": b} for a, b in found])
                        ids.append(sorted(who | set(ids_old[i].as_py() or ())))
                    found = {"_spans": pa.array(spans, pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))), "_items": pa.array(ids, pa.list_(pa.string())), "_n": pa.array(counts, pa.int64())}
                    yield pa.RecordBatch.from_arrays([found.get(c, part.column(j)) for j, c in enumerate(names)], names)

        cur = cur.mapInArrow(search, f"{shape}, {state}")
    return cur.select(
        F.col("_id").alias(id_col),
        F.col("_n").alias("n_words"),
        F.expr("aggregate(_spans, 0L, (s, x) -> s + (x.b - x.a))").alias("n_hit"),
        F.size("_items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join("_items", ","), 256).alias("items_sha256"),
        (F.size("_spans") > 0).alias("contaminated"),
        F.col("_spans").alias("spans"),
        *(F.col(f"_c{i}").alias(c) for i, c in enumerate(carry)),
    )
