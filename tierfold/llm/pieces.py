"""SentencePiece encoding and decoding through a table of distinct chunks.

Where no piece of the vocabulary crosses a white-space marker from the left, joins a letter to the stop after it, or
holds a newline beside other characters, merges never cross those places. The text between two of them is a chunk; each
distinct chunk is segmented once for a task's table, and a text's ids are its chunks' ids in order of position.
The table is a task's own: joining it with all positions of the corpus by a shuffle would move every word of it.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import sha

MARK = "▁"
LETTER, STOP = "A-Za-zÀ-ÖØ-öø-ÿ", ",.;:!?"
CHUNK = re.compile(f"{MARK}*[{LETTER}]+(?=[{STOP}{MARK}\n]|$)|{MARK}+[^{MARK}\n]*|\n|[^{MARK}\n]+")
#: Chunks kept in a task's table, and the longest that is kept; others are segmented anew.
TABLE_ENTRIES, TABLE_CHARS = 500_000, 100


class ChunkTable(dict):
    """chunk → its ids joined by commas, or (those, decoded text) where decoding gives another text than the chunk."""

    def __init__(self, model_path: str, entries: int = TABLE_ENTRIES):
        import sentencepiece

        super().__init__()
        self.sp, self.entries = sentencepiece.SentencePieceProcessor(model_file=model_path), entries
        self.newline = self.sp.encode("\n")[-1:]
        self.lead = len(self.sp.encode("\n"))
        pieces = [self.sp.id_to_piece(i) for i in range(self.sp.get_piece_size()) if not (self.sp.is_control(i) or self.sp.is_byte(i) or self.sp.is_unknown(i))]
        if bad := [x for x in pieces if len(CHUNK.findall(x)) != 1]:
            raise ValueError(f"{len(bad)} pieces cross a chunk's edge, such as {bad[0]!r}; this vocabulary needs whole-text encoding")
        if any(self.ids(t) != self.sp.encode(t) for t in ("a b", " a  b\n\nc", "\n x")):
            raise ValueError("the model normalises white space; this vocabulary needs whole-text encoding")

    def learn(self, chunks: list[str]) -> None:
        """Segment distinct chunks in one call. A newline in front keeps the library from adding its own marker."""
        texts = [c.replace(MARK, " ") for c in chunks]
        ids = [x[self.lead :] for x in self.sp.encode(["\n" + t for t in texts], num_threads=1)]
        decoded = self.sp.decode([self.newline + x for x in ids], num_threads=1)
        for chunk, text, x, back in zip(chunks, texts, ids, decoded, strict=True):
            joined = ",".join(map(str, x))
            self[chunk] = joined if back[1:] == text else (joined, back[1:])

    def rows(self, texts: list[str]) -> list[tuple[str, int, str]]:
        """(ids joined by commas, number of ids, decoded text) of each text."""
        found = [CHUNK.findall(MARK + t.replace(" ", MARK)) if t else [] for t in texts]
        missing = {c for chunks in found for c in chunks if c not in self}
        if len(self) + len(missing) > self.entries:
            self.clear()
            missing = {c for chunks in found for c in chunks}
        if missing:
            self.learn(list(missing))
        out = []
        for chunks in found:
            parts = [self[c] for c in chunks]
            try:
                ids, back = ",".join(parts), "".join(chunks)[1:].replace(MARK, " ")
            except TypeError:
                ids = ",".join([p if isinstance(p, str) else p[0] for p in parts])
                back = "".join([c.replace(MARK, " ") if isinstance(p, str) else p[1] for c, p in zip(chunks, parts, strict=True)])[1:]
            out.append((ids, ids.count(",") + 1 if ids else 0, back))
        for c in missing:
            if len(c) > TABLE_CHARS:
                del self[c]
        return out

    def ids(self, text: str) -> list[int]:
        joined = self.rows([text])[0][0]
        return [int(x) for x in joined.split(",")] if joined else []


def encode_documents(df: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True, digests: bool = False) -> DataFrame:
    """One row per input row: id, n_tokens, then ids and decoded (with_ids) and their SHA-256 digests (digests).

    Null and empty texts have no ids and decode to the empty text. Repeated rows stay repeated. Other columns are not
    carried. A text is one row in memory with its ids, nothing else grows with the input.
    """
    fields = [pa.field("n_tokens", pa.int64())]
    fields += [pa.field("ids", pa.list_(pa.int32())), pa.field("decoded", pa.string())] * with_ids
    fields += [pa.field("ids_sha256", pa.string()), pa.field("decoded_sha256", pa.string())] * digests

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunks = ChunkTable(model_path)
        for batch in batches:
            for at in range(0, batch.num_rows, 200):
                part = batch.slice(at, 200)
                found = chunks.rows([t or "" for t in part.column(1).to_pylist()])
                columns = {"n_tokens": [n for _, n, _ in found]}
                if with_ids:
                    columns |= {"ids": [[int(x) for x in ids.split(",")] if ids else [] for ids, _, _ in found], "decoded": [back for _, _, back in found]}
                if digests:
                    columns |= {"ids_sha256": [sha(ids) for ids, _, _ in found], "decoded_sha256": [sha(back) for _, _, back in found]}
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(columns[f.name], f.type) for f in fields)], [id_col, *columns])

    kind = df.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, n_tokens bigint" + ", ids array<int>, decoded string" * with_ids + ", ids_sha256 string, decoded_sha256 string" * digests
    return df.select(id_col, text_col).mapInArrow(run, schema)


def decode_ids(df: DataFrame, model_path: str, ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """df with the text of each row's ids; null ids give null. An existing column out_col is replaced."""
    @F.pandas_udf("string")
    def decoded(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        for ids in batches:
            yield ids.map(lambda x: None if x is None else sp.decode([int(i) for i in x]))

    return df.withColumn(out_col, decoded(F.col(ids_col)))
