"""Cutting byte and text streams into blocks, and fingerprints of blocks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import UserDefinedTableFunction


def _exploded(df: DataFrame, file_cols: list[str], pieces: Column) -> DataFrame:
    out = df.select(*file_cols, F.posexplode(pieces).alias("block_no", "payload"))
    return out.withColumn("n_bytes", F.octet_length("payload").cast("long"))


def chunk_fixed(df: DataFrame, file_cols: list[str], payload: str, size: int) -> DataFrame:
    """(file_cols, block_no, payload, n_bytes): pieces of `size` characters, the last may be shorter; an empty or null payload has none."""
    return _exploded(df, file_cols, F.regexp_extract_all(F.col(payload), F.lit(f"(?s).{{1,{size}}}"), F.lit(0)))


def chunk_delimited(df: DataFrame, file_cols: list[str], payload: str, sep: str = "\n") -> DataFrame:
    """Pieces between separators, which are left out; an empty or null payload has none."""
    found = F.split(F.col(payload), F.concat(F.lit(r"\Q"), F.lit(sep), F.lit(r"\E")), -1)
    return _exploded(df.where(F.length(payload) > 0), file_cols, found)


GEAR_A, GEAR_B = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F
GEAR = [(i * GEAR_A + (i * i + 1) * GEAR_B) & (1 << 64) - 1 for i in range(256)]
GEAR_LOW = np.array([g & 0xFFFFFFFF for g in GEAR], np.uint32)


#: Bits of the rolling hash that say where to cut, from this one up.
CUT_BIT = 20


def content_cuts(data: bytes, least: int, average: int, most: int) -> list[int]:
    """Ends of blocks: where a shift-and-add hash of the last bytes has log2(average) zero bits, between least and most.

    The hashes of all places come from five sums of shifted arrays: one holds for runs of 2, 4, 8, 16 and 32 bytes. The bits
    looked at lie below 2^32, so that older bytes have left them.
    """
    bits = average.bit_length() - 1
    if CUT_BIT + bits > 32:
        raise ValueError("an average beyond 4096 bytes needs wider sums")
    h = GEAR_LOW[np.frombuffer(data, np.uint8)]
    for k in (1, 2, 4, 8, 16):
        h[k:] += h[:-k] << np.uint32(k)
    ends = np.nonzero((h & np.uint32(((1 << bits) - 1) << CUT_BIT)) == 0)[0] + 1
    out, start, n = [], 0, len(data)
    while start < n:
        k = np.searchsorted(ends, start + least)
        end = min(int(ends[k]) if k < len(ends) else n, start + most, n)
        out.append(end)
        start = end
    return out


def chunk_content_defined(df: DataFrame, file_cols: list[str], payload: str, least: int = 64, average: int = 256, most: int = 1024) -> DataFrame:
    """Pieces of UTF-8 bytes cut where the content says so; n_bytes is between least and most but for the last piece."""

    @F.pandas_udf("array<binary>")
    def cut(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            out = []
            for t in texts:
                data = b"" if t is None else t if isinstance(t, bytes) else t.encode()
                ends = content_cuts(data, least, average, most)
                out.append([data[a:b] for a, b in zip([0, *ends], ends, strict=False)])
            yield pd.Series(out)

    return _exploded(df, file_cols, cut(F.col(payload)))


def fingerprint(col: Column | str, algo: str = "sha256") -> Column:
    """Binary fingerprint; xxhash64 is for cost models only, as its collisions are not negligible."""
    c = F.col(col) if isinstance(col, str) else col
    if algo == "sha256":
        return F.unhex(F.sha2(c.cast("binary"), 256))
    if algo == "sha1":
        return F.unhex(F.sha1(c.cast("binary")))
    if algo == "xxhash64":
        return F.unhex(F.lpad(F.hex(F.xxhash64(c)), 16, "0"))
    raise ValueError(f"unknown fingerprint {algo}")


def hexed(col: Column | str) -> Column:
    return F.lower(F.hex(col))


def bucket_of(fp: Column | str, n_buckets: int) -> Column:
    """Bucket of a binary fingerprint by its first bits, which are uniform already: 16, or 32 for many buckets."""
    width = 2 if n_buckets <= 4096 else 4
    return (F.conv(F.hex(F.substring(fp, 1, width)), 16, 10).cast("long") % n_buckets).cast("int")


def check_chunk_contract(manifest: DataFrame) -> DataFrame:
    """(scope, n_systems, n_contracts, ok): systems that share an index must cut and hash alike.

    manifest: scope, system_id, chunker, algo.
    """
    kinds = F.count_distinct("chunker", "algo")
    return manifest.groupBy("scope").agg(F.count_distinct("system_id").alias("n_systems"), kinds.alias("n_contracts")).withColumn("ok", F.col("n_contracts") == 1)


def chunk_text_udtf(spark: SparkSession, name: str = "chunk_text") -> UserDefinedTableFunction:
    """Register the table function name(payload, size) → (block_no, payload), for LATERAL in SQL."""

    class Chunks:
        def eval(self, payload: str, size: int):
            for k in range(0, len(payload or ""), size):
                yield k // size, payload[k : k + size]

    made = F.udtf(Chunks, returnType=T.StructType([T.StructField("block_no", T.IntegerType()), T.StructField("payload", T.StringType())]))
    spark.udtf.register(name, made)
    return made
