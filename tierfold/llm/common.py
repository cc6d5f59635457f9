"""Helpers shared by the corpus operators."""

from __future__ import annotations

import hashlib
import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = "abcdefghijklmnopqrstuvwxyz"
#: For str.translate: A-Z only, as the operators lower-case no other letters.
LOWER_AZ = str.maketrans(ASCII_UPPER, ASCII_LOWER)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sha(text: str) -> str:
    return hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest()


def lower_az(col: Column) -> Column:
    return F.translate(col, ASCII_UPPER, ASCII_LOWER)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a session of one machine may do without it."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not found:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = getattr(spark, "_own_shared_dir", None) or tempfile.mkdtemp(prefix="shared_")
        spark._own_shared_dir = found
    return found.rstrip("/")


def _path_of(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where, where.getFileSystem(spark._jsc.hadoopConfiguration())


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: a short lineage that outlives executors. What no uncut() has
    deleted before goes with the session."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    where, system = _path_of(spark, path)
    system.deleteOnExit(where)
    out = spark.read.schema(df.schema).parquet(path)
    out._cut_path = path
    return out


def uncut(*dfs: DataFrame | None) -> None:
    """Delete what cut() wrote, once nothing reads it any more."""
    for df in dfs:
        if path := getattr(df, "_cut_path", None):
            where, system = _path_of(df.sparkSession, path)
            system.delete(where, True)
