"""Small helpers that the training-data operators share."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: A side is broadcast only when its counted rows stay under this.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor and the driver share; a folder of our own only where the session names none and is local."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named and not re.match(r"local($|\[)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or "/tmp/checkpoints").rstrip("/")


def cut(df: DataFrame, name: str, *parted: str) -> DataFrame:
    """Write df as a table in the shared folder and read it back: later jobs neither recompute it nor depend on one executor."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.partitionBy(*parted).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if its counted rows are few; otherwise df, and the join shuffles."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def text_key(col: str | Column) -> list[Column]:
    """128 bits that stand for a text (null as empty). Results that depend on the text alone are joined on them."""
    text = F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))
    return [F.xxhash64(text).alias("key_a"), F.xxhash64(F.lit("b"), text).alias("key_b")]


def crc32_mod(col: str, n: int) -> Column:
    """crc32 of an id written as text, modulo n (null id: the empty text)."""
    return F.crc32(F.coalesce(F.col(col).cast("string"), F.lit("")).cast("binary")) % n
