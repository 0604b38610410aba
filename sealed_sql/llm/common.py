"""Shared helpers: table access, the shared work folder, and the word definition used by every word-based operator."""

from __future__ import annotations

import string
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..cluster import ship

__all__ = ["ship"]

#: A word: a run of letters and digits of lower-cased ASCII, and of anything beyond ASCII.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BETWEEN_WORDS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a fresh temporary one where it is unset (single-machine tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="sealed-sql-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage: write df to the shared folder and read it back, so a lost executor costs one stage at most."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only; null becomes the empty text."""
    return F.translate(F.coalesce(c.cast("string"), F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def words(c: Column) -> Column:
    """All words of a text in order, JVM-side."""
    return F.array_remove(F.split(ascii_lower(c), BETWEEN_WORDS), "")


#: Rows of one key that may meet in one task.
HOT = 10_000


def join_per_key(big: DataFrame, small: DataFrame, key: str, count: str, spread: str) -> DataFrame:
    """Left join of big with small, which has a row per key and in ``count`` how many rows of big have it.

    Keys of more than HOT rows, of which there are at most rows / HOT, are broadcast, so no task gets all rows of a hot key; rows that have
    found their key there are dealt by ``spread`` in the other join.
    """
    new = [c for c in small.columns if c not in (key, count)]
    hot = small.where(F.col(count) > HOT).select(F.col(key).alias("__hk"), F.struct(*new).alias("__hot"))
    rest = small.where(F.col(count) <= HOT).select(F.col(key).alias("__rk"), F.xxhash64(key).alias("__rh"), F.struct(*new).alias("__rest"))
    out = big.join(F.broadcast(hot), F.col(key) == F.col("__hk"), "left")
    out = out.withColumn("__h", F.when(F.col(key).isNull() | F.col("__hk").isNotNull(), F.xxhash64(spread, F.lit(1))).otherwise(F.xxhash64(key)))
    out = out.join(rest, (F.col("__h") == F.col("__rh")) & (F.col(key) == F.col("__rk")), "left")
    return out.select(*big.columns, *[F.coalesce(f"__hot.{c}", f"__rest.{c}").alias(c) for c in new])


def row_key(text: str = "text") -> Column:
    """Tells apart rows that share a doc_id; equal for equal texts, so repeated rows get equal results."""
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")), F.col(text).isNull())
