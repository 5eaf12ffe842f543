"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import remove_at_end, ship_code  # noqa: F401  (used by the operators)

#: ASCII white space: space and U+0009 to U+000D (fixed values of the contracts).
SPACE_CHARS = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    A folder of our own is made only where the setting is absent (local tests).
    """
    sc = spark.sparkContext
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    current = sc._jsc.sc().getCheckpointDir()
    if not current.isDefined():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="divsearch-ck-"))
        current = sc._jsc.sc().getCheckpointDir()
    return str(current.get()).rstrip("/")


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives
    lost executors, and gives the planner the true size of the table."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    remove_at_end(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def crc_mod(key: str, mod: int) -> Column:
    """crc32 of the key written as text, modulo ``mod``; a null key counts as ''."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % mod


def mix64(*cols: Column, seed: int = 0) -> Column:
    """Order-free pseudo-random 64-bit value of some columns."""
    return F.xxhash64(*cols, F.lit(seed))


def word_count(text: Column) -> Column:
    """Number of runs of characters that are not ASCII white space; null is 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
