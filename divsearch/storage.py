"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from .shipping import remove_at_end


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``; a folder of
    our own only where no setting names one (local tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="divsearch-ck-"))
    return str(sc._jsc.sc().getCheckpointDir().get()).rstrip("/")


#: Files that a small table is spread over at most.
MOST_FILES = 256


def stored(df: DataFrame, label: str = "rows", spread: bool = False) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost
    executors and tells the planner the true size.  Removed when the application ends.

    ``spread`` deals the rows evenly to at least as many files as there are cores, for tables
    of few bytes whose rows mean much work (boxes that meet every query)."""
    if spread:
        df = df.repartition(min(MOST_FILES, df.sparkSession.sparkContext.defaultParallelism))
    path = f"{shared_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    remove_at_end(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
