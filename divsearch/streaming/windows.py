"""Streams: histograms over event-time windows, row-count windows in state, running workload
statistics, and query streams against a static index."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..functions.generators import Generator
from ..operators.search import query_vectors
from ..shipping import remove_at_end, ship_code
from ..storage import shared_folder

EVENT_TYPES = 5


def as_timestamps(events: DataFrame) -> DataFrame:
    """Watermarks need zoned timestamps; the tables hold local ones."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def hour_windows(events: DataFrame, width: str = "6 hours", slide: str | None = "1 hour", late: str = "1 hour") -> DataFrame:
    """(start, event_type, n) per sliding (or, without ``slide``, tumbling) window; rows later
    than the watermark are dropped when streamed.  Works on batches too."""
    win = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(win.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(
        F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """(user_id, start, n, total) per session of a user."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(
        F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select("user_id", F.col("w.start").alias("start"), "n", "total")


def row_windows(rows: DataFrame, categories: int, width: int = 500, step: int = 10) -> DataFrame:
    """Row-count windows of a stream (key, ts, cat): (key, id, counts), one row per window.

    State is a ring of panes per key; a micro-batch's rows of a key are taken in time order,
    so rows must not arrive later than a batch (use a watermark in front)."""
    ship_code(rows.sparkSession)
    panes = width // step
    out = "key string, id bigint, counts array<bigint>"
    state_schema = "done bigint, fill int, ring array<bigint>"

    def advance(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        done, fill, ring = state.get if state.exists else (0, 0, [0] * (panes * categories))
        ring = list(ring)
        rows = pd.concat(list(batches)).sort_values("ts", kind="stable")
        found = []
        for cat in rows["cat"]:
            slot = done % panes
            if fill == 0:
                ring[slot * categories:(slot + 1) * categories] = [0] * categories
            ring[slot * categories + int(cat)] += 1
            fill += 1
            if fill == step:
                done, fill = done + 1, 0
                if done >= panes:
                    found.append((key[0], done - panes, [sum(ring[c::categories]) for c in range(categories)]))
        state.update((done, fill, ring))
        yield pd.DataFrame(found, columns=["key", "id", "counts"])

    return rows.groupBy("key").applyInPandasWithState(advance, out, state_schema, "append", "NoTimeout")


def running_stats(queries: DataFrame, gen: Generator, d: int) -> DataFrame:
    """(dim, pos, neg, n): sums for workload statistics, kept up by a stream of queries."""
    return query_vectors(queries, gen, d).select(F.posexplode("v").alias("dim", "x")).groupBy("dim").agg(
        F.sum(F.greatest("x", F.lit(0.0))).alias("pos"), F.sum(F.least("x", F.lit(0.0))).alias("neg"), F.count(F.lit(1)).alias("n"))


def probe(queries: DataFrame, search: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]):
    """Answer a stream of queries (qid, vec) batch by batch with a static index's search."""
    return queries.writeStream.foreachBatch(lambda batch, n: sink(search(batch), n))


def drain(found: DataFrame, mode: str, report: list | None = None) -> DataFrame:
    """Run a streaming plan over all that its source holds now, and read the outcome back.

    ``append`` keeps every batch's rows, ``complete`` the last batch's.  Batches go to folders
    by number in the shared folder, so that a batch that is run again replaces itself.
    ``report`` collects the progress of batches."""
    if mode not in ("append", "complete"):
        raise ValueError("mode must be append or complete")
    spark = found.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    remove_at_end(spark, base)

    def keep(batch: DataFrame, n: int) -> None:
        batch.withColumn("__batch", F.lit(n).cast("long")).write.mode("overwrite").parquet(f"{base}/out/batch={n}")

    query = found.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    if report is not None:
        report.extend(p for p in query.recentProgress)
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{base}/out")
    if not where.getFileSystem(spark._jsc.sc().hadoopConfiguration()).exists(where):
        return spark.createDataFrame([], found.schema)
    # the folders tell which batches there are, also after a restart of the driver
    schema = StructType([*found.schema.fields, StructField("__batch", LongType())])
    out = spark.read.schema(schema).parquet(f"{base}/out/batch=*")
    if mode == "complete":
        out = out.where(F.col("__batch") == (out.agg(F.max("__batch")).first()[0] or 0))
    return out.drop("__batch")


def late_rows(report: list) -> int:
    """Rows that streaming aggregates dropped because they came after the watermark (combined
    rows of a task count once)."""
    return sum(op.numRowsDroppedByWatermark for p in report for op in p.stateOperators)
