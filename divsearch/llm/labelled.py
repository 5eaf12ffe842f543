"""Bounded training samples from the ``labels`` table."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, mix64


def is_held_out(id_col: str = "doc_id") -> Column:
    return crc_mod(id_col, 3) == 1


def known_labels(labels: DataFrame, label: str, id_col: str = "doc_id") -> DataFrame:
    """(k, y): the label 0 or 1 of every id that is not held out.  An id with several labels
    counts by its largest; null labels and ids are left out."""
    return (
        labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & ~is_held_out(id_col))
        .groupBy(F.col(id_col).alias("k")).agg(F.max(F.when(F.col(label) > 0, 1).otherwise(0)).alias("y"))
    )


def is_check(key: str = "k") -> Column:
    """A third of the training ids, on which choices are made."""
    return F.pmod(mix64(F.col(key), seed=17), F.lit(3)) == 0


@dataclass
class Sample:
    texts: list[str]
    labels: list[int]
    weights: list[float]  # inverse sampling rate of the row's class
    check: list[bool]


def training_texts(docs: DataFrame, labels: DataFrame, label: str, per_class: int, id_col: str = "doc_id", text_col: str = "text", seed: int = 5) -> Sample:
    """About ``per_class`` documents of each class that are not held out: those of smallest
    hash.  The bound makes the sample fit the driver; the weights undo that the classes are
    drawn at different rates."""
    known = known_labels(labels, label, id_col)
    sizes = {r["y"]: r["count"] for r in known.groupBy("y").count().collect()}
    rates = {y: min(1.0, per_class / n) for y, n in sizes.items()}
    share = F.lit(0)
    for y, rate in rates.items():
        share = F.when(F.col("y") == y, F.lit(int(rate * (1 << 32)))).otherwise(share)
    picked = known.where(F.shiftrightunsigned(mix64(F.col("k"), seed=seed), 32) < share).select("k", "y")
    chosen = {r["k"]: r["y"] for r in picked.collect()}
    if not chosen:
        return Sample([], [], [], [])
    sample = docs.sparkSession.createDataFrame(list(chosen.items()), picked.schema)
    # only id and text are read: other columns may have any name
    slim = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t"))
    rows = slim.join(F.broadcast(sample), F.col("id") == F.col("k")).select("k", "y", "t", is_check().alias("c")).collect()
    rows = sorted((r["k"], r["t"] or "", r["y"], r["c"]) for r in rows)
    return Sample([r[1] for r in rows], [r[2] for r in rows], [1 / rates[r[2]] for r in rows], [r[3] for r in rows])
