"""Joins Spark has no operator for: intervals and as-of, both safe for hot keys."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import implied_bounds
from ..functions.generators import Generator, generator
from .search import divergence, prepared, query_blocks


def interval_join(points: DataFrame, value: Column, intervals: DataFrame, width: float) -> DataFrame:
    """Rows of ``points`` with every row of ``intervals`` (low, high, ...) that holds ``value``.

    Both sides meet on the number of a bin of ``width``: an interval goes to each bin that it
    touches, the exact test follows.  Choose a width near that of a usual interval."""
    if width <= 0:
        raise ValueError("width must be positive")
    number = lambda x: F.floor(x / F.lit(float(width))).cast("long")
    spread = intervals.where("low <= high").withColumn("__bin", F.explode(F.sequence(number(F.col("low")), number(F.col("high")))))
    return points.withColumn("__x", value).withColumn("__bin", number(F.col("__x"))).join(spread, "__bin").where(
        F.col("__x").between(F.col("low"), F.col("high"))).drop("__x", "__bin", "low", "high")


#: Bins that the range of a coordinate is cut into at most.
MOST_BINS = 1 << 12


def range_join(points: DataFrame, queries: DataFrame, theta: float, gen: str | Generator) -> DataFrame:
    """(qid, id, distance) within ``theta``, by an interval join, block of queries by block.

    The interval that each query implies along one coordinate finds the candidates.  The
    coordinate is the one whose intervals are least against the range of the points; open
    intervals end where the points do."""
    if theta < 0:
        raise ValueError("theta must not be negative")
    gen = generator(gen)
    points, d, n = prepared(points, gen)
    spark = points.sparkSession
    empty = spark.createDataFrame([], "qid bigint, id bigint, distance double")
    if not n:
        return empty
    ends = points.agg(*[fn(F.col("vec")[i]) for i in range(d) for fn in (F.min, F.max)]).first()
    low, high = np.array(ends[0::2]), np.array(ends[1::2])
    found = [empty]
    for block in query_blocks(queries, gen, d):
        rows = block.collect()  # at most a block
        if not rows:
            continue
        a, b = implied_bounds(np.array([r["vec"] for r in rows]), theta, gen)
        a, b = np.maximum(a, low), np.minimum(b, high)
        share = np.maximum(b - a, 0).mean(axis=0) / np.maximum(high - low, 1e-300)
        best = int(np.argmin(share))
        width = max(float(np.maximum(b - a, 0).mean(axis=0)[best]), float(high[best] - low[best]) / MOST_BINS, 1e-12)
        sides = spark.createDataFrame(
            [(r["qid"], r["vec"], float(x), float(y)) for r, x, y in zip(rows, a[:, best], b[:, best])], "qid bigint, q array<double>, low double, high double")
        near = interval_join(points.select("id", "vec"), F.col("vec")[best], sides, width)
        dist = F.greatest(divergence(F.col("vec"), F.col("q"), gen, d), F.lit(0.0))
        found.append(near.select("qid", "id", dist.alias("distance")).where(F.col("distance") <= theta))
    return reduce(DataFrame.unionByName, found)


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, tie: str, slot_seconds: int = 86400) -> DataFrame:
    """Each left row with ``found``, the last right row (a struct) of its key at or before its
    time; null where there is none.  Left columns stay; right rows of equal time go by ``tie``.

    Rows are dealt by key and time slot, so that a hot key is spread over its slots.  What a
    slot inherits is the last right row before it, looked up over one row per key and slot."""
    slot = F.floor(F.unix_timestamp(F.col(time).cast("timestamp")) / slot_seconds).cast("long")
    value = F.struct(*[F.col(c) for c in right.columns])
    r = right.select(F.col(key).alias("__k"), F.col(time).alias("__t"), F.col(tie).alias("__y"), slot.alias("__s"), value.alias("__v")).where(
        F.col("__k").isNotNull() & F.col("__t").isNotNull())
    lft = left.select(F.struct(*[F.col(c) for c in left.columns]).alias("__l"), F.col(key).alias("__k"), F.col(time).alias("__t"), slot.alias("__s"))
    both = lft.unionByName(r, allowMissingColumns=True).withColumn("__side", F.col("__l").isNotNull())
    order = Window.partitionBy("__k", "__s").orderBy("__t", "__side", "__y").rowsBetween(Window.unboundedPreceding, 0)
    inner = both.withColumn("__in", F.last("__v", ignorenulls=True).over(order)).where("__side")
    per = both.groupBy("__k", "__s").agg(F.max_by("__v", F.when(~F.col("__side"), F.struct("__t", "__y"))).alias("__tail"))
    before = Window.partitionBy("__k").orderBy("__s").rowsBetween(Window.unboundedPreceding, -1)
    carry = per.select("__k", "__s", F.last("__tail", ignorenulls=True).over(before).alias("__carry")).where("__carry is not null")
    met = inner.alias("i").join(carry.alias("c"), F.col("i.__k").eqNullSafe(F.col("c.__k")) & F.col("i.__s").eqNullSafe(F.col("c.__s")), "left")
    return met.select("__l.*", F.coalesce("__in", "__carry").alias("found"))
