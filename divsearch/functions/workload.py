"""Query-workload statistics, expected distortion of boxes, and bit allocation.

Per dimension of the query vector the workload keeps the mean of its positive parts and the
mean of its negative parts, so that their difference is the mean absolute value and the
expected gap of naive bounds is exact.  Sums and counts merge by addition.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .generators import total


@dataclass(frozen=True)
class QueryStats:
    """d + 1 pairs of sums over ``n`` queries (``n`` is a weight where old queries decay)."""

    pos: tuple[float, ...]
    neg: tuple[float, ...]
    n: float

    @property
    def a_pos(self) -> list[float]:
        return [x / self.n for x in self.pos]

    @property
    def a_neg(self) -> list[float]:
        return [x / self.n for x in self.neg]

    @property
    def weight(self) -> list[float]:
        return [(p - m) / self.n for p, m in zip(self.pos, self.neg)]

    def merge(self, other: "QueryStats", keep: float = 1.0) -> "QueryStats":
        """Add another sample; ``keep`` below 1 makes this one's queries fade."""
        return QueryStats(
            tuple(keep * a + b for a, b in zip(self.pos, other.pos)), tuple(keep * a + b for a, b in zip(self.neg, other.neg)), keep * self.n + other.n)


def stats_table(vectors: DataFrame) -> DataFrame:
    """(dim, a_pos, a_neg, n) of a table with query vectors ``v``; dim counts from 0."""
    return vectors.select(F.posexplode("v").alias("dim", "x")).groupBy("dim").agg(
        F.avg(F.greatest("x", F.lit(0.0))).alias("a_pos"), F.avg(F.least("x", F.lit(0.0))).alias("a_neg"), F.count(F.lit(1)).alias("n"))


def query_stats(vectors: DataFrame) -> QueryStats:
    """The statistics on the driver: d + 1 rows."""
    rows = sorted(stats_table(vectors).collect(), key=lambda r: r["dim"])
    if not rows:
        raise ValueError("no queries to take statistics from")
    n = rows[0]["n"]
    return QueryStats(tuple(r["a_pos"] * n for r in rows), tuple(r["a_neg"] * n for r in rows), float(n))


def expected_distortion(lo: Column, hi: Column, stats: QueryStats) -> Column:
    """Expected gap of naive bounds over the workload, from the statistics alone."""
    return total([(hi[i] - lo[i]) * F.lit(w) for i, w in enumerate(stats.weight)])


def diagonal(lo: Column, hi: Column, d: int) -> Column:
    """Euclidean diagonal of the box over its first ``d`` coordinates."""
    return F.sqrt(total([(hi[i] - lo[i]) * (hi[i] - lo[i]) for i in range(d)]))


def weights(ranges: list[tuple[float, float]], stats: QueryStats) -> list[float]:
    return [(hi - lo) * w for (lo, hi), w in zip(ranges, stats.weight)]


def allocate_bits_real(w: list[float], bits: int) -> list[float]:
    """Closed form: may be negative; zero weights are undefined."""
    if min(w) <= 0:
        raise ValueError("the closed form needs positive weights")
    logs = [math.log2(x) for x in w]
    return [x + (bits - sum(logs)) / len(w) for x in logs]


def allocate_bits(w: list[float], bits: int, most: int = 16) -> list[int]:
    """Whole bits: each goes where the interval width still weighs most (lowest dimension on
    ties).  Optimal, as the cost is a sum of convex functions.  Zero weights get no bits."""
    out, left = [0] * len(w), list(w)
    for _ in range(bits):
        free = [i for i in range(len(w)) if out[i] < most and left[i] > 0]
        if not free:
            break
        i = max(free, key=lambda j: (left[j], -j))
        out[i] += 1
        left[i] /= 2
    return out


def grid_distortion(w: list[float], bits: list[int]) -> float:
    """Expected distortion of any cell of an equal-width grid."""
    return sum(x * 2.0 ** -b for x, b in zip(w, bits))
