"""Baselines from metric search: the Euclidean R-tree, and pruning by the triangle inequality
where it does not hold."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.generators import Generator, summed
from ..functions.workload import QueryStats
from .costs import rtree_cost
from .rtree import RTree
from .search import dimension, divergence, in_blocks, knn_scan


def min_dist(lo: Column, hi: Column, q: Column, d: int) -> Column:
    """Squared distance from a point to a box of plain coordinates."""
    def gap(i):
        return F.greatest(lo[i] - q[i], F.lit(0.0), q[i] - hi[i])

    return summed(d, lambda i: gap(i) * gap(i))


@dataclass(frozen=True)
class EuclideanRTree:
    """An R-tree over plain coordinates: cuts never go along the lifted coordinate and bounds
    come from the d coordinates alone, so that the lower bound is ``min_dist``."""

    tree: RTree

    @staticmethod
    def build(points: DataFrame, page_bytes: int = 4096) -> "EuclideanRTree":
        d = dimension(points)
        plain = QueryStats((1.0,) * d + (0.0,), (0.0,) * (d + 1), 1.0)
        return EuclideanRTree(RTree.build(points, "sq_euclidean", page_bytes, expansion="distortion", stats=plain))

    def knn(self, queries: DataFrame, k: int) -> DataFrame:
        """(qid, id, distance, rank) by squared distance."""
        return self.tree.knn(queries, k, "separable")

    def range(self, queries: DataFrame, theta: float) -> DataFrame:
        return self.tree.range(queries, theta, "separable")

    def cost(self, queries: DataFrame, limits: DataFrame) -> DataFrame:
        return rtree_cost(self.tree, queries, limits, "separable")


def metric_prune_recall(points: DataFrame, queries: DataFrame, k: int, gen: str | Generator, pivots: int = 3) -> DataFrame:
    """(qid, wanted, got): how many of the true k nearest survive pruning by the triangle
    inequality with pivots (the points of least id), which divergences do not obey.

    A point goes when its divergence to some pivot differs from the query's by more than the
    k-th distance."""
    d = dimension(points)
    p = points.orderBy("id").limit(pivots).select(F.col("id").alias("pivot"), F.col("vec").alias("pv"))
    p = F.broadcast(p)
    true = knn_scan(points, queries, k, gen)
    reach = true.groupBy("qid").agg(F.max("distance").alias("t"))
    to_pivot = divergence(F.col("vec"), F.col("pv"), gen, d)
    sides = in_blocks(queries, gen, d, lambda vectors: vectors.select("qid", F.col("q").alias("vec")).join(p, how="cross").select("qid", "pivot", to_pivot.alias("dq")))
    near = true.select("qid", "id").join(points.select("id", "vec"), "id").join(p, how="cross").select("qid", "id", "pivot", to_pivot.alias("dx"))
    gaps = near.join(sides, ["qid", "pivot"]).groupBy("qid", "id").agg(F.max(F.abs(F.col("dx") - F.col("dq"))).alias("gap"))
    return gaps.join(reach, "qid").groupBy("qid").agg(F.count(F.lit(1)).alias("wanted"), F.count_if(F.col("gap") <= F.col("t") + 1e-9).alias("got"))
