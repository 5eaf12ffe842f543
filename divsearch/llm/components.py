"""Connected components by contraction, all in DataFrame joins.

Each round every vertex points to its smallest neighbour if that is smaller than
itself, pointers are doubled until they reach roots, edges move to the roots, and
inner edges fall away.  At least half of the vertices that still have edges vanish
per round.  Tables are written to the shared folder at each step.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def _roots(edges: DataFrame) -> DataFrame:
    """(v, root) for all vertices of ``edges`` (a, b)."""
    both = edges.union(edges.select("b", "a"))
    tree = materialise(both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("p")), "cc-tree")
    while True:
        up = tree.select(F.col("v").alias("u"), F.col("p").alias("g"))
        tree = materialise(tree.join(up, F.col("p") == F.col("u")).select("v", F.col("g").alias("p"), (F.col("g") != F.col("p")).alias("moved")), "cc-tree")
        if tree.where("moved").isEmpty():
            return tree.select("v", F.col("p").alias("root"))


def connected_components(edges: DataFrame) -> DataFrame:
    """(v, root) for every vertex that occurs in ``edges`` (a, b); the root is a
    vertex of the component.  No edges: an empty table."""
    edges = materialise(edges.where("a <> b").select("a", "b").distinct(), "cc-edges")
    labels = None
    while labels is None or not edges.isEmpty():
        roots = _roots(edges)
        to = roots.select(F.col("v").alias("rv"), F.col("root").alias("rr"))
        if labels is None:
            labels = roots
        else:
            labels = materialise(
                labels.join(to, F.col("root") == F.col("rv"), "left").select("v", F.coalesce("rr", "root").alias("root")), "cc-labels")
        half = edges.join(to, F.col("a") == F.col("rv")).select(F.col("rr").alias("a"), "b")
        edges = materialise(
            half.join(to, F.col("b") == F.col("rv")).select("a", F.col("rr").alias("b")).where("a <> b")
            .select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "cc-edges")
    return labels
