"""SQL surface: scalar functions and a table function, registered on a session."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..functions.generators import generator
from ..shipping import ship_code

#: Bodies of the scalar SQL functions over two arrays p and q (expressions, so that the
#: optimiser sees through them).
BODIES = {
    "bregman_kl": "aggregate(zip_with(p, q, (x, y) -> IF(x > 0, x * ln(x / y), 0D) - x + y), 0D, (a, t) -> a + t)",
    "bregman_neglog": "aggregate(zip_with(p, q, (x, y) -> x / y - ln(x / y) - 1), 0D, (a, t) -> a + t)",
    "bregman_sq": "aggregate(zip_with(p, q, (x, y) -> (x - y) * (x - y)), 0D, (a, t) -> a + t)",
}


def register(spark: SparkSession) -> None:
    """Temporary functions bregman_kl, bregman_neglog, bregman_sq, the aggregate function
    ``nearest_k(distance, id, k)`` and the table function ``hist_windows(counts, width)``."""
    for name, body in BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(p ARRAY<DOUBLE>, q ARRAY<DOUBLE>) RETURNS DOUBLE RETURN {body}")

    class HistWindows:
        """Sums of every ``width`` neighbouring elements of an array."""

        def eval(self, counts: list, width: int) -> Iterator[tuple[int, float]]:
            for i in range(len(counts) - width + 1):
                yield i, float(sum(counts[i:i + width]))

    spark.udtf.register("hist_windows", F.udtf(HistWindows, returnType="at int, total double"))
    spark.udf.register("nearest_k", nearest_k())


def nearest_k():
    """An aggregate function: nearest_k(distance, id, k) is the array of the k nearest, as
    structs (distance, id) in order.  Groups should be cut to k rows a task before (``top_k``)."""
    @F.pandas_udf("array<struct<distance: double, id: bigint>>")
    def nearest(distance: pd.Series, id: pd.Series, k: pd.Series) -> list:
        rows = sorted((round(float(d), 9), int(i), float(d)) for d, i in zip(distance, id))
        return [{"distance": d, "id": i} for _, i, d in rows[:int(k.iloc[0]) if len(k) else 0]]

    return nearest


def register_probe(spark: SparkSession, gen: str) -> None:
    """The table function ``knn_probe(TABLE(points), q, k)`` over points (id, vec): every task
    keeps the k nearest of its points; the k least of all are the answer."""
    from heapq import nsmallest

    ship_code(spark)
    divergence = generator(gen).np_divergence

    class KnnProbe:
        def __init__(self):
            self.held, self.k = [], 0

        def eval(self, point: Row, q: list, k: int):
            self.k = k
            x = float(max(divergence(np.array(point["vec"]), np.array(q)), 0.0))
            self.held.append((round(x, 9), point["id"], x))
            if len(self.held) > 1000 + 4 * k:
                self.held = nsmallest(k, self.held)

        def terminate(self):
            for _, i, x in nsmallest(self.k, self.held):
                yield i, x

    spark.udtf.register("knn_probe", F.udtf(KnnProbe, returnType="id bigint, distance double"))


def register_search(spark: SparkSession, name: str, points: DataFrame, gen: str, k: int) -> None:
    """Two temporary SQL table functions over points (id, vec): ``<name>_knn(q)``, the ``k``
    nearest, and ``<name>_range(q, theta)``.  Both are plain SQL, planned with the query that
    calls them: the first keeps k rows a task."""
    short = {"kl": "kl", "neglog": "neglog", "sq_euclidean": "sq"}
    if gen not in short:
        raise ValueError(f"SQL search knows {sorted(short)}")
    if k <= 0:
        raise ValueError("k must be positive")
    body = BODIES[f"bregman_{short[gen]}"]
    points.select("id", "vec").createOrReplaceTempView(f"{name}_points")
    scored = f"SELECT id, greatest(aggregate(zip_with(vec, {{q}}, {body[body.index('(x, y)'):]}, 0D) AS distance FROM {name}_points"
    for suffix, params, tail in (
            ("knn", "q ARRAY<DOUBLE>", f"ORDER BY round(distance, 9), id LIMIT {k}"), ("range", "q ARRAY<DOUBLE>, theta DOUBLE", f"WHERE distance <= {name}_range.theta")):
        text = scored.format(q=f"{name}_{suffix}.q")
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_{suffix}({params}) RETURNS TABLE(id BIGINT, distance DOUBLE) RETURN SELECT id, distance FROM ({text}) {tail}")
