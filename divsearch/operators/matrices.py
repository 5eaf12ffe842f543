"""The von Neumann divergence of symmetric positive semi-definite matrices.

A matrix is its packed upper triangle.  Lifted, it is an ordinary extended point, so scans,
naive bounds, R-trees, approximation files and workload statistics apply; improved bounds do
not.  2x2 matrices stay in expressions (generator ``von_neumann``); larger ones take their
eigenvalues from an Arrow function.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship_code

_SCHEMA = "f double, logs array<double>, trace double"


def unpack(upper, n: int) -> np.ndarray:
    m = np.zeros((n, n))
    m[np.triu_indices(n)] = upper
    return m + np.triu(m, 1).T


def _parts(upper, n: int, eps: float) -> tuple[float, list[float], float]:
    w, u = np.linalg.eigh(unpack(upper, n) + eps * np.eye(n))
    w = np.maximum(w, 0)
    f = float(np.where(w > 0, w * np.log(np.where(w > 0, w, 1)), 0).sum() - w.sum())
    logs = (u * np.log(np.where(w > 0, w, 1e-300))) @ u.T
    rows, cols = np.triu_indices(n)
    return f, [float(logs[i, j] * (1 if i == j else 2)) for i, j in zip(rows, cols)], float(w.sum())


def lift_matrices(points: DataFrame, n: int, column: str = "vec", eps: float = 0.0) -> DataFrame:
    """Add ``f``, ``logs`` (packed log, off-diagonal doubled) and ``trace``; ``eps`` times the
    identity is added where matrices may be singular."""
    ship_code(points.sparkSession)

    @F.pandas_udf(_SCHEMA)
    def parts(m: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([_parts(x, n, eps) for x in m], columns=["f", "logs", "trace"])

    return points.withColumn("__p", parts(column)).select(*points.columns, "__p.*")


def matrix_queries(queries: DataFrame, n: int, eps: float = 0.0) -> DataFrame:
    """(qid, q, v, offset) for the projection: tr(Y log Y) - f(Y) is the trace of Y."""
    return lift_matrices(queries, n, eps=eps).select(
        "qid", F.col("vec").alias("q"), F.concat(F.transform("logs", lambda x: -x), F.array(F.lit(1.0))).alias("v"), F.col("trace").alias("offset"))


def matrix_divergence(x, y, n: int) -> float:
    """tr(X log X - X log Y - X + Y) of two packed matrices, in numpy."""
    a, b = unpack(x, n), unpack(y, n)

    def log(m):
        w, u = np.linalg.eigh(m)
        return (u * np.log(np.where(w > 0, w, 1))) @ u.T

    return float(np.trace(a @ log(a) - a @ log(b) - a + b))
