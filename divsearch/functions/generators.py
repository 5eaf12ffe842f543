"""Convex generators f and their gradients, as Spark expressions with numpy twins.

A separable generator is a sum of one function ``g`` over the coordinates; improved
(separable) bounds exist only for those.  All expressions index an array column, so a
whole divergence stays inside generated code.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from operator import add

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

INF = float("inf")


def total(terms: list[Column]) -> Column:
    """Sum in chunks, so that generated methods stay short for many coordinates."""
    chunks = [reduce(add, terms[i:i + 16]) for i in range(0, len(terms), 16)]
    return reduce(add, chunks) if chunks else F.lit(0.0)


#: From this many coordinates on, sums of long terms are folds over an index array: unrolled
#: they would pass the limit of a generated method and be interpreted anyway.
UNROLL = 10


def summed(d: int, term: Callable) -> Column:
    """Sum of ``term(i)`` for i below d; i is an int or, in a fold, a column."""
    if d <= UNROLL:
        return total([term(i) for i in range(d)])
    return F.aggregate(F.sequence(F.lit(0), F.lit(d - 1)), F.lit(0.0), lambda acc, i: acc + term(i))


@dataclass(frozen=True)
class Generator:
    """One convex generator.

    ``domain``: ``nonneg`` (data at least 0, queries above 0), ``pos``, ``unit`` (inside
    (0, 1)) or ``real``.  ``inside`` adds a condition on a whole vector; ``np_term`` is the
    term of one coordinate where the plain formula has no value (a centre of 0).
    """

    key: str
    domain: str
    g: Callable[[Column], Column] | None = None
    dg: Callable[[Column], Column] | None = None
    np_g: Callable | None = None
    np_dg: Callable | None = None
    np_inv: Callable | None = None  # inverse of the derivative
    separable: bool = True
    whole: Callable[[Column, int], Column] | None = field(default=None)  # f of non-separable ones
    gradient: Callable[[Column, int], list[Column]] | None = field(default=None)
    inside: Callable[[Column, bool], Column] | None = field(default=None)
    np_term: Callable | None = field(default=None)

    def f(self, x: Column, d: int) -> Column:
        if not self.separable:
            return self.whole(x, d)
        # once a point: with many coordinates a fold leaves the generated method to the scores
        return total([self.g(x[i]) for i in range(d)]) if d <= 32 else summed(d, lambda i: self.g(x[i]))

    def grad(self, x: Column, d: int) -> list[Column]:
        if not self.separable:
            return self.gradient(x, d)
        return [self.dg(x[i]) for i in range(d)]

    def term(self, p: Column, q: Column) -> Column:
        """One coordinate's share of the divergence; at least 0 for exact arithmetic."""
        return self.g(p) - self.g(q) - self.dg(q) * (p - q)

    def in_domain(self, x: Column, query: bool = False) -> Column:
        """Whether all coordinates of an array may occur (NaN and null never may)."""
        def one(v: Column) -> Column:
            finite = v.isNotNull() & ~F.isnan(v) & (F.abs(v) < INF)
            if self.domain == "real":
                return finite
            if self.domain == "unit":
                return finite & (v > 0) & (v < 1)
            return finite & ((v >= 0) if self.domain == "nonneg" and not query else (v > 0))

        ok = F.forall(x, one)
        return F.coalesce(ok & self.inside(x, query) if self.inside else ok, F.lit(False))

    def np_divergence(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Sum over the last axis of the coordinate terms."""
        if not self.separable:
            raise ValueError(f"{self.key} has no coordinate terms")
        if self.np_term:
            return self.np_term(p, q).sum(axis=-1)
        return (self.np_g(p) - self.np_g(q) - self.np_dg(q) * (p - q)).sum(axis=-1)


def _xlogx(t: Column) -> Column:
    return F.when(t > 0, t * F.ln(t)).otherwise(F.lit(0.0))


def _np_xlogx(t):
    t = np.asarray(t, dtype=float)
    return np.where(t > 0, t * np.log(np.where(t > 0, t, 1.0)), 0.0)


def _np_kl(p, q):
    """p ln(p / q) - p + q with its limits where p or q is 0."""
    p, q = np.broadcast_arrays(np.asarray(p, dtype=float), np.asarray(q, dtype=float))
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(p > 0, p * np.log(np.where(p > 0, p, 1.0) / q) - p + q, q)


def mahalanobis(matrix: list[list[float]]) -> Generator:
    """f(x) = x'Ax for a symmetric positive definite A; not separable."""
    a = np.asarray(matrix, dtype=float)
    if a.shape[0] != a.shape[1] or not np.allclose(a, a.T) or np.linalg.eigvalsh(a).min() <= 0:
        raise ValueError("the matrix must be symmetric and positive definite")
    row = lambda x, d, i: total([F.lit(float(a[i, j])) * x[j] for j in range(d)])
    return Generator(
        "mahalanobis", "real", separable=False,
        whole=lambda x, d: total([x[i] * row(x, d, i) for i in range(d)]),
        gradient=lambda x, d: [F.lit(2.0) * row(x, d, i) for i in range(d)])


def _matrix_parts(x: Column) -> tuple[Column, Column, Column, Column]:
    """(mean of the diagonal, half gap, larger and smaller eigenvalue) of packed 2x2."""
    mid, half = (x[0] + x[2]) / 2, (x[0] - x[2]) / 2
    gap = F.sqrt(half * half + x[1] * x[1])
    return mid, gap, mid + gap, F.greatest(mid - gap, F.lit(0.0))


def _matrix_f(x: Column, d: int) -> Column:
    if d != 3:
        raise ValueError("the expression form takes packed 2x2 matrices; use matrices.lift_matrices")
    _, _, big, small = _matrix_parts(x)
    return _xlogx(big) - big + _xlogx(small) - small


def _matrix_gradient(x: Column, d: int) -> list[Column]:
    """Packed log of a positive definite 2x2 matrix, off-diagonal doubled."""
    _, gap, big, small = _matrix_parts(x)
    slope = F.when(gap > 1e-12, (F.ln(big) - F.ln(small)) / (2 * gap)).otherwise(1 / big)
    base = F.ln(big) - slope * big
    return [base + slope * x[0], 2 * slope * x[1], base + slope * x[2]]


def _is_psd(x: Column, query: bool) -> Column:
    """Positive semi-definite (queries: definite), for packed 2x2 matrices."""
    det = x[0] * x[2] - x[1] * x[1]
    return (F.size(x) == 3) & (x[0] >= 0) & (x[2] >= 0) & ((det > 0) if query else (det >= -1e-12))


GENERATORS: dict[str, Generator] = {
    "kl": Generator("kl", "nonneg", _xlogx, lambda t: F.ln(t) + 1, _np_xlogx, lambda t: np.log(t) + 1, lambda s: np.exp(s - 1), np_term=_np_kl),
    "neglog": Generator("neglog", "pos", lambda t: -F.ln(t), lambda t: -1 / t, lambda t: -np.log(t), lambda t: -1 / t, lambda s: -1 / s),
    "sq_euclidean": Generator("sq_euclidean", "real", lambda t: t * t, lambda t: 2 * t, lambda t: t * t, lambda t: 2 * t, lambda s: s / 2),
    "exp": Generator("exp", "real", F.exp, F.exp, np.exp, np.exp, np.log),
    "logistic": Generator(
        "logistic", "unit", lambda t: _xlogx(t) + _xlogx(1 - t), lambda t: F.ln(t) - F.ln(1 - t),
        lambda t: _np_xlogx(t) + _np_xlogx(1 - t), lambda t: np.log(t) - np.log1p(-t), lambda s: 1 / (1 + np.exp(-s))),
    "von_neumann": Generator("von_neumann", "real", separable=False, whole=_matrix_f, gradient=_matrix_gradient, inside=_is_psd),
}


def custom(key: str, g, dg, np_g, np_dg, domain: str = "real", np_inv=None) -> Generator:
    """A separable generator of one's own."""
    return Generator(key, domain, g, dg, np_g, np_dg, np_inv)


def generator(key: str | Generator) -> Generator:
    if isinstance(key, Generator):
        return key
    if key not in GENERATORS:
        raise ValueError(f"unknown generator {key!r}; known: {sorted(GENERATORS)}")
    return GENERATORS[key]
