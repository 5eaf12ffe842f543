"""Lower and upper bounds of the divergence from any point of a box to a query.

Boxes are arrays ``lo``, ``hi`` over the d coordinates and, last, f.  Queries carry ``q``,
the query vector ``v`` = (minus the gradient at q, 1) and ``offset``.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from .generators import INF, Generator, summed

#: Bounds are widened by this much, relative and absolute, before anything is pruned, as
#: sums in another order may differ in the last digits.
SLACK = 1e-9

BOUNDS = ("naive", "separable", "both")


def naive_bounds(lo: Column, hi: Column, v: Column, offset: Column, d: int, clamp_zero: bool = False) -> tuple[Column, Column]:
    """Extremes of the projection over the whole box, any generator."""
    low = offset + summed(d + 1, lambda i: F.least(v[i] * lo[i], v[i] * hi[i]))
    high = offset + summed(d + 1, lambda i: F.greatest(v[i] * lo[i], v[i] * hi[i]))
    return (F.greatest(low, F.lit(0.0)) if clamp_zero else low), high


def separable_bounds(lo: Column, hi: Column, q: Column, gen: Generator, d: int) -> tuple[Column, Column]:
    """Sums of the extremes of each coordinate's term: convex with its minimum 0 at the
    query, so the least value is at the query moved into the interval and the greatest at
    an end.  An end outside the open domain gives an infinite upper bound."""
    if not gen.separable:
        raise ValueError(f"{gen.key} is not separable: only naive bounds hold")
    floor = 0.0 if gen.domain in ("pos", "unit") else None

    def at(t: Column, i: int, open_value: float) -> Column:
        if gen.domain == "nonneg":  # cells are a hair wider than their points
            t = F.greatest(t, F.lit(0.0))
        value = gen.term(t, q[i])
        if floor is not None:
            value = F.when(t <= floor, F.lit(open_value)).otherwise(value)
        if gen.domain == "unit":
            value = F.when(t >= 1.0, F.lit(open_value)).otherwise(value)
        return value

    low = summed(d, lambda i: F.greatest(gen.term(F.least(F.greatest(q[i], lo[i]), hi[i]), q[i]), F.lit(0.0)))
    high = summed(d, lambda i: F.greatest(at(lo[i], i, INF), at(hi[i], i, INF)))
    return low, high


def box_bounds(lo: Column, hi: Column, q: Column, v: Column, offset: Column, gen: Generator, d: int, bound: str = "both") -> tuple[Column, Column]:
    """The chosen bounds, widened by the slack."""
    if bound not in BOUNDS:
        raise ValueError(f"bound must be one of {BOUNDS}")
    if bound == "both" and not gen.separable:
        bound = "naive"
    if bound == "naive":
        low, high = naive_bounds(lo, hi, v, offset, d)
    elif bound == "separable":
        low, high = separable_bounds(lo, hi, q, gen, d)
    else:
        (l0, h0), (l1, h1) = naive_bounds(lo, hi, v, offset, d), separable_bounds(lo, hi, q, gen, d)
        low, high = F.greatest(l0, l1), F.least(h0, h1)
    # each is named once, to keep generated code short; a negative lower bound stays negative,
    # which is below any divergence
    return low * (1 - SLACK) - SLACK, high * (1 + SLACK) + SLACK


def stationary_point(lo: float, hi: float, s: float, np_dg, iters: int = 60) -> float:
    """Where g'(x) = s inside an interval, by bisection; the nearer end if nowhere.  Kept as
    a check: the point is the query's own coordinate for every separable generator."""
    if np_dg(lo) >= s:
        return lo
    if np_dg(hi) <= s:
        return hi
    for _ in range(iters):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if np_dg(mid) < s else (lo, mid)
    return (lo + hi) / 2


def implied_bounds(q: np.ndarray, theta: float, gen: Generator) -> tuple[np.ndarray, np.ndarray]:
    """Per coordinate the interval outside which its term alone exceeds ``theta``; ``q`` is an
    array of any shape.

    Terms are never negative, so no answer of a range query lies outside; as plain
    comparisons the intervals reach the Parquet scan and skip row groups.  An end is open
    (infinite, or the end of the domain) where terms stay within theta as far as doubles go."""
    if not gen.separable:
        raise ValueError(f"{gen.key} is not separable")
    q = np.asarray(q, dtype=float)
    least, most = {"real": (-math.inf, math.inf), "unit": (0.0, 1.0)}.get(gen.domain, (0.0, math.inf))

    def within(x: np.ndarray) -> np.ndarray:
        return gen.np_divergence(x[..., None], q[..., None]) <= theta  # False for NaN

    def end(limit: float) -> np.ndarray:
        inside, outside = q.copy(), np.full(q.shape, limit)
        if math.isinf(limit):  # steps of doubling size until a term is beyond theta
            step, near = np.maximum(np.abs(q), 1e-3) * 1e-3, np.ones(q.shape, dtype=bool)
            for _ in range(1100):
                trial = np.where(near, inside + math.copysign(1.0, limit) * step, inside)
                near &= within(trial) & np.isfinite(trial)
                inside, outside = np.where(near, trial, inside), np.where(near, outside, np.where(np.isinf(outside), trial, outside))
                step = step * 2
                if not near.any():
                    break
        open_end = ~np.isfinite(outside) | within(outside)
        far = np.where(open_end, inside, outside)
        for _ in range(120):
            mid = inside + (far - inside) / 2
            ok = within(mid)
            inside, far = np.where(ok, mid, inside), np.where(ok, far, mid)
        return np.where(open_end, limit, far)

    with np.errstate(all="ignore"):
        low, high = end(least), end(most)
    width = SLACK * (1 + np.abs(q))
    return low - width, high + width


def implied_intervals(q: list[float], theta: float, gen: Generator) -> list[tuple[float, float]]:
    """``implied_bounds`` of one query."""
    low, high = implied_bounds(np.array(q, dtype=float), theta, gen)
    return [(float(a), float(b)) for a, b in zip(low, high)]
