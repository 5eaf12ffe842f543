"""The experiments as functions of a grid: each gives one row per method and setting.

I/O and CPU are deterministic counters (pages, bytes; bounds and exact distances computed),
means over the queries, so that trends can be asserted; CPU seconds come from ``query_cpu`` and
wall seconds from ``build_times``.  The statistics of Q variants come from a workload sample
that shares no query with the measured ones.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.generators import generator
from ..functions.workload import query_stats, weights
from ..operators import costs
from ..operators.balltree import BallTree
from ..operators.costs import bound_of, code_pages, index_of, kth_distances, rtree_cost, scan_pages, va_cost
from ..operators.search import dimension, lift, query_vectors
from ..operators.vafile import VAFile, fit_ranges
from ..sources.fixtures import query_set, workload_sample
from ..storage import stored

MEASURES = ("pages", "bytes", "bounds", "distances")


def _means(cost: DataFrame, method: str, setting: str, pages: str | None, bounds: str, distances: str, page_bytes: int, value: float | None = None) -> DataFrame:
    page = F.avg(pages) if pages else F.lit(None).cast("double")
    out = cost.groupBy("value").agg(page.alias("pages"), F.avg(bounds).alias("bounds"), F.avg(distances).alias("distances")).withColumn("bytes", F.col("pages") * page_bytes)
    at = F.col("value") if value is None else F.lit(float(value))
    return out.select(F.lit(method).alias("method"), F.lit(setting).alias("setting"), at.alias("value"), *[F.round(m, 4).alias(m) for m in MEASURES])


def limits_of(points: DataFrame, queries: DataFrame, gen: str, ks: list[int] | None = None, thetas: list[float] | None = None) -> DataFrame:
    """(value, qid, t): final thresholds of kNN queries (true k-th distances) or range queries."""
    if thetas is None:
        return stored(kth_distances(points, queries, ks, gen), "limits")
    each = [queries.select(F.lit(float(t)).alias("value"), "qid", F.lit(float(t)).alias("t")) for t in thetas]
    return reduce(DataFrame.unionByName, each)


def measure(method: str, points: DataFrame, queries: DataFrame, workload: DataFrame, gen: str, limits: DataFrame, setting: str, value: float | None = None,
            bits: int = 12, page_bytes: int = 4096, build: str = "bulk", ks: list[int] | None = None, thetas: list[float] | None = None, index=None) -> DataFrame:
    """Mean counters of one method, for each value of ``limits`` (or for one given value).
    BBT reads memory: it has no pages, and ``ks`` or ``thetas`` name its searches."""
    if method == "LS":
        n, d = points.count(), dimension(points)
        flat = limits.select("value", F.lit(scan_pages(n, d, page_bytes)).alias("pages"), F.lit(0).alias("b"), F.lit(n).alias("x"))
        return _means(flat, method, setting, "pages", "b", "x", page_bytes, value)
    index = index_of(method, points, workload, gen, bits, page_bytes, build) if index is None else index
    if isinstance(index, BallTree):
        runs = [({"k": k}, k) for k in ks or []] + [({"theta": t}, t) for t in thetas or []]
        each = [index.cost(queries, **how).withColumn("value", F.lit(float(v))) for how, v in runs]
        return _means(reduce(DataFrame.unionByName, each), method, setting, None, "bounds_made", "distances", page_bytes, value)
    if isinstance(index, VAFile):
        return _means(va_cost(index, queries, limits, bound_of(method), page_bytes, False), method, setting, "pages", "bounds_made", "refined", page_bytes, value)
    return _means(rtree_cost(index, queries, limits, bound_of(method)), method, setting, "pages", "bounds_made", "distances", page_bytes, value)


def sweep(points: DataFrame, queries: DataFrame, gen: str, setting: str, values: list, methods: list[str], k: int = 10, theta: float | None = None,
          workload: DataFrame | None = None, **fixed) -> DataFrame:
    """``measure`` over the values of one parameter: k, theta, bits, page_bytes.  An index is
    built once for all values that do not change it; approximation files share their grid's
    ranges over all bits."""
    workload = queries if workload is None else workload
    ks, thetas = (values, None) if setting == "k" else (None, values) if setting == "theta" else ([k], None) if theta is None else (None, [theta])
    limits = limits_of(points, queries, gen, ks, thetas)
    args = (points, queries, workload, gen, limits, setting)
    rows = []
    for m in methods:
        if setting in ("k", "theta"):
            rows.append(measure(m, *args, ks=ks, thetas=thetas, **fixed))
        elif setting == "bits" and m.startswith("V"):
            base = index_of(m, points, workload, gen, bits=1)
            stats = query_stats(query_vectors(workload, gen, base.d)) if "Q" in m else None
            rows += [measure(m, *args, value=b, index=base.regrid(b, stats), **fixed) for b in values]
        elif setting == "page_bytes" and m.startswith("V"):
            # codes do not depend on the page: what is refined is counted once
            index = index_of(m, points, workload, gen, fixed.get("bits", 12))
            cost = stored(va_cost(index, queries, limits, bound_of(m), values[0], False), "cost")
            for v in values:
                pages = F.lit(code_pages(index.n, index.bits, v)) + F.col("refined")
                rows.append(_means(cost.withColumn("pages", pages), m, setting, "pages", "bounds_made", "refined", v, v))
        else:
            rows += [measure(m, *args, value=v, ks=ks, thetas=thetas, **(fixed | {setting: v})) for v in values]
    return reduce(DataFrame.unionByName, rows)


def over_dimensions(make: Callable[[int], DataFrame], gen: str, dims: list[int], methods: list[str], k: int = 10, **fixed) -> DataFrame:
    rows = []
    for d in dims:
        points = make(d)
        queries = query_set(points)
        limits = limits_of(points, queries, gen, [k])
        rows += [measure(m, points, queries, workload_sample(points), gen, limits, "d", d, ks=[k], **fixed) for m in methods]
    return reduce(DataFrame.unionByName, rows)


def over_sizes(points: DataFrame, gen: str, shares: list[float], methods: list[str], k: int = 10, **fixed) -> DataFrame:
    """Data-size ladder: nested shares of the points by md5 of the id."""
    rows = []
    for share in shares:
        part = stored(points.where(F.conv(F.substring(F.md5(F.col("id").cast("string")), 1, 8), 16, 10).cast("double") < share * 4294967296.0), "share", spread=True)
        queries = query_set(part)
        limits = limits_of(part, queries, gen, [k])
        rows += [measure(m, part, queries, workload_sample(part), gen, limits, "share", share, ks=[k], **fixed) for m in methods]
    return reduce(DataFrame.unionByName, rows)


def sizes(points: DataFrame, workload: DataFrame, gen: str, methods: list[str], data: str) -> DataFrame:
    """What each build leaves: (data, method, points, nodes, pages, bytes, bits_a_point)."""
    rows = [costs.index_size(index_of(m, points, workload, gen)).withColumn("method", F.lit(m)) for m in methods]
    return reduce(DataFrame.unionByName, rows).withColumn("data", F.lit(data)).withColumn("bits_a_point", F.round("bits_a_point", 4))


def build_times(points: DataFrame, workload: DataFrame, gen: str, methods: tuple[str, ...] = ("R", "R-BQ", "V", "V-BQ", "BBT")) -> dict[str, float]:
    """Wall seconds to build each index: its tables are written to the shared folder."""
    return {m: costs.timed(lambda m=m: index_of(m, points, workload, gen)) for m in methods}


def build_ratios(seconds: dict[str, float]) -> dict[str, float]:
    """Build seconds of a method over those of another, as the reference states them."""
    pairs = (("BBT", "R"), ("R-BQ", "R"), ("R", "V"))
    return {f"{a}/{b}": seconds[a] / seconds[b] for a, b in pairs if seconds.get(a) and seconds.get(b)}


def query_cpu(code: str, points: DataFrame, gen: str, draws: list[DataFrame], workload: DataFrame, k: int | None = 10, theta: float | None = None, index=None, **options) -> dict[str, float]:
    """CPU seconds a query of a built index: mean, least and greatest over repetitions, each
    with its own draw of queries.  A ball tree's come from its Python functions, others' from
    the executors' task metrics."""
    spark = points.sparkSession
    index = index_of(code, points, workload, gen, **options) if index is None else index
    seen = []
    for queries in draws:
        n = max(1, queries.count())
        if isinstance(index, BallTree):
            total = index.cost(queries, k, theta).agg(F.sum("cpu")).first()[0] or 0.0
        else:
            found = costs.search(index, code, queries, gen, k, theta)
            total = costs.cpu_of(spark, lambda: found.write.format("noop").mode("overwrite").save())
        seen.append(total / n)
    return {"mean": sum(seen) / len(seen), "least": min(seen), "most": max(seen)}


def report_cube(rows: DataFrame) -> DataFrame:
    """Means of a report by method, setting, both and neither."""
    return rows.cube("method", "setting").agg(F.round(F.avg("pages"), 4).alias("pages"), F.count(F.lit(1)).alias("n"), F.grouping_id().alias("grouping"))


def grid_weights(points: DataFrame, workload: DataFrame, gen: str) -> list[float]:
    """Weight of each extended dimension: its range times the workload's mean absolute value."""
    d = dimension(points)
    lifted = lift(points, generator(gen), d)
    return weights(fit_ranges(lifted, d), query_stats(query_vectors(workload, gen, d)))

