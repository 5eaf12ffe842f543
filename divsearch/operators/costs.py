"""Cost counters: pages, bytes, bound evaluations, exact distances, pruning, sizes, CPU time.

The page model: a record is 8d bytes, linear scans read whole pages in order, an
approximation file reads its codes in order and then one page per refined point (also counted
as distinct pages), an R-tree reads a page per visited node, the root always, and one more
for each page by which a leaf of equal points overflows.  No cache.

``limits`` tables hold (value, qid, t): the final thresholds of queries at one or more
settings, so that one pass over an index gives the counters of them all.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce
from time import perf_counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import box_bounds
from ..functions.generators import Generator, generator
from ..functions.workload import query_stats
from ..shipping import ship_code
from ..storage import stored
from .balltree import BallTree
from .boxes import block_counts, np_bounds
from .rtree import RTree, page_layout
from .search import MAX_SENT, PAIR_CELLS, PAIR_QUERIES, by_vector, dimension, distinct_blocks, in_blocks, knn_scan, lift, query_vectors, range_scan, weighted
from .vafile import VAFile, cell_box

METHODS = ("LS", "R", "R-B", "R-Q", "R-BQ", "V", "V-B", "V-Q", "V-BQ", "BBT")


def records_a_page(page_bytes: int, d: int) -> int:
    return page_bytes // (8 * d)


def scan_pages(n: int, d: int, page_bytes: int) -> int:
    per = records_a_page(page_bytes, d)
    return -(-n // per) if per else -(-n * 8 * d // page_bytes)


def code_pages(n: int, bits: list[int], page_bytes: int) -> int:
    return -(-n * sum(bits) // (8 * page_bytes))


def kth_distances(points: DataFrame, queries: DataFrame, ks: list[int], gen: str | Generator) -> DataFrame:
    """(value, qid, t): the true k-th distance for each k (the largest there is where there are
    fewer points), by one linear scan."""
    ranked = stored(knn_scan(points, queries, max(ks), gen), "kth")
    each = [ranked.where(F.col("rank") <= k).groupBy("qid").agg(F.max("distance").alias("t")).select(F.lit(float(k)).alias("value"), "qid", "t") for k in ks]
    return reduce(DataFrame.unionByName, each)


def kth_distance(points: DataFrame, queries: DataFrame, k: int, gen: str | Generator) -> DataFrame:
    """(qid, t): the true k-th distance, by linear scan."""
    return kth_distances(points, queries, [k], gen).drop("value")


def _settings(limits: DataFrame) -> DataFrame:
    return limits if "value" in limits.columns else limits.withColumn("value", F.lit(0.0))


def rtree_cost(tree: RTree, queries: DataFrame, limits: DataFrame, bound: str) -> DataFrame:
    """(value, qid, pages, leaves_read, bounds_made, distances): a best-first search visits
    exactly the nodes whose lower bound is within the final threshold, and computes bounds of
    the children of those it visits."""
    c = F.col
    nodes = stored(tree.nodes(), "nodes")
    kids = nodes.where("level > 0").groupBy((c("level") - 1).alias("level"), c("parent").alias("node")).agg(F.count(F.lit(1)).alias("kids"))
    capacity = page_layout(tree.page_bytes, tree.d)[0]
    pages = F.when(c("leaf"), F.ceil(c("n") / capacity)).otherwise(F.lit(1))
    weights = {"pages": pages, "leaves_read": c("leaf").cast("int"), "kids": F.coalesce("kids", F.lit(0)), "distances": F.when(c("leaf"), c("n")).otherwise(0)}
    known = nodes.join(kids, ["level", "node"], "left").select("level", "lo", "hi", *[x.cast("long").alias(n) for n, x in weights.items()])
    known = stored(known, "known", spread=True)
    # the root is read whatever its bound; a tree of no points has none
    always = known.where("level = 0").agg(*[F.sum(n).alias(n) for n in weights]).first()
    root = {n: F.lit(always[n] or 0).cast("long") for n in weights}
    how = "inner" if always["pages"] is None else "left"
    far = stored(_settings(limits), "limits")

    def count(vectors: DataFrame) -> DataFrame:
        found = block_counts(known.where("level > 0"), vectors, far, tree.gen, tree.d, bound, list(weights))
        every = far.select("value", "qid").join(vectors.select("qid"), "qid").join(found, ["value", "qid"], how)
        got = {n: F.coalesce(n, F.lit(0)) + root[n] for n in weights}
        return every.select("value", "qid", got["pages"].alias("pages"), got["leaves_read"].alias("leaves_read"), (got["kids"] + 1).alias("bounds_made"), got["distances"].alias("distances"))

    return in_blocks(queries, tree.gen, tree.d, count, most=MAX_SENT)


def va_cost(va: VAFile, queries: DataFrame, limits: DataFrame, bound: str, page_bytes: int, distinct: bool = True) -> DataFrame:
    """(value, qid, pages, scan_pages, refined, distinct_pages, bounds_made): points whose cell
    is within ``limits`` are refined, each a page access in storage order of ids.  Without
    ``distinct`` pages are not told apart (null): points are only counted."""
    n = va.n
    per = max(1, records_a_page(page_bytes, va.d))
    scan = F.lit(code_pages(n, va.bits, page_bytes)).cast("long")
    lo, hi = cell_box(va.ranges, va.bits)
    far = _settings(limits) if distinct else stored(_settings(limits), "limits")

    def count(vectors: DataFrame) -> DataFrame:
        if distinct:
            reach = far.groupBy("qid").agg(F.max("t").alias("t"))
            met = va._bounds(va.codes, vectors, bound, reach).select("qid", "id", "lb").join(F.broadcast(far), "qid").where("lb <= t")
            refined = met.groupBy("value", "qid").agg(F.count(F.lit(1)).alias("refined"), F.count_distinct(F.floor(F.col("id") / per)).alias("distinct_pages"))
        else:
            cells = va.codes.select(lo.alias("lo"), hi.alias("hi"))
            refined = block_counts(cells, vectors, far, va.gen, va.d, bound, []).select("value", "qid", F.col("boxes").alias("refined"))
        every = far.select("value", "qid").join(vectors.select("qid"), "qid").join(refined, ["value", "qid"], "left")
        zero = F.lit(0).cast("long")
        got = F.coalesce("refined", zero)
        return every.select("value", "qid", (scan + got).alias("pages"), scan.alias("scan_pages"), got.alias("refined"),
                            (F.coalesce("distinct_pages", zero) if distinct else F.lit(None).cast("long")).alias("distinct_pages"), F.lit(n).cast("long").alias("bounds_made"))

    return in_blocks(queries, va.gen, va.d, count, most=None if distinct else MAX_SENT)


def bound_tightness(boxes: DataFrame, queries: DataFrame, gen: Generator, d: int) -> DataFrame:
    """(leaf_id, qid, gap_naive, gap_separable, gap_both)."""
    c = F.col
    gaps = []
    for bound in ("naive", "separable", "both"):
        low, high = box_bounds(c("lo"), c("hi"), c("q"), c("v"), c("offset"), gen, d, bound)
        gaps.append((high - low).alias(f"gap_{bound}"))
    return in_blocks(queries, gen, d, lambda vectors: boxes.join(vectors, how="cross").select("leaf_id", "qid", *gaps))


def bound_violations(points: DataFrame, boxes: DataFrame, queries: DataFrame, gen: Generator, d: int, bound: str) -> DataFrame:
    """(checked, violations): points of boxes whose true distance is outside the bounds.  Equal
    points of a box meet equal queries once, with their numbers.  They carry the ends of their
    box; a task makes the bounds of each box that its rows name once and the distances by matrix
    products, and only counts leave it."""
    ship_code(points.sparkSession)
    grouped = lift(points.groupBy("leaf_id", "vec").agg(F.count(F.lit(1)).alias("copies")), gen, d)
    boxed = stored(grouped.join(boxes.select("leaf_id", "lo", "hi"), "leaf_id").select("leaf_id", "vec", "f", "lo", "hi", "copies"), "boxed", spread=True)

    def count(part: DataFrame) -> DataFrame:
        rows = query_vectors(part, gen, d, "times").select("q", "v", "offset", "times").collect()
        m, times = len(rows), np.array([r["times"] for r in rows], dtype=np.int64)
        sent = points.sparkSession.sparkContext.broadcast((
            np.array([r["q"] for r in rows]).reshape(m, d), np.array([r["v"] for r in rows]).reshape(m, d + 1), np.array([r["offset"] for r in rows])))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            q, v, offset = sent.value
            checked = broken = 0
            width = min(PAIR_QUERIES, max(1, m))
            size = max(1, PAIR_CELLS // width)
            for b in batches:
                n = b.num_rows
                leaf = b.column(0).dictionary_encode().indices.to_numpy()
                order = np.argsort(leaf, kind="stable")
                _, first = np.unique(leaf[order], return_index=True)
                vec, lo, hi = (b.column(i).flatten().to_numpy(zero_copy_only=False).reshape(n, -1)[order] for i in (1, 3, 4))
                x, copies = np.hstack([vec, b.column(2).to_numpy()[order, None]]), b.column(5).to_numpy()[order]
                checked += int(copies.sum()) * int(times.sum())
                for at in range(0, m, width):
                    j = slice(at, at + width)
                    vt = np.ascontiguousarray(v[j].T)
                    for few in range(0, len(first), size):  # boxes at a time
                        starts = first[few:few + size]
                        low, high = np_bounds(lo[starts], hi[starts], q[j], v[j], offset[j], gen, d, bound)
                        ends = np.append(first, n)[few + 1:few + 1 + len(starts)]
                        for k, (a, z) in enumerate(zip(starts, ends)):
                            for i in range(a, z, size):
                                few_x = slice(i, min(z, i + size))
                                dist = x[few_x] @ vt
                                dist += offset[j]
                                broken += weighted((dist < low[k]) | (dist > high[k]), copies[few_x], times[j])
            yield pa.RecordBatch.from_arrays([pa.array([checked], pa.int64()), pa.array([broken], pa.int64())], names=["checked", "violations"])

        return boxed.mapInArrow(run, "checked bigint, violations bigint")

    found = reduce(DataFrame.unionByName, [count(b) for b in distinct_blocks(queries, gen, d)])
    return found.agg(F.sum("checked").alias("checked"), F.sum("violations").alias("violations"))


def empirical_distortion(boxes: DataFrame, queries: DataFrame, gen: Generator, d: int, bound: str = "naive") -> DataFrame:
    """(leaf_id, distortion): mean gap of the bounds over a query sample."""
    c = F.col
    low, high = box_bounds(c("lo"), c("hi"), c("q"), c("v"), c("offset"), gen, d, bound)
    part = in_blocks(queries, gen, d, lambda vectors: boxes.join(vectors, how="cross").groupBy("leaf_id").agg(F.sum(high - low).alias("gap"), F.count(F.lit(1)).alias("m")))
    return part.groupBy("leaf_id").agg((F.sum("gap") / F.sum("m")).alias("distortion"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(wanted, got, recall) of (qid, id) rows."""
    both = truth.select("qid", "id").join(found.select("qid", "id").withColumn("hit", F.lit(1)), ["qid", "id"], "left")
    return both.agg(F.count(F.lit(1)).alias("wanted"), F.count("hit").alias("got")).withColumn("recall", F.col("got") / F.col("wanted"))


def label_agreement(found: DataFrame, labels: DataFrame, query_labels: DataFrame) -> DataFrame:
    """(qid, agreement): share of a query's neighbours with its label."""
    return found.join(labels, "id").join(query_labels.withColumnRenamed("label", "own"), "qid").groupBy("qid").agg(
        F.avg((F.col("label") == F.col("own")).cast("double")).alias("agreement"))


def range_cardinality(found: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, n): answers of each query of a range search, 0 where there are none."""
    return queries.select("qid").join(found.groupBy("qid").agg(F.count(F.lit(1)).alias("n")), "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))


def index_size(index: RTree | VAFile | BallTree, page_bytes: int = 4096) -> DataFrame:
    """(points, nodes, pages, bytes, bits_a_point) of an index in the page model.  The bytes
    are those of boxes, codes or balls, beside the points."""
    c = F.col
    if isinstance(index, RTree):
        capacity = page_layout(index.page_bytes, index.d)[0]
        pages = F.when(c("leaf"), F.ceil(c("n") / capacity)).otherwise(1)
        got = index.nodes().agg(
            F.coalesce(F.sum(F.when(c("leaf"), c("n"))), F.lit(0)).alias("points"), F.count(F.lit(1)).alias("nodes"),
            F.coalesce(F.sum(pages), F.lit(0)).alias("pages"), (F.count(F.lit(1)) * (16 * (index.d + 1) + 8)).alias("bytes"))
    elif isinstance(index, VAFile):
        size = F.ceil(F.count(F.lit(1)) * sum(index.bits) / 8)
        got = index.codes.agg(F.count(F.lit(1)).alias("points"), F.lit(0).cast("long").alias("nodes"), F.ceil(size / page_bytes).alias("pages"), size.alias("bytes"))
    else:
        size = F.count(F.lit(1)) * (8 * (index.d + 1) + 16)
        got = index.balls.agg(
            F.coalesce(F.sum(F.when(c("left") < 0, c("n"))), F.lit(0)).alias("points"), F.count(F.lit(1)).alias("nodes"), F.ceil(size / page_bytes).alias("pages"), size.alias("bytes"))
    return got.withColumn("bits_a_point", F.when(c("points") > 0, 8 * c("bytes") / c("points")).otherwise(0.0))


def index_of(code: str, points: DataFrame, workload: DataFrame, gen: str | Generator, bits: int = 12, page_bytes: int = 4096, build: str = "bulk"):
    """The index of a method code; Q takes its statistics from ``workload``, a sample of the
    queries to come."""
    gen, kind = generator(gen), code.split("-")[0]
    letters = code.partition("-")[2]
    if code not in METHODS:
        raise ValueError(f"method must be one of {METHODS}")
    stats = query_stats(query_vectors(workload, gen, dimension(points))) if "Q" in letters else None
    if kind == "R":
        return RTree.build(points, gen, page_bytes, build, "distortion" if stats else "margin", stats)
    if kind == "V":
        return VAFile.build(points, gen, bits, "workload" if stats else "equal", stats)
    if kind == "BBT":
        return BallTree.build(points, gen)
    return points


def bound_of(code: str) -> str:
    return "both" if "B" in code.partition("-")[2] else "naive"


def search(index, code: str, queries: DataFrame, gen: str | Generator, k: int | None = None, theta: float | None = None) -> DataFrame:
    """kNN (``k``) or range (``theta``) search in a built index."""
    if code == "LS":
        return knn_scan(index, queries, k, gen) if k is not None else range_scan(index, queries, theta, gen)
    extra: tuple = () if code == "BBT" else (bound_of(code),)
    return index.knn(queries, k, *extra) if k is not None else index.range(queries, theta, *extra)


def run_method(code: str, points: DataFrame, queries: DataFrame, gen: str | Generator, k: int | None = None, theta: float | None = None, workload: DataFrame | None = None, **options) -> DataFrame:
    """Build and search by a method code: all answers are exact.  Without a ``workload`` sample
    the queries themselves stand for it.  Ball trees index and ask equal vectors once."""
    workload = queries if workload is None else workload
    if code == "BBT":
        return by_vector(points, queries, k, lambda p, q: search(index_of(code, p, workload, gen, **options), code, q, gen, k, theta))
    return search(index_of(code, points, workload, gen, **options), code, queries, gen, k, theta)


def timed(action: Callable[[], object]) -> float:
    """Wall seconds of an action."""
    began = perf_counter()
    action()
    return perf_counter() - began


def executor_cpu(spark: SparkSession) -> float:
    """CPU seconds of all tasks of the session's application so far (JVM side)."""
    sc = spark.sparkContext
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(i).executorCpuTime() for i in range(stages.size())) / 1e9


def cpu_of(spark: SparkSession, action: Callable[[], object]) -> float:
    """CPU seconds that tasks spend on an action."""
    before = executor_cpu(spark)
    action()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    return executor_cpu(spark) - before


def suggest_method(d: int, n: int) -> str:
    """Trees for few dimensions, approximation files beyond; scans for little data."""
    if n < 10_000:
        return "LS"
    return "R-BQ" if d < 16 else "V-BQ"
