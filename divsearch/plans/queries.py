"""The driver's queries over the given tables, and their oracles."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import naive_bounds, separable_bounds
from ..functions.generators import generator
from ..functions.workload import allocate_bits, allocate_bits_real, diagonal, expected_distortion, grid_distortion, query_stats, stats_table
from ..operators import costs
from ..operators.baselines import EuclideanRTree, metric_prune_recall
from ..operators.joins import asof_join, range_join
from ..operators.matrices import lift_matrices, matrix_queries
from ..operators.rtree import RTree, box_table
from ..operators.search import divergence, flat, gram_scores, in_blocks, knn_scan, lift, metric_violations, query_vectors, range_by_intervals, scored, top_k
from ..operators.vafile import VAFile, code_text, encode, fit_ranges
from ..sources import datasource, sqlapi
from ..sources import fixtures as fx
from ..sources.tables import read_index, write_rtree, write_va
from ..storage import shared_folder, stored
from ..shipping import remove_at_end
from ..streaming.windows import as_timestamps, drain, hour_windows, row_windows, running_stats, sessions
from . import experiments as ex
from . import oracle as sql

Query = Callable[[SparkSession, str], DataFrame]
K, THETA = 10, 0.02
GRID_BITS, GRID_K, GRID_THETA, GRID_PAGES = [4, 6, 8, 10, 12, 14], [5, 10, 20, 40, 80], [0.005, 0.01, 0.02, 0.04, 0.08], [4096, 8192, 16384, 32768]
GRID_D, GRID_SHARES = [2, 4, 8, 16, 32], [0.2, 0.4, 0.6, 0.8, 1.0]
CODES = ("R", "R-BQ", "V", "V-BQ", "BBT")
#: Rows that a task of the seeded source makes.
SOURCE_ROWS = 200_000
_made: dict[tuple, DataFrame] = {}


def once(key: str, make: Query) -> Query:
    """A data set that is made once an application and kept in the shared folder."""
    def run(s: SparkSession, d: str) -> DataFrame:
        at = (s.sparkContext.applicationId, d, key)
        if at not in _made:
            _made[at] = make(s, d)
        return _made[at]

    return run


def customer_ids(s: SparkSession, d: str) -> DataFrame:
    return fx.read(s, d, "customer").select(F.col("c_custkey").alias("id"))


letters = once("letters", lambda s, d: fx.letter_hist(fx.read(s, d, "documents"), "doc_id", "text"))
fields = once("fields", fx.customer_fields)
smooth_fields = once("smooth", lambda s, d: fx.hop_average(fields(s, d), fx.co_customers(s, d), 10, 8))
packets = once("packets", fx.ship_windows)
boxes4 = once("boxes4", fx.lineitem_box)
clustered = once("clustered", lambda s, d: fx.md5_mixture(fx.order_ids(s, d), 8))
spectrum = once("spectrum", fx.user_spectrum)


def small_clustered(n: int) -> Query:
    """The mixture, keyed by customers."""
    return once(f"clustered{n}", lambda s, d: fx.md5_mixture(customer_ids(s, d), n))


def small_uniform(n: int) -> Query:
    return once(f"uniform{n}", lambda s, d: fx.md5_uniform(customer_ids(s, d), n))


def answer(found: DataFrame) -> DataFrame:
    """Search results with distances to 6 digits."""
    cols = ["qid", "id"] + (["rank"] if "rank" in found.columns else [])
    return found.select(*cols, (F.round("distance", 6) + 0.0).alias("distance"))


def _search(make: Query, code: str, gen: str, k: int | None = K, theta: float | None = None, **options) -> Query:
    """Every point whose id is divisible by 20 as a query against all points."""
    def run(s: SparkSession, d: str) -> DataFrame:
        points = make(s, d)
        return answer(costs.run_method(code, points, fx.query_set(points), gen, k, theta, fx.workload_sample(points), **options))

    return run


def bench_knn(s: SparkSession, d: str) -> DataFrame:
    """Benchmark items as queries against documents."""
    queries = fx.letter_hist(fx.read(s, d, "benchmark"), "item_id", "text").select(F.col("id").alias("qid"), "vec")
    return answer(knn_scan(letters(s, d), queries, 3, "kl"))


def matrix_knn(s: SparkSession, d: str) -> DataFrame:
    points = fx.user_matrix(s, d)
    return answer(knn_scan(points, fx.query_set(points), 5, "von_neumann"))


def matrix3_knn(s: SparkSession, d: str) -> DataFrame:
    """Covariances of three measures: 3x3 matrices, eigenvalues from an Arrow function."""
    points = fx.user_matrix3(s, d)
    lifted = lift_matrices(points, 3).select("id", "vec", "f")
    return answer(top_k(scored(lifted, F.broadcast(matrix_queries(fx.query_set(points), 3)), 6), 5))


def pairs(gen: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        points = letters(s, d)
        value = F.greatest(divergence(F.col("vec"), F.col("q"), gen, 26), F.lit(0.0))
        met = in_blocks(fx.query_set(points), gen, 26, lambda v: points.join(v.select("qid", "q"), how="cross").select("qid", "id", value.alias("d")))
        return met.select("qid", "id", (F.round("d", 6) + 0.0).alias("distance"))

    return run


def grams(s: SparkSession, d: str) -> DataFrame:
    """Products of extended points and query vectors: the divergence less the query's offset."""
    points = fields(s, d)
    return gram_scores(points, fx.query_set(points), "kl").select("qid", "id", (F.round("score", 6) + 0.0).alias("score"))


def zero_knn(code: str) -> Query:
    """Distributions with zeros (KL takes zeros in points), queries without."""
    def run(s: SparkSession, d: str) -> DataFrame:
        points, queries = zero_points(s, d), fx.query_set(fields(s, d))
        return answer(costs.run_method(code, points, queries, "kl", K, workload=fx.workload_sample(fields(s, d))))

    return run


def _zeros(s: SparkSession, d: str) -> DataFrame:
    kept = [b for b in range(8) if b != 3]
    some = fx.field_counts(s, d).where(reduce(lambda x, y: x + y, [F.col(f"n{b}") for b in kept]) > 0)
    return stored(some.select("id", fx.smoothed([F.col(f"n{b}") if b in kept else F.lit(0) for b in range(8)], 0.0).alias("vec")), "zeros")


zero_points = once("zeros", _zeros)


def letters_hist(s: SparkSession, d: str) -> DataFrame:
    return letters(s, d).select("id", *[F.round(F.col("vec")[i], 6).alias(f"v{i}") for i in range(26)])


def letters_lift(s: SparkSession, d: str) -> DataFrame:
    return lift(letters(s, d), "kl", 26).select("id", F.round("f", 6).alias("f"))


def interval_range(s: SparkSession, d: str) -> DataFrame:
    """Range search of single queries by implied intervals on flat columns."""
    points = fields(s, d)
    table = flat(points, 8)
    parts = [range_by_intervals(table, list(r["vec"]), THETA, "kl").select(F.lit(r["qid"]).alias("qid"), "id", "distance")
             for r in fx.query_sample(points, 3).collect()]
    return answer(reduce(DataFrame.unionByName, parts))


def violations(s: SparkSession, d: str) -> DataFrame:
    """How many distances lie below or above the bounds of their box: none may."""
    points = fields(s, d)
    boxed = lift(points, "kl", 8).withColumn("leaf_id", F.col("id") % 50)
    boxes = box_table(boxed, ["leaf_id"], 8)
    parts = [costs.bound_violations(boxed, boxes, fx.query_set(points), generator("kl"), 8, b).withColumn("bound", F.lit(b)) for b in ("naive", "separable", "both")]
    return reduce(DataFrame.unionByName, parts)


def tightness(s: SparkSession, d: str) -> DataFrame:
    """Mean gaps of the three bounds over boxes of customers grouped by id mod 50."""
    points = fields(s, d)
    boxes = box_table(lift(points, "kl", 8).withColumn("leaf_id", F.col("id") % 50), ["leaf_id"], 8)
    gaps = costs.bound_tightness(boxes, fx.query_set(points), generator("kl"), 8)
    return gaps.groupBy("leaf_id").agg(*[F.round(F.avg(f"gap_{b}"), 5).alias(b) for b in ("naive", "separable", "both")])


def band_boxes(s: SparkSession, d: str) -> DataFrame:
    """Naive and separable bounds of boxes of customers grouped by id mod 50."""
    points = lift(fields(s, d), "kl", 8)
    boxes = box_table(points.withColumn("leaf_id", F.col("id") % 50), ["leaf_id"], 8)
    c = F.col
    nl, nh = naive_bounds(c("lo"), c("hi"), c("v"), c("offset"), 8)
    sl, sh = separable_bounds(c("lo"), c("hi"), c("q"), generator("kl"), 8)
    values = [(F.round(x, 5) + 0.0).alias(n) for n, x in (("naive_lb", nl), ("naive_ub", nh), ("sep_lb", sl), ("sep_ub", sh))]
    return in_blocks(fx.query_set(points.select("id", "vec")), "kl", 8, lambda v: boxes.join(v, how="cross").select("leaf_id", "qid", *values))


BAND_SQL = (
    f"WITH pts AS MATERIALIZED ({sql.FIELDS}), qs AS MATERIALIZED ({sql.asked()}), "
    "ext AS (SELECT id % 50 AS leaf_id, vec, list_sum(list_transform(vec, lambda x: x * ln(x))) AS f FROM pts), "
    "box AS (SELECT leaf_id, " + ", ".join(f"min(vec[{i}]) AS a{i}, max(vec[{i}]) AS b{i}" for i in range(1, 9)) + ", min(f) AS a9, max(f) AS b9 FROM ext GROUP BY 1) "
    "SELECT leaf_id, qid, "
    "round(a9 - list_sum(list_transform(vec, lambda x: x * ln(x))) + " + " + ".join(f"(ln(vec[{i}]) + 1) * vec[{i}] - greatest((ln(vec[{i}]) + 1) * a{i}, (ln(vec[{i}]) + 1) * b{i})" for i in range(1, 9)) + ", 5) + 0.0 AS naive_lb, "
    "round(b9 - list_sum(list_transform(vec, lambda x: x * ln(x))) + " + " + ".join(f"(ln(vec[{i}]) + 1) * vec[{i}] - least((ln(vec[{i}]) + 1) * a{i}, (ln(vec[{i}]) + 1) * b{i})" for i in range(1, 9)) + ", 5) + 0.0 AS naive_ub, "
    "round(" + " + ".join(f"(CASE WHEN vec[{i}] < a{i} THEN a{i} * ln(a{i} / vec[{i}]) - a{i} + vec[{i}] WHEN vec[{i}] > b{i} THEN b{i} * ln(b{i} / vec[{i}]) - b{i} + vec[{i}] ELSE 0 END)" for i in range(1, 9)) + ", 5) + 0.0 AS sep_lb, "
    "round(" + " + ".join(f"greatest(a{i} * ln(a{i} / vec[{i}]) - a{i} + vec[{i}], b{i} * ln(b{i} / vec[{i}]) - b{i} + vec[{i}])" for i in range(1, 9)) + ", 5) + 0.0 AS sep_ub FROM box, qs")


def workload_stats(s: SparkSession, d: str) -> DataFrame:
    points = fields(s, d)
    return stats_table(query_vectors(points.withColumnRenamed("id", "qid"), "kl", 8)).select(
        F.col("dim").cast("int").alias("dim"), F.round("a_pos", 6).alias("a_pos"), (F.round("a_neg", 6) + 0.0).alias("a_neg"), "n")


STATS_SQL = (
    f"WITH pts AS ({sql.FIELDS}), v AS (SELECT unnest(range(0, 9)) AS dim, unnest(list_append(list_transform(vec, lambda x: -ln(x) - 1), 1.0)) AS x FROM pts) "
    "SELECT dim::INT AS dim, round(avg(greatest(x, 0.0)), 6) AS a_pos, round(avg(least(x, 0.0)), 6) + 0.0 AS a_neg, count(*) AS n FROM v GROUP BY 1")


def distortion(s: SparkSession, d: str) -> DataFrame:
    """Estimated and measured distortion of R-tree leaves agree for naive bounds; beside them
    the measured one of separable bounds and the diagonal."""
    points = fields(s, d)
    queries = fx.query_set(points)
    stats = query_stats(query_vectors(queries, "kl", 8))
    tree = RTree.build(points, "kl")
    seen = {b: costs.empirical_distortion(tree.leaves, queries, tree.gen, 8, b).withColumnRenamed("distortion", b) for b in ("naive", "separable")}
    return tree.leaves.join(seen["naive"], "leaf_id").join(seen["separable"], "leaf_id").select(
        "leaf_id", "n", F.round(expected_distortion(F.col("lo"), F.col("hi"), stats), 5).alias("estimated"), F.round("naive", 5).alias("measured"),
        F.round("separable", 5).alias("separable"), F.round(diagonal(F.col("lo"), F.col("hi"), 8), 5).alias("diagonal"))


def distortion_sql() -> str:
    lab = sql.Lab(sql.FIELDS, 8, "kl")
    key = lab.tree("one")
    high = " + ".join(["o", *(f"greatest(v[{i}] * lo[{i}], v[{i}] * hi[{i}])" for i in range(1, 10))])
    low = " + ".join(["o", *(f"least(v[{i}] * lo[{i}], v[{i}] * hi[{i}])" for i in range(1, 10))])
    term = lambda x, i: f"({x} * ln({x}) - g[{i}] + v[{i}] * ({x} - q[{i}]))"
    sep_low = " + ".join(f"greatest({term(f'least(greatest(q[{i}], lo[{i}]), hi[{i}])', i)}, 0.0)" for i in range(1, 9))
    sep_high = " + ".join(f"greatest({term(f'lo[{i}]', i)}, {term(f'hi[{i}]', i)})" for i in range(1, 9))
    wide = lambda h, lo: f"({h}) * (1 + 1e-9) + 1e-9 - (({lo}) * (1 - 1e-9) - 1e-9)"
    last = (
        f"SELECT node AS leaf_id, any_value(n) AS n, round(any_value(est), 5) AS estimated, round(avg({wide(high, low)}), 5) AS measured, round(avg({wide(sep_high, sep_low)}), 5) AS separable, "
        f"round(sqrt(any_value(" + " + ".join(f"(hi[{i}] - lo[{i}]) ** 2" for i in range(1, 9)) + ")), 5) AS diagonal "
        f"FROM (SELECT *, " + " + ".join(f"(hi[{i}] - lo[{i}]) * w[{i}]" for i in range(1, 10)) + f" AS est FROM {key}, (SELECT [" + ", ".join(f"avg(abs(v[{i}]))" for i in range(1, 10)) + "] AS w FROM qs) WHERE lv = 0), qs GROUP BY node")
    return sql.labs([lab], [], last)


def bits(s: SparkSession, d: str) -> DataFrame:
    points = letters(s, d)
    w = ex.grid_weights(points, fx.workload_sample(points), "neglog")
    equal, real, whole = [6] * 27, allocate_bits_real(w, 6 * 27), allocate_bits(w, 6 * 27)
    rows = [(i, float(w[i]), float(real[i]), int(whole[i]), grid_distortion(w, equal), grid_distortion(w, whole)) for i in range(27)]
    found = s.createDataFrame(rows, "dim int, weight double, real_bits double, bits int, equal_distortion double, workload_distortion double")
    return found.select("dim", "bits", *[F.round(c, 4).alias(c) for c in ("weight", "real_bits", "equal_distortion", "workload_distortion")])


def bits_sql() -> str:
    lab = sql.Lab(sql.letters("documents", "doc_id"), 26, "neglog")
    key = lab.codes(6, True)
    return sql.labs([lab], [], (
        f"SELECT dim, bits, round(weight, 4) AS weight, round(log2(weight) + (162 - sum(log2(weight)) OVER ()) / 27, 4) AS real_bits, "
        "round(sum(weight / 64) OVER (), 4) AS equal_distortion, round(sum(weight / pow(2, bits)) OVER (), 4) AS workload_distortion "
        f"FROM (SELECT (i - 1)::INT AS dim, b[i]::INT AS bits, (r.b[i] - r.a[i]) * w[i] AS weight FROM (SELECT unnest(range(1, 28)) AS i), (SELECT k.b AS kb FROM {key}bits k) kk, (SELECT kb AS b FROM kk) x, rng r, st)").replace(
        f"(SELECT k.b AS kb FROM {key}bits k) kk, (SELECT kb AS b FROM kk) x", f"{key}bits x").replace("b[i]::INT AS bits", "x.b[i]::INT AS bits"))


def packet_counts(s: SparkSession, d: str) -> DataFrame:
    return packets(s, d).select("id", *[F.round(F.col("vec")[c] * 572 - 1).cast("int").alias(f"c{c}") for c in range(72)])


PACKET_SQL = (
    "SELECT id, " + ", ".join(f"coalesce(sum(n) FILTER (WHERE cat = {c}), 0)::INT AS c{c}" for c in range(72)) + f" FROM ({sql.WINDOW_COUNTS}) GROUP BY 1")


def hop_average(s: SparkSession, d: str) -> DataFrame:
    """Field shares averaged over everything within ten hops."""
    out = smooth_fields(s, d)
    return out.select("id", *[F.round(F.col("vec")[b], 6).alias(f"m{b}") for b in range(8)])


def uniform_points(s: SparkSession, d: str) -> DataFrame:
    return fx.md5_uniform(fx.order_ids(s, d), 4).select("id", *[F.col("vec")[i].alias(f"v{i}") for i in range(4)])


def clustered_points(s: SparkSession, d: str) -> DataFrame:
    return fx.md5_mixture(fx.order_ids(s, d), 8).select("id", *[F.col("vec")[i].alias(f"v{i}") for i in range(8)])


def changed_tree(s: SparkSession, d: str) -> DataFrame:
    """Nearest neighbours after deleting every fifth customer and inserting them again."""
    points = fields(s, d)
    some = points.where("id % 5 = 0")
    tree = RTree.build(points, "kl").delete(some).insert(some)
    return answer(tree.knn(fx.query_set(points), K))


def deleted_tree(s: SparkSession, d: str) -> DataFrame:
    points = fields(s, d)
    return answer(RTree.build(points, "kl").delete(points.where("id % 5 = 0 and id % 20 <> 0")).knn(fx.query_set(points), K))


def leaf_fill(s: SparkSession, d: str) -> DataFrame:
    """After a large insert no leaf holds more than a page, and no point is lost."""
    points = fields(s, d)
    tree = RTree.build(points.where("id % 4 = 0"), "kl").insert(points.where("id % 4 <> 0"))
    return tree.leaves.agg(F.sum("n").alias("points"), (F.max("n") <= 56).alias("fits"))


def kl_vs_euclid(s: SparkSession, d: str) -> DataFrame:
    """Nearest other customer under both divergences."""
    points = fields(s, d)
    q = fx.query_set(points)
    first = {g: knn_scan(points, q, 2, g).where("id <> qid").groupBy("qid").agg(F.min(F.struct("rank", "id")).alias("m")).select("qid", F.col("m.id").alias(g)) for g in ("kl", "sq_euclidean")}
    return first["kl"].join(first["sq_euclidean"], "qid").select("qid", "kl", F.col("sq_euclidean").alias("euclid"))


def label_vote(s: SparkSession, d: str) -> DataFrame:
    docs = fx.read(s, d, "documents").select(F.col("doc_id").alias("id"), F.col("lang").alias("label"))
    points = letters(s, d)
    found = knn_scan(points, fx.query_set(points), K, "kl")
    return costs.label_agreement(found, docs, docs.withColumnRenamed("id", "qid")).select("qid", F.round("agreement", 6).alias("agreement"))


def events_hist(s: SparkSession, d: str) -> DataFrame:
    return hour_windows(as_timestamps(fx.read(s, d, "events")), "6 hours", None).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def session_hist(s: SparkSession, d: str) -> DataFrame:
    return sessions(as_timestamps(fx.read(s, d, "events"))).select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n", F.round("total", 4).alias("total"))


def _grid(make: Query, gen: str, setting: str, values: list, methods: list[str], **fixed) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        points = make(s, d)
        return ex.sweep(points, fx.query_set(points), gen, setting, values, methods, workload=fx.workload_sample(points), **fixed)

    return run


def _dims(make: Callable[[int], Query], gen: str, dims: list[int], methods: list[str]) -> Query:
    return lambda s, d: ex.over_dimensions(lambda n: make(n)(s, d), gen, dims, methods)


def exp_size(s: SparkSession, d: str) -> DataFrame:
    return ex.over_sizes(clustered(s, d), "kl", GRID_SHARES, ["LS", "R-BQ", "V-BQ"])


def _euclid(make: Query) -> Query:
    """The lifted tree under KL and squared Euclid beside a plain Euclidean tree."""
    def run(s: SparkSession, d: str) -> DataFrame:
        points = make(s, d)
        q, none = fx.query_set(points), fx.workload_sample(points)
        limits = {g: ex.limits_of(points, q, g, [K]) for g in ("kl", "sq_euclidean")}
        rows = [ex.measure("R-B", points, q, none, g, t, g) for g, t in limits.items()]
        plain = EuclideanRTree.build(points).cost(q, limits["sq_euclidean"])
        return reduce(DataFrame.unionByName, [*rows, ex._means(plain, "Euclidean R", "plain", "pages", "bounds_made", "distances", 4096)])

    return run


def euclid_sql(points: str, d: int, levels: int = 12) -> str:
    labs = {g: sql.Lab(points, d, g, [K], levels=levels, name=n) for g, n in (("kl", "a"), ("sq_euclidean", "b"))}
    rows = [lab.row("R-B", g) for g, lab in labs.items()]
    plain = labs["sq_euclidean"]
    rows.append(plain.row("Euclidean R", "plain", cost=plain.rtree("R-B", weight="plain", bound="separable")))
    return sql.labs(list(labs.values()), rows)


def report(s: SparkSession, d: str) -> DataFrame:
    return ex.report_cube(_grid(fields, "kl", "k", [5, 20], ["LS", "R-B"])(s, d))


REPORT_SQL = sql.sweep(sql.FIELDS, 8, "kl", "k", [5, 20], ["LS", "R-B"], last="SELECT method, setting, round(avg(pages), 4) AS pages, count(*) AS n, grouping_id(method, setting) AS grouping FROM ({rows}) GROUP BY CUBE (method, setting)")


def build_sizes(s: SparkSession, d: str) -> DataFrame:
    """What the builds leave on both real sets; their seconds are in the benchmark."""
    methods = ["R", "R-BQ", "V", "V-BQ"]
    parts = [ex.sizes(make(s, d), fx.workload_sample(make(s, d)), "kl", methods, n) for n, make in (("fields", fields), ("packets", packets))]
    return reduce(DataFrame.unionByName, parts)


def build_sql() -> str:
    labs = {"fields": sql.Lab(sql.FIELDS, 8, "kl", name="f"), "packets": sql.Lab(sql.WINDOWS, 72, "kl", levels=14, name="p")}
    rows = [r for n, lab in labs.items() for r in sql.index_sizes(n, lab, ["R", "R-BQ", "V", "V-BQ"])]
    return sql.labs(list(labs.values()), rows)


def ball_costs(s: SparkSession, d: str) -> DataFrame:
    """Counters of ball trees: bounds and distances (they read memory, so no pages), over k on
    both real sets and over dimensions on clustered data."""
    parts = [_grid(make, "kl", "k", [5, 20, 80], ["BBT"])(s, d).withColumn("data", F.lit(n)) for n, make in (("fields", fields), ("packets", packets))]
    parts.append(_dims(small_clustered, "neglog", [2, 8, 16], ["BBT"])(s, d).withColumn("data", F.lit("clustered")))
    return reduce(DataFrame.unionByName, parts)


def range_counts(s: SparkSession, d: str) -> DataFrame:
    """Answers of range queries at each theta."""
    points = fields(s, d)
    q, tree = fx.query_set(points), RTree.build(points, "kl")
    parts = [costs.range_cardinality(tree.range(q, t), q).withColumn("theta", F.lit(t)) for t in GRID_THETA]
    return reduce(DataFrame.unionByName, parts)


RANGE_COUNT_SQL = sql.distances(sql.FIELDS, sql.asked(), "kl", 8) + "SELECT qid, theta::DOUBLE AS theta, count(*) FILTER (WHERE d <= theta) AS n FROM dist, (SELECT unnest([0.005, 0.01, 0.02, 0.04, 0.08]) AS theta) GROUP BY 1, 2"


def euclid_tree(s: SparkSession, d: str) -> DataFrame:
    points = fields(s, d)
    return answer(EuclideanRTree.build(points).knn(fx.query_set(points), K))


def _mode(mode: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        points = fields(s, d)
        return answer(RTree.build(points, "kl").knn(fx.query_set(points), K, mode=mode))

    return run


def kept_index(kind: str) -> Query:
    """Search in an index that was written to a folder and read back."""
    def run(s: SparkSession, d: str) -> DataFrame:
        points = fields(s, d)
        path = f"{shared_folder(s)}/index-{kind}-{uuid.uuid4().hex}"
        if kind == "rtree":
            write_rtree(RTree.build(points, "kl"), path, 4)
        else:
            write_va(VAFile.build(points, "kl", 8), path)
        remove_at_end(s, path)
        return answer(read_index(s, path).knn(fx.query_set(points), K))

    return run


def _va(**options) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        points = fields(s, d)
        return answer(VAFile.build(points, "kl", 6).knn(fx.query_set(points), K, **options))

    return run


def va_visits(s: SparkSession, d: str) -> DataFrame:
    """Candidates of the filter pass, share pruned, and points read before the early stop."""
    points = fields(s, d)
    found = VAFile.build(points, "kl", 6).visits(fx.query_set(points), K)
    return found.select("qid", "candidates", "visited", F.round("pruned", 6).alias("pruned"))


def visits_sql() -> str:
    lab = sql.Lab(sql.FIELDS, 8, "kl", [K])
    key = lab.codes(6, False)
    term = lambda x, i: f"({x} * ln({x}) - g[{i}] + v[{i}] * ({x} - q[{i}]))"
    naive = " + ".join(["o", *(f"greatest(v[{i}] * lo[{i}], v[{i}] * hi[{i}])" for i in range(1, 10))])
    sep = " + ".join(f"greatest({term(f'greatest(lo[{i}], 1e-300)', i)}, {term(f'hi[{i}]', i)})" for i in range(1, 9))
    return sql.labs([lab], [], (
        f"SELECT qid, count(*) FILTER (WHERE lb <= k) AS candidates, count(*) FILTER (WHERE lb <= t) AS visited, round(1 - count(*) FILTER (WHERE lb <= k) / count(*), 6) AS pruned FROM "
        f"(SELECT *, max(CASE WHEN r <= {K} THEN ub END) OVER (PARTITION BY qid) AS k FROM (SELECT qid, lb, ub, t, row_number() OVER (PARTITION BY qid ORDER BY ub) AS r FROM "
        f"(SELECT qid, {lab.low('both')} AS lb, least({naive}, {sep}) * (1 + 1e-9) + 1e-9 AS ub FROM {key}, qs) JOIN lim USING (qid))) GROUP BY qid"))


def prune_recall(s: SparkSession, d: str) -> DataFrame:
    points = fields(s, d)
    return metric_prune_recall(points, fx.query_set(points), K, "kl")


PRUNE_SQL = sql.distances(sql.FIELDS, sql.asked(), "kl", 8) + (
    f", near AS (SELECT *, max(d) OVER (PARTITION BY qid) AS t FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM dist) WHERE rank <= {K}), "
    "piv AS (SELECT id AS pv, vec AS q FROM pts ORDER BY id LIMIT 3), "
    f"side AS (SELECT id, pv, list_sum(list_transform(range(1, len(p) + 1), lambda i: {sql.DIV['kl']})) AS d FROM (SELECT id, pv, vec AS p, q FROM pts, piv)), "
    "gap AS (SELECT near.qid, near.id, any_value(t) AS t, max(abs(a.d - b.d)) AS gap FROM near JOIN side a ON a.id = near.id JOIN side b ON b.id = near.qid AND b.pv = a.pv GROUP BY 1, 2) "
    "SELECT qid, count(*) AS wanted, count(*) FILTER (WHERE gap <= t + 1e-9) AS got FROM gap GROUP BY 1")


def joined_range(s: SparkSession, d: str) -> DataFrame:
    points = letters(s, d)
    return answer(range_join(points, fx.query_set(points), THETA, "kl"))


def last_view(s: SparkSession, d: str) -> DataFrame:
    """Each event of even id with the user's last event of odd id before or at its time."""
    events = fx.read(s, d, "events").select("event_id", "user_id", "ts")
    found = asof_join(events.where("event_id % 2 = 0"), events.where("event_id % 2 = 1"), "user_id", "ts", "event_id")
    return found.select("event_id", F.col("found.event_id").alias("before_id"))


LAST_SQL = (
    "SELECT a.event_id, arg_max(b.event_id, (b.ts, b.event_id)) AS before_id FROM events a LEFT JOIN events b "
    "ON a.user_id = b.user_id AND b.event_id % 2 = 1 AND b.ts <= a.ts WHERE a.event_id % 2 = 0 GROUP BY 1")


def shared_answers(s: SparkSession, d: str) -> DataFrame:
    """Neighbours that both divergences find, and those that only one finds."""
    points = fields(s, d)
    q = fx.query_set(points)
    a, b = (knn_scan(points, q, K, g).select("qid", "id") for g in ("kl", "sq_euclidean"))
    parts = {"both": a.intersect(b), "kl": a.exceptAll(b), "sq_euclidean": b.exceptAll(a)}
    return reduce(DataFrame.unionByName, [t.withColumn("found_by", F.lit(n)) for n, t in parts.items()])


def _ranked(gen: str) -> str:
    return sql.distances(sql.FIELDS, sql.asked(), gen, 8) + f"SELECT qid, id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM dist) WHERE rank <= {K}"


SHARED_SQL = (
    f"WITH a AS MATERIALIZED ({_ranked('kl')}), b AS MATERIALIZED ({_ranked('sq_euclidean')}) "
    "SELECT *, 'both' AS found_by FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT *, 'kl' FROM (SELECT * FROM a EXCEPT SELECT * FROM b) "
    "UNION ALL SELECT *, 'sq_euclidean' FROM (SELECT * FROM b EXCEPT SELECT * FROM a)")


def events_rollup(s: SparkSession, d: str) -> DataFrame:
    rows = fx.read(s, d, "events").select("event_type", F.hour("ts").alias("hour"), "value")
    return rows.rollup("event_type", "hour").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"), F.grouping_id().alias("grouping"))


def grouping_sets(s: SparkSession, d: str) -> DataFrame:
    fx.read(s, d, "events").selectExpr("event_type", "hour(ts) AS hour", "user_id % 10 AS part", "value").createOrReplaceTempView("divsearch_events")
    return s.sql("SELECT event_type, hour, part, count(*) AS n, round(sum(value), 2) AS total FROM divsearch_events GROUP BY GROUPING SETS ((event_type, hour), (part), ())")


SETS_SQL = "SELECT event_type, hour, part, count(*) AS n, round(sum(value), 2) AS total FROM (SELECT event_type, hour(ts)::INT AS hour, user_id % 10 AS part, value FROM events) GROUP BY GROUPING SETS ((event_type, hour), (part), ())"


def props_feature(s: SparkSession, d: str) -> DataFrame:
    """A number inside the JSON of events as a feature of users."""
    k = F.from_json("props", "k INT")["k"]
    return fx.read(s, d, "events").groupBy("user_id").agg(F.count(k).alias("n"), F.round(F.avg(k), 6).alias("mean"), F.max(k).alias("most"))


PROPS_SQL = "SELECT user_id, count(k) AS n, round(avg(k), 6) AS mean, max(k) AS most FROM (SELECT user_id, (props->>'$.k')::INT AS k FROM events) GROUP BY 1"


def quantile_cuts(s: SparkSession, d: str) -> DataFrame:
    """Quartiles of every coordinate by sketches, within two hundredths of their rank."""
    points = fields(s, d).select(F.posexplode("vec").alias("dim", "x"))
    sketch = points.groupBy("dim").agg(F.kll_sketch_agg_double("x").alias("sketch"))
    at = sketch.select("dim", F.explode(F.array(*[F.struct(F.lit(p).alias("p"), F.kll_sketch_get_quantile_double("sketch", F.lit(p)).alias("cut")) for p in (0.25, 0.5, 0.75)])).alias("s")).select("dim", "s.*")
    rank = points.join(F.broadcast(at), "dim").groupBy("dim", "p").agg(F.avg((F.col("x") < F.col("cut")).cast("int")).alias("under"), F.avg((F.col("x") <= F.col("cut")).cast("int")).alias("upto"))
    return rank.select("dim", "p", ((F.col("under") <= F.col("p") + 0.02) & (F.col("upto") >= F.col("p") - 0.02)).alias("close"))


CUTS_SQL = "SELECT dim::INT AS dim, p::DOUBLE AS p, true AS close FROM (SELECT unnest(range(0, 8)) AS dim), (SELECT unnest([0.25, 0.5, 0.75]) AS p)"


def distinct_cells(s: SparkSession, d: str) -> DataFrame:
    """Different approximations at 2 bits, exactly and by a sketch (within a tenth)."""
    lifted = lift(clustered(s, d), "kl", 8)
    codes = encode(lifted, fit_ranges(lifted, 8), [2] * 9).select(F.slice("codes", 1, 8).alias("codes"))
    found = codes.agg(F.count_distinct("codes").alias("cells"), F.approx_count_distinct(F.xxhash64("codes"), 0.02).alias("about"))
    return found.select("cells", (F.abs(F.col("about") - F.col("cells")) <= 0.1 * F.col("cells")).alias("close"))


def distinct_sql() -> str:
    lab = sql.Lab(sql.mixture_points("o_orderkey", "orders", 8), 8, "kl")
    x = ", ".join(f"least(floor((vec[{i}] - r.a[{i}]) / ((r.b[{i}] - r.a[{i}]) / 4)), 3)" for i in range(1, 9))
    return sql.labs([lab], [], f"SELECT count(DISTINCT [{x}]) AS cells, true AS close FROM ext, rng r")


def nearest_array(s: SparkSession, d: str) -> DataFrame:
    """The aggregate function over each query's scored points, cut to k rows a task before."""
    points = fields(s, d)
    found = knn_scan(points, fx.query_set(points), K, "kl")
    return found.groupBy("qid").agg(sqlapi.nearest_k()("distance", "id", F.lit(K)).alias("near")).select("qid", F.col("near.id").alias("ids")).select(
        "qid", F.concat_ws(",", "ids").alias("ids"))


NEAREST_SQL = f"SELECT qid, string_agg(id, ',' ORDER BY rank) AS ids FROM ({sql.knn(sql.FIELDS, sql.asked(), 'kl', 8, K)}) GROUP BY 1"


def probed(s: SparkSession, d: str) -> DataFrame:
    """The table function over points: tasks keep their k nearest, the least of all remain."""
    points = fields(s, d)
    points.createOrReplaceTempView("divsearch_points")
    sqlapi.register_probe(s, "kl")
    parts = []
    for r in fx.query_sample(points, 2).collect():
        q = "array(" + ", ".join(f"{float(x)!r}D" for x in r["vec"]) + ")"
        parts.append(s.sql(f"SELECT {r['qid']}L AS qid, id, round(distance, 6) + 0D AS distance FROM (SELECT * FROM knn_probe(TABLE(divsearch_points), {q}, {K}) ORDER BY round(distance, 9), id LIMIT {K})"))
    return reduce(DataFrame.unionByName, parts)


def index_boxes(s: SparkSession, d: str) -> DataFrame:
    """Boxes of an index folder through its data source hold all points."""
    path = f"{shared_folder(s)}/index-source-{uuid.uuid4().hex}"
    write_rtree(RTree.build(fields(s, d), "kl"), path)
    remove_at_end(s, path)
    datasource.register_index(s)
    return s.read.format("divsearch_index").load(path).agg(F.sum("n").alias("points"), (F.count(F.lit(1)) > 1).alias("several"))


def type_pivot(s: SparkSession, d: str) -> DataFrame:
    """Histogram of event types per user by pivot over the types that occur."""
    events = fx.read(s, d, "events").select("user_id", "event_type")
    types = fx.event_types(events)
    return events.groupBy("user_id").pivot("event_type", types).count().na.fill(0).select("user_id", *[F.col(t).alias(f"t{i}") for i, t in enumerate(types)])


PIVOT_SQL = "WITH t AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS i FROM (SELECT DISTINCT event_type FROM events)) SELECT user_id, " + ", ".join(
    f"count(*) FILTER (WHERE i = {i}) AS t{i}" for i in range(5)) + " FROM events JOIN t USING (event_type) GROUP BY 1"


def grid(s: SparkSession, d: str) -> DataFrame:
    ranges = fit_ranges(lift(fields(s, d), "kl", 8), 8)
    return s.createDataFrame([(i, round(a, 6), round(b, 6)) for i, (a, b) in enumerate(ranges)], "dim int, low double, high double")


GRID_SQL = (
    f"WITH pts AS ({sql.FIELDS}), v AS (SELECT unnest(range(0, 9)) AS dim, unnest(list_append(vec, list_sum(list_transform(vec, lambda x: x * ln(x))))) AS x FROM pts) "
    "SELECT dim::INT AS dim, round(min(x), 6) AS low, round(max(x), 6) AS high FROM v GROUP BY 1")


def cells(s: SparkSession, d: str) -> DataFrame:
    """Interval numbers of points, 6 bits a dimension, f included, and the bit string."""
    lifted = lift(fx.md5_uniform(fx.order_ids(s, d), 4), "kl", 4)
    codes = encode(lifted, fit_ranges(lifted, 4), [6] * 5)
    return codes.select("id", *[F.col("codes")[i].alias(f"c{i}") for i in range(5)], code_text([6] * 5).alias("code"))


CELLS_SQL = (
    f"WITH pts AS MATERIALIZED (SELECT id, list_append(vec, " + " + ".join(f"vec[{i}] * ln(vec[{i}])" for i in range(1, 5)) + f") AS x FROM ({sql.md5_uniform(4)})), r AS (SELECT " + ", ".join(f"min(x[{i}]) AS a{i}, max(x[{i}]) AS b{i}" for i in range(1, 6)) + " FROM pts) "
    "SELECT *, " + " || ".join(f"lpad(bin(c{i}), 6, '0')" for i in range(5)) + " AS code FROM (SELECT id, " + ", ".join(f"least(floor((x[{i}] - a{i}) / ((b{i} - a{i}) / 64)), 63)::INT AS c{i - 1}" for i in range(1, 6)) + " FROM pts, r)")


def pages(s: SparkSession, d: str) -> DataFrame:
    n = fields(s, d).count()
    rows = [(p, costs.scan_pages(n, 8, p), costs.code_pages(n, [12] * 9, p)) for p in (4096, 8192, 16384, 32768)]
    return s.createDataFrame(rows, "page_bytes int, ls_pages bigint, code_pages bigint")


PAGES_SQL = (
    "SELECT p::INT AS page_bytes, ceil(n / (p // 64))::BIGINT AS ls_pages, ceil(n * 108 / (8 * p))::BIGINT AS code_pages "
    "FROM (SELECT count(*) AS n FROM customer), (SELECT unnest([4096, 8192, 16384, 32768]) AS p)")


def sql_search(s: SparkSession, d: str) -> DataFrame:
    """Searches through the SQL table functions."""
    points = fields(s, d)
    sqlapi.register(s)
    sqlapi.register_search(s, "fields", points, "kl", K)
    parts = []
    for r in fx.query_sample(points, 3).collect():
        q = "array(" + ", ".join(f"{float(x)!r}D" for x in r["vec"]) + ")"
        parts += [s.sql(f"SELECT {r['qid']}L AS qid, 'knn' AS task, id, round(distance, 6) + 0D AS distance FROM fields_knn({q})"),
                  s.sql(f"SELECT {r['qid']}L AS qid, 'range' AS task, id, round(distance, 6) + 0D AS distance FROM fields_range({q}, {THETA}D)")]
    return reduce(DataFrame.unionByName, parts)


SQL_SEARCH = (
    f"SELECT qid, 'knn' AS task, id, distance FROM ({sql.knn(sql.FIELDS, sql.sample(3), 'kl', 8, K)}) UNION ALL "
    f"SELECT qid, 'range', id, distance FROM ({sql.within(sql.FIELDS, sql.sample(3), 'kl', 8, THETA)})")


def seeded_source(s: SparkSession, d: str) -> DataFrame:
    """The seeded vectors of the source for the keys of orders."""
    datasource.register(s)
    orders = fx.order_ids(s, d)
    rows = (orders.agg(F.max("id")).first()[0] or 0) + 1
    points = s.read.format("divsearch_uniform").option("rows", rows).option("d", 3).option("partitions", max(8, rows // SOURCE_ROWS)).load()
    return orders.join(points, "id").select("id", *[F.col("vec")[i].alias(f"v{i}") for i in range(3)])


SOURCE_SQL = f"SELECT id, {', '.join(f'vec[{i + 1}] AS v{i}' for i in range(3))} FROM ({sql.md5_uniform(3)})"


def _stream(s: SparkSession, d: str, name: str) -> DataFrame:
    path = f"{d}/{name}.parquet"
    # a pattern: a file stream takes a plain path for a folder, and the table may be one file
    return s.readStream.schema(s.read.parquet(path).schema).parquet(f"{d}/{name}.parque[t]")


def streamed_hist(s: SparkSession, d: str) -> DataFrame:
    """The tumbling histogram of ``events_window_hist`` from a stream of the file."""
    found = hour_windows(as_timestamps(_stream(s, d, "events")), "6 hours", None)
    return drain(found, "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def streamed_windows(s: SparkSession, d: str) -> DataFrame:
    """Windows of 500 rows every 10, per type of event, over 12 two-hour slots, in state."""
    rows = _stream(s, d, "events").select(F.col("event_type").alias("key"), F.col("event_id").alias("ts"), F.floor(F.hour("ts") / 2).cast("int").alias("cat"))
    return drain(row_windows(rows, 12), "append").select("key", "id", *[F.col("counts")[c].alias(f"c{c}") for c in range(12)])


STREAM_SQL = (
    "WITH p AS (SELECT event_type AS key, hour(ts) // 2 AS cat, row_number() OVER (PARTITION BY event_type ORDER BY event_id) - 1 AS pos, count(*) OVER (PARTITION BY event_type) AS n FROM events), "
    "w AS (SELECT key, cat, unnest(range(greatest(0, (pos - 490) // 10), least(pos // 10, (n - 500) // 10) + 1)) AS id, pos FROM p WHERE n >= 500) "
    "SELECT key, id, " + ", ".join(f"count(*) FILTER (WHERE cat = {c}) AS c{c}" for c in range(12)) + " FROM w WHERE pos >= id * 10 AND pos < id * 10 + 500 GROUP BY 1, 2")


def streamed_stats(s: SparkSession, d: str) -> DataFrame:
    """Workload statistics from a stream of queries: the letter shares of documents."""
    docs = _stream(s, d, "documents")
    text = fx.letter_shares(docs, F.col("text"))
    found = drain(running_stats(docs.select(F.col("doc_id").alias("qid"), text.alias("vec")), "kl", 26), "complete")
    return found.select(F.col("dim").cast("int").alias("dim"), F.round("pos", 4).alias("pos"), (F.round("neg", 4) + 0.0).alias("neg"), "n")


def late_hist(s: SparkSession, d: str) -> DataFrame:
    """Tumbling windows of a stream whose last batch is late: rows of windows that the watermark
    had closed a batch before are dropped."""
    path = f"{shared_folder(s)}/late-{uuid.uuid4().hex}"
    events = fx.read(s, d, "events").select("event_id", "ts", "event_type")
    for part in (1, 2, 0):  # files are read in the order in which they were written
        events.where(F.col("event_id") % 3 == part).coalesce(1).write.parquet(f"{path}/{part}")
    remove_at_end(s, path)
    stream = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    found = hour_windows(as_timestamps(stream), "6 hours", None, "12 hours")
    return drain(found, "append").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


LATE_SQL = (
    "WITH e AS (SELECT *, time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') AS start FROM events), "
    "w AS (SELECT max(ts) FILTER (WHERE event_id % 3 = 1) - INTERVAL 12 HOURS AS first, max(ts) - INTERVAL 12 HOURS AS last FROM events) "
    "SELECT start, event_type, count(*) AS n FROM e, w WHERE start + INTERVAL 6 HOURS <= last AND (event_id % 3 <> 0 OR start + INTERVAL 6 HOURS > first) GROUP BY 1, 2")


STREAM_STATS_SQL = (
    f"WITH pts AS ({sql.letters('documents', 'doc_id')}), v AS (SELECT unnest(range(0, 27)) AS dim, unnest(list_append(list_transform(vec, lambda x: -ln(x) - 1), 1.0)) AS x FROM pts) "
    "SELECT dim::INT AS dim, round(sum(greatest(x, 0.0)), 4) AS pos, round(sum(least(x, 0.0)), 4) + 0.0 AS neg, count(*) AS n FROM v GROUP BY 1")


AGREE_SQL = (
    f"SELECT qid, round(avg((a.lang = b.lang)::INT), 6) AS agreement FROM ({sql.knn(sql.letters('documents', 'doc_id'), sql.asked(), 'kl', 26, K)}) "
    "JOIN documents a ON id = a.doc_id JOIN documents b ON qid = b.doc_id GROUP BY 1")


def _div(a: str, b: str) -> str:
    return " + ".join("(" + sql.DIV["kl"].replace("p[i]", f"{a}[{i}]").replace("q[i]", f"{b}[{i}]") + ")" for i in range(1, 9))


METRIC_SQL = (
    f"WITH pts AS MATERIALIZED ({sql.FIELDS}), qs AS MATERIALIZED ({sql.asked()}), pv AS MATERIALIZED (SELECT qid AS pid, vec AS p FROM qs ORDER BY qid LIMIT 5) "
    f"SELECT * FROM (SELECT count(*) AS pairs, count(*) FILTER (WHERE abs(({_div('q.vec', 'x.vec')}) - ({_div('x.vec', 'q.vec')})) > 1e-9) AS asymmetric FROM qs q, pts x WHERE qid <> id), "
    f"(SELECT count(*) AS triples, count(*) FILTER (WHERE {_div('q.vec', 'x.vec')} > {_div('q.vec', 'p')} + {_div('p', 'x.vec')} + 1e-9) AS broken FROM qs q, pv, pts x WHERE qid <> pid AND id <> qid AND id <> pid)")

GRAM_SQL = (
    f"WITH pts AS MATERIALIZED ({sql.FIELDS}), qs AS MATERIALIZED ({sql.asked()}) SELECT qid, id, round("
    + " + ".join(f"p.vec[{i}] * ln(p.vec[{i}]) - p.vec[{i}] * (ln(q.vec[{i}]) + 1)" for i in range(1, 9)) + ", 6) + 0.0 AS score FROM pts p, qs q")

TIGHT_SQL = BAND_SQL.replace(", 5) + 0.0 AS", ", 12) AS")
TIGHT_SQL = (
    "WITH gaps AS (" + TIGHT_SQL + ") SELECT leaf_id, " + ", ".join(
        f"round(avg({hi} * (1 + 1e-9) + 1e-9 - ({lo} * (1 - 1e-9) - 1e-9)), 5) AS {n}"
        for n, lo, hi in (("naive", "naive_lb", "naive_ub"), ("separable", "sep_lb", "sep_ub"), ("both", "greatest(naive_lb, sep_lb)", "least(naive_ub, sep_ub)"))) + " FROM gaps GROUP BY 1")


VIOLATIONS_SQL = (
    f"WITH bounds AS MATERIALIZED ({BAND_SQL.replace(', 5) + 0.0 AS', ', 15) AS')}), pts AS MATERIALIZED ({sql.FIELDS}), qs AS MATERIALIZED ({sql.asked()}), "
    f"dist AS (SELECT qid, id % 50 AS leaf_id, {_div('x.vec', 'q.vec')} AS d FROM qs q, pts x) "
    + " UNION ALL ".join(
        f"SELECT count(*) AS checked, count(*) FILTER (WHERE d < {lo} - 1e-9 OR d > {hi} + 1e-9) AS violations, '{n}' AS bound FROM dist JOIN bounds USING (qid, leaf_id)"
        for n, lo, hi in (("naive", "naive_lb", "naive_ub"), ("separable", "sep_lb", "sep_ub"), ("both", "greatest(naive_lb, sep_lb)", "least(naive_ub, sep_ub)"))))


def name(code: str) -> str:
    return code.replace("-", "_")


def queries() -> dict[str, Query]:
    f, half = fields, ["R", "R-BQ", "V", "V-BQ"]
    found: dict[str, Query] = {
        "knn_ls_kl": _search(letters, "LS", "kl"), "knn_ls_neglog": _search(letters, "LS", "neglog"), "knn_ls_sq": _search(letters, "LS", "sq_euclidean"),
        "range_ls_kl": _search(letters, "LS", "kl", None, THETA), "range_ls_neglog": _search(letters, "LS", "neglog", None, THETA),
        "va_range": _search(f, "V-B", "kl", None, THETA), "rtree_range": _search(f, "R-B", "kl", None, THETA), "balltree_range": _search(f, "BBT", "kl", None, THETA),
        "implied_interval_range": interval_range, "letters_hist": letters_hist, "letters_lift": letters_lift,
        "kl_pairs": pairs("kl"), "neglog_pairs": pairs("neglog"), "sq_pairs": pairs("sq_euclidean"), "gram_scores": grams, "bench_knn": bench_knn, "matrix_knn": matrix_knn,
        "matrix3_knn": matrix3_knn, "metric_violations": lambda s, d: metric_violations(f(s, d), fx.query_set(f(s, d)), "kl"), "box_bounds": band_boxes,
        "bound_violations": violations, "bound_tightness": tightness, "query_stats": workload_stats, "box_distortion": distortion, "bit_allocation": bits,
        "packet_windows": packet_counts, "packet_knn": _search(packets, "LS", "kl"), "packet_range": _search(packets, "LS", "kl", None, 0.005),
        "field_counts": fx.field_counts, "coedge": fx.co_customers, "hop_average": hop_average, "uniform_points": uniform_points, "clustered_points": clustered_points,
        "lineitem_range": _search(boxes4, "LS", "kl", None, 0.005), "lineitem_rtree_knn": _search(boxes4, "R-BQ", "kl"),
        "embedding_knn": _search(fx.embed_simplex, "V-BQ", "kl"), "embedding_exp_knn": _search(lambda s, d: fx.embed_raw(s, d, 16), "LS", "exp"),
        "user_spectrum_knn": _search(spectrum, "R-BQ", "neglog"), "field_knn_neglog": _search(f, "R-BQ", "neglog"),
        "rtree_insert_knn": _search(f, "R-Q", "kl", build="insert"), "rtree_update_knn": changed_tree, "rtree_delete_knn": deleted_tree, "rtree_leaf_fill": leaf_fill,
        "balltree_knn": _search(f, "BBT", "kl"), "kl_vs_euclid": kl_vs_euclid, "knn_label_vote": label_vote, "range_cardinality": range_counts,
        "rtree_descend_knn": _mode("descend"), "rtree_best_first_knn": _mode("best_first"), "rtree_file_knn": kept_index("rtree"), "va_file_knn": kept_index("va"),
        "va_seeded_knn": _va(theta_seed="sample"), "va_plain_knn": _va(theta_seed="none"), "va_waves_knn": _va(waves=True), "va_visits": va_visits,
        "euclid_knn": euclid_tree, "metric_prune_recall": prune_recall, "range_join_kl": joined_range, "asof_events": last_view, "answer_set_ops": shared_answers,
        "events_window_hist": events_hist, "session_hist": session_hist, "events_rollup": events_rollup, "events_grouping_sets": grouping_sets, "event_type_pivot": type_pivot,
        "event_props": props_feature, "quantile_cuts": quantile_cuts, "distinct_cells": distinct_cells, "nearest_array": nearest_array, "probe_udtf": probed, "index_source": index_boxes,
        "grid_fit": grid, "va_cells": cells, "scan_pages": pages, "sql_search": sql_search, "datasource_uniform": seeded_source,
        "stream_window_hist": streamed_hist, "stream_row_windows": streamed_windows, "stream_query_stats": streamed_stats, "stream_late_rows": late_hist,
    }
    for code in ("V", "V-B", "V-Q", "V-BQ"):
        found[f"va_knn_{name(code)}"] = _search(f, code, "kl", bits=6)
    for code in ("R", "R-B", "R-Q", "R-BQ"):
        found[f"rtree_knn_{name(code)}"] = _search(f, code, "kl")
    for code in CODES:
        found[f"packet_knn_{name(code)}"] = _search(packets, code, "kl")
        found[f"field_knn_{name(code)}"] = _search(smooth_fields, code, "kl")
        found[f"zero_knn_{name(code)}"] = zero_knn(code)
    found |= {
        "exp_bits": _grid(small_clustered(8), "kl", "bits", GRID_BITS, ["V", "V-BQ"]), "exp_bits_io": _bits_io,
        "exp_dim": _dims(small_clustered, "neglog", GRID_D, ["LS", "R", "R-BQ", "V-BQ"]), "exp_dim_kl": _dims(small_clustered, "kl", [2, 8, 32], ["LS", "R", "R-B", "R-BQ"]),
        "exp_k": _grid(f, "kl", "k", GRID_K, ["LS", *half]), "exp_k_packets": _grid(packets, "kl", "k", GRID_K, half), "exp_k_clustered": _grid(small_clustered(8), "neglog", "k", GRID_K, half),
        "exp_page": _grid(f, "kl", "page_bytes", GRID_PAGES, half), "exp_page_packets": _grid(packets, "kl", "page_bytes", GRID_PAGES, half),
        "exp_size": exp_size, "exp_theta": _grid(f, "kl", "theta", GRID_THETA, half), "exp_theta_packets": _grid(packets, "kl", "theta", GRID_THETA, half),
        "exp_theta_clustered": _grid(small_clustered(8), "kl", "theta", GRID_THETA, half), "exp_euclid": _euclid(f), "exp_euclid_packets": _euclid(packets),
        "exp_ablation": _grid(f, "kl", "k", [K], ["R", "R-B", "R-Q", "R-BQ", "V", "V-B", "V-Q", "V-BQ"]),
        "exp_ablation_clustered": _grid(small_clustered(8), "neglog", "k", [K], ["R", "R-B", "R-Q", "R-BQ", "V", "V-B", "V-Q", "V-BQ"]),
        "exp_build": build_sizes, "exp_balltree": ball_costs, "method_report_cube": report,
    }
    return found


BITS_D = {"uniform": [2, 8, 32], "clustered": [8]}


def _bits_io(s: SparkSession, d: str) -> DataFrame:
    """Bits by dimension on uniform data (KL) and clustered data (log-ratio)."""
    rows = []
    for data, make, gen in (("uniform", small_uniform, "kl"), ("clustered", small_clustered, "neglog")):
        rows += [_grid(make(n), gen, "bits", GRID_BITS, ["V"])(s, d).withColumn("data", F.lit(data)).withColumn("d", F.lit(n)) for n in BITS_D[data]]
    return reduce(DataFrame.unionByName, rows)


def bits_io_sql() -> str:
    labs, rows = [], []
    for data, make, gen in (("uniform", lambda n: sql.md5_uniform(n, key="c_custkey", table="customer"), "kl"), ("clustered", lambda n: sql.mixture_points("c_custkey", "customer", n), "neglog")):
        for n in BITS_D[data]:
            labs.append(sql.Lab(make(n), n, gen, [K], name=f"{data[0]}{n}_"))
            rows += [f"SELECT *, '{data}' AS data, {n} AS d FROM ({labs[-1].row('V', 'bits', b, bits=b)})" for b in GRID_BITS]
    return sql.labs(labs, rows)


def oracle_sql() -> dict[str, str]:
    text, q, half = sql.letters("documents", "doc_id"), sql.asked(), ["R", "R-BQ", "V", "V-BQ"]
    small = lambda n: sql.mixture_points("c_custkey", "customer", n)
    field, near = sql.knn(sql.FIELDS, q, "kl", 8, K), sql.within(sql.FIELDS, q, "kl", 8, THETA)
    packet = sql.knn(sql.WINDOWS, q, "kl", 72, K)
    found = {f"knn_ls_{n}": sql.knn(text, q, g, 26, K) for n, g in (("kl", "kl"), ("neglog", "neglog"), ("sq", "sq_euclidean"))}
    found |= {f"range_ls_{g}": sql.within(text, q, g, 26, THETA) for g in ("kl", "neglog")}
    found |= {k: near for k in ("va_range", "rtree_range", "balltree_range")}
    found |= {f"va_knn_{c}": field for c in ("V", "V_B", "V_Q", "V_BQ")} | {f"rtree_knn_{c}": field for c in ("R", "R_B", "R_Q", "R_BQ")}
    found |= {k: field for k in (
        "rtree_insert_knn", "rtree_update_knn", "balltree_knn", "rtree_descend_knn", "rtree_best_first_knn", "rtree_file_knn", "va_file_knn", "va_seeded_knn", "va_plain_knn", "va_waves_knn")}
    found |= {f"{n}_pairs": sql.distances(text, q, g, 26) + "SELECT qid, id, round(d, 6) + 0.0 AS distance FROM dist" for n, g in (("kl", "kl"), ("neglog", "neglog"), ("sq", "sq_euclidean"))}
    for code in map(name, CODES):
        found[f"packet_knn_{code}"] = packet
        found[f"field_knn_{code}"] = sql.knn(sql.hop_points(10), q, "kl", 8, K)
        found[f"zero_knn_{code}"] = sql.distances(sql.ZEROS, f"SELECT id AS qid, vec FROM ({sql.FIELDS}) WHERE id % 20 = 0", "kl0", 8) + sql.ranked(K)
    found |= {
        "implied_interval_range": sql.within(sql.FIELDS, sql.sample(3), "kl", 8, THETA),
        "rtree_delete_knn": sql.distances(sql.FIELDS, q, "kl", 8) + sql.ranked(K, "WHERE id % 5 <> 0 OR id % 20 = 0"),
        "rtree_leaf_fill": "SELECT count(*)::BIGINT AS points, true AS fits FROM customer",
        "letters_hist": f"SELECT id, {', '.join(f'round(vec[{i + 1}], 6) AS v{i}' for i in range(26))} FROM ({text})",
        "letters_lift": f"SELECT id, round(list_sum(list_transform(vec, lambda x: x * ln(x))), 6) AS f FROM ({text})",
        "bench_knn": sql.knn(text, f"SELECT id AS qid, vec FROM ({sql.letters('benchmark', 'item_id')})", "kl", 26, 3), "gram_scores": GRAM_SQL,
        "matrix_knn": sql.matrix_knn(5), "box_bounds": BAND_SQL, "bound_tightness": TIGHT_SQL, "query_stats": STATS_SQL, "packet_windows": PACKET_SQL,
        "bound_violations": VIOLATIONS_SQL, "box_distortion": distortion_sql(), "bit_allocation": bits_sql(),
        "packet_knn": packet, "packet_range": sql.within(sql.WINDOWS, q, "kl", 72, 0.005), "field_counts": sql.FIELD_COUNTS, "coedge": sql.EDGES, "hop_average": sql.hop_average(10),
        "uniform_points": f"SELECT id, {', '.join(f'vec[{i + 1}] AS v{i}' for i in range(4))} FROM ({sql.md5_uniform(4)})", "clustered_points": sql.mixture(8),
        # every query has its k nearest within this distance
        "lineitem_range": sql.within(sql.BOX4, q, "kl", 4, 0.005), "lineitem_rtree_knn": sql.distances(sql.BOX4, q, "kl", 4) + sql.ranked(K, "WHERE d <= 0.2"),
        "embedding_knn": sql.knn(sql.EMBED16, q, "kl", 16, K), "embedding_exp_knn": sql.knn(sql.EMBED_RAW, q, "exp", 16, K), "user_spectrum_knn": sql.knn(sql.SPECTRUM, q, "neglog", 24, K),
        "events_window_hist": "SELECT time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "kl_vs_euclid": f"SELECT a.qid, a.id AS kl, b.id AS euclid FROM ({_first('kl')}) a JOIN ({_first('sq_euclidean')}) b USING (qid)",
        "range_cardinality": RANGE_COUNT_SQL, "va_visits": visits_sql(), "euclid_knn": sql.knn(sql.FIELDS, q, "sq_euclidean", 8, K), "metric_prune_recall": PRUNE_SQL,
        "range_join_kl": sql.within(text, q, "kl", 26, THETA), "asof_events": LAST_SQL, "answer_set_ops": SHARED_SQL,
        "events_rollup": "SELECT event_type, hour(ts)::INT AS hour, count(*) AS n, round(sum(value), 2) AS total, grouping_id(event_type, hour(ts)) AS grouping FROM events GROUP BY ROLLUP (event_type, hour(ts))",
        "events_grouping_sets": SETS_SQL, "event_type_pivot": PIVOT_SQL, "event_props": PROPS_SQL, "quantile_cuts": CUTS_SQL, "distinct_cells": distinct_sql(),
        "index_source": "SELECT count(*)::BIGINT AS points, count(*) > 56 AS several FROM customer", "nearest_array": NEAREST_SQL, "probe_udtf": f"SELECT qid, id, distance FROM ({sql.knn(sql.FIELDS, sql.sample(2), 'kl', 8, K)})",
        "grid_fit": GRID_SQL, "va_cells": CELLS_SQL, "scan_pages": PAGES_SQL, "sql_search": SQL_SEARCH, "datasource_uniform": SOURCE_SQL,
        "stream_row_windows": STREAM_SQL, "stream_query_stats": STREAM_STATS_SQL, "stream_late_rows": LATE_SQL,
        "field_knn_neglog": sql.knn(sql.FIELDS, q, "neglog", 8, K), "knn_label_vote": AGREE_SQL, "metric_violations": METRIC_SQL, "session_hist": sql.SESSIONS,
        "exp_bits": sql.sweep(small(8), 8, "kl", "bits", GRID_BITS, ["V", "V-BQ"]), "exp_bits_io": bits_io_sql(),
        "exp_dim": sql.over_dimensions(small, "neglog", GRID_D, ["LS", "R", "R-BQ", "V-BQ"]), "exp_dim_kl": sql.over_dimensions(small, "kl", [2, 8, 32], ["LS", "R", "R-B", "R-BQ"]),
        "exp_k": sql.sweep(sql.FIELDS, 8, "kl", "k", GRID_K, ["LS", *half]), "exp_k_packets": sql.sweep(sql.WINDOWS, 72, "kl", "k", GRID_K, half, levels=14),
        "exp_k_clustered": sql.sweep(small(8), 8, "neglog", "k", GRID_K, half), "exp_page": sql.sweep(sql.FIELDS, 8, "kl", "page_bytes", GRID_PAGES, half),
        "exp_page_packets": sql.sweep(sql.WINDOWS, 72, "kl", "page_bytes", GRID_PAGES, half, levels=14),
        "exp_size": sql.over_sizes(sql.mixture_points("o_orderkey", "orders", 8), 8, "kl", GRID_SHARES, ["LS", "R-BQ", "V-BQ"]),
        "exp_theta": sql.sweep(sql.FIELDS, 8, "kl", "theta", GRID_THETA, half), "exp_theta_packets": sql.sweep(sql.WINDOWS, 72, "kl", "theta", GRID_THETA, half, levels=14),
        "exp_theta_clustered": sql.sweep(small(8), 8, "kl", "theta", GRID_THETA, half),
        "exp_euclid": euclid_sql(sql.FIELDS, 8), "exp_euclid_packets": euclid_sql(sql.WINDOWS, 72, 14),
        "exp_ablation": sql.sweep(sql.FIELDS, 8, "kl", "k", [K], ["R", "R-B", "R-Q", "R-BQ", "V", "V-B", "V-Q", "V-BQ"]),
        "exp_ablation_clustered": sql.sweep(small(8), 8, "neglog", "k", [K], ["R", "R-B", "R-Q", "R-BQ", "V", "V-B", "V-Q", "V-BQ"]),
        "exp_build": build_sql(), "method_report_cube": REPORT_SQL,
    }
    found["stream_window_hist"] = found["events_window_hist"]
    return found


def _first(gen: str) -> str:
    return sql.distances(sql.FIELDS, sql.asked(), gen, 8) + (
        "SELECT qid, arg_min(id, rank) AS id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM dist) WHERE rank <= 2 AND id <> qid GROUP BY 1")
