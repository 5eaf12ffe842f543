"""Exactness, bounds, bits and codes against brute force."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from divsearch.functions.bounds import implied_intervals, stationary_point
from divsearch.functions.generators import GENERATORS, generator, mahalanobis
from divsearch.functions.workload import allocate_bits, allocate_bits_real, grid_distortion, query_stats
from divsearch.operators import costs
from divsearch.operators.balltree import ball_bound
from divsearch.operators.matrices import lift_matrices, matrix_divergence, matrix_queries
from divsearch.operators.rtree import RTree
from divsearch.operators.search import check_domain, knn_scan, metric_violations, query_vectors, range_scan, scored
from divsearch.operators.vafile import VAFile, equal_width_grid, pack_codes, unpack_codes


@pytest.fixture(scope="module")
def points(spark):
    x = np.random.default_rng(1).dirichlet([1.0] * 4, 300)
    x[7] = x[8]  # a tie
    return spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(x)], "id bigint, vec array<double>").cache()


@pytest.fixture(scope="module")
def queries(points):
    return points.where("id in (3, 8, 150)").select(F.col("id").alias("qid"), "vec").cache()


def brute(points, queries, gen, k):
    p = {r.id: np.array(r.vec) for r in points.collect()}
    out = set()
    for q in queries.collect():
        d = sorted((round(float(GENERATORS[gen].np_divergence(x, np.array(q.vec))), 9) + 0.0, i) for i, x in p.items())
        out |= {(q.qid, i, r) for r, (_, i) in enumerate(d[:k], 1)}
    return out


@pytest.mark.parametrize("gen", ["kl", "neglog", "sq_euclidean", "exp", "logistic"])
def test_scan_is_brute_force(points, queries, gen):
    assert {(r.qid, r.id, r["rank"]) for r in knn_scan(points, queries, 5, gen).collect()} == brute(points, queries, gen, 5)


@pytest.mark.parametrize("code", costs.METHODS)
def test_every_method_is_exact(points, queries, code):
    found = {(r.qid, r.id, r["rank"]) for r in costs.run_method(code, points, queries, "kl", k=5, page_bytes=512).collect()}
    assert found == brute(points, queries, "kl", 5)
    near = {(r.qid, r.id) for r in costs.run_method(code, points, queries, "kl", theta=0.02, page_bytes=512).collect()}
    assert near == {(r.qid, r.id) for r in range_scan(points, queries, 0.02, "kl").collect()}


def test_insertion_built_tree(points, queries):
    tree = RTree.build(points, "kl", 512, "insert", slab_points=100)
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(points, queries, "kl", 5)
    assert tree.leaves.agg(F.sum("n")).first()[0] == 300 and tree.leaves.agg(F.max("n")).first()[0] <= 512 // 40


def test_delete_and_insert(points, queries):
    some = points.where("id % 3 = 0")
    tree = RTree.build(points, "kl", 512).delete(some)
    kept = points.where("id % 3 <> 0")
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(kept, queries, "kl", 5)
    assert {(r.qid, r.id, r["rank"]) for r in tree.insert(some).knn(queries, 5).collect()} == brute(points, queries, "kl", 5)


@pytest.mark.parametrize("gen", ["kl", "neglog"])
def test_bounds_hold(points, queries, gen):
    tree = RTree.build(points, gen, 512)
    for bound in ("naive", "separable", "both"):
        row = costs.bound_violations(tree.points, tree.leaves, queries, tree.gen, 4, bound).first()
        assert row.checked == 900 and row.violations == 0


def test_optimised_bounds_visit_no_more(points, queries):
    tree = RTree.build(points, "kl", 512)
    limits = costs.kth_distance(points, queries, 5, "kl")
    pages = [costs.rtree_cost(tree, queries, limits, b).agg(F.sum("pages")).first()[0] for b in ("naive", "both")]
    assert pages[1] <= pages[0]


def test_distortion_from_statistics(points, queries):
    from divsearch.functions.workload import expected_distortion

    tree = RTree.build(points, "neglog", 512)
    stats = query_stats(query_vectors(queries, "neglog", 4))
    seen = costs.empirical_distortion(tree.leaves, queries, tree.gen, 4)
    for r in tree.leaves.join(seen, "leaf_id").withColumn("e", expected_distortion(F.col("lo"), F.col("hi"), stats)).collect():
        assert r.e == pytest.approx(r.distortion, rel=1e-6)
    assert stats.merge(stats).weight == pytest.approx(stats.weight)


def test_bits():
    assert allocate_bits([8, 1, 0.01], 6) == [5, 1, 0]
    assert allocate_bits_real([8, 1, 0.01], 6) == pytest.approx([6.215, 3.215, -3.429], abs=1e-3)
    rng = np.random.default_rng(2)
    for _ in range(50):
        w = rng.random(3).tolist()
        best = min(grid_distortion(w, list(b)) for b in itertools.product(range(7), repeat=3) if sum(b) == 6)
        assert grid_distortion(w, allocate_bits(w, 6)) == pytest.approx(best)
    assert allocate_bits([0.0, 1.0], 3) == [0, 3]
    assert len(equal_width_grid(0, 1, 2)) == 5


def test_codes_round_trip(points):
    va = VAFile.build(points, "kl", bits=3)
    rows = va.codes.select("codes", unpack_codes(pack_codes(va.bits), va.bits).alias("back")).collect()
    assert all(r.codes == r.back for r in rows)
    assert not va.needs_refit(points)
    with pytest.raises(ValueError):
        va.append(points.withColumn("vec", F.transform("vec", lambda x: x + 5)))


def test_implied_intervals_and_stationary_point():
    # ends are open where the limit itself is within theta, and never cut far points off
    assert implied_intervals([1e-4], 1.0, generator("kl"))[0][0] <= 0
    low, high = implied_intervals([1.0], 1e15, generator("neglog"))[0]
    assert high > 1e15 - 100 and low <= 0
    assert implied_intervals([0.0], 5.0, generator("exp"))[0][0] < -5.9
    gen = generator("kl")
    for (lo, hi), q in zip(implied_intervals([0.2, 0.5], 0.05, gen), [0.2, 0.5]):
        for x in np.linspace(1e-6, 1, 400):
            inside = float(gen.np_g(x) - gen.np_g(q) - gen.np_dg(q) * (x - q)) <= 0.05
            assert not inside or lo <= x <= hi
    assert stationary_point(0.1, 0.9, float(gen.np_dg(0.4)), gen.np_dg) == pytest.approx(0.4)


def test_ball_bound():
    rng, gen = np.random.default_rng(3), generator("kl")
    for _ in range(30):
        x = rng.dirichlet([2.0] * 3, 20)
        mu, q = x.mean(axis=0), rng.dirichlet([1.0] * 3)
        radius = gen.np_divergence(x, mu).max()
        assert ball_bound(mu, radius, q, gen) <= gen.np_divergence(x, q).min() + 1e-9


def test_matrices(spark):
    rng = np.random.default_rng(4)
    rows = []
    for i in range(6):
        a = rng.random((3, 3))
        m = a @ a.T + 0.1 * np.eye(3)
        rows.append((i, [float(v) for v in m[np.triu_indices(3)]]))
    df = spark.createDataFrame(rows, "id bigint, vec array<double>")
    lifted = lift_matrices(df, 3).select("id", "vec", "f")
    found = scored(lifted, F.broadcast(matrix_queries(df.withColumnRenamed("id", "qid"), 3)), 6)
    for r in found.collect():
        assert r.distance == pytest.approx(matrix_divergence(rows[r.id][1], rows[r.qid][1], 3), abs=1e-9)


def test_non_metric_and_errors(spark, points, queries):
    row = metric_violations(points, queries, "kl", 2).first()
    assert row.pairs == 3 * 299 and row.triples == 4 * 298 and row.asymmetric > 0 and row.broken > 0
    with pytest.raises(ValueError):
        knn_scan(points, queries, 0, "kl")
    with pytest.raises(ValueError):
        range_scan(points, queries, -1.0, "kl")
    with pytest.raises(ValueError):
        check_domain(spark.createDataFrame([(1, [0.0, 1.0])], "id bigint, vec array<double>"), "neglog")
    assert knn_scan(points.limit(2), queries, 5, mahalanobis(np.eye(4).tolist())).count() == 6
    assert knn_scan(points.limit(0), queries, 5, "kl").count() == 0


def test_descent_and_seeded_thresholds_are_exact(points, queries):
    want = brute(points, queries, "kl", 5)
    for build in ("bulk", "insert"):
        tree = RTree.build(points, "kl", 256, build, slab_points=60)
        for mode in ("descend", "best_first"):
            assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5, mode=mode).collect()} == want
        assert tree.visits(queries, 5).agg(F.max("visited")).first()[0] < tree.leaves.count()
    va = VAFile.build(points, "kl", bits=4)
    plain, seeded = (va.candidates(queries, 5, theta_seed=s) for s in ("none", "sample"))
    assert {(r.qid, r.id) for r in plain.collect()} == {(r.qid, r.id) for r in seeded.collect()}
    for options in ({"theta_seed": "none"}, {"theta_seed": "sample"}, {"waves": True}):
        assert {(r.qid, r.id, r["rank"]) for r in va.knn(queries, 5, **options).collect()} == want


def test_copies_of_one_point_are_dealt_to_several_trees(spark, queries):
    same = spark.range(600).select("id", F.array(*[F.lit(0.25)] * 4).alias("vec"))
    tree = RTree.build(same, "kl", 512, "insert", slab_points=50)
    assert tree.leaves.agg(F.sum("n")).first()[0] == 600
    assert tree.points.groupBy(F.shiftright("leaf_id", (8 * 50).bit_length())).count().agg(F.max("count")).first()[0] <= 150
    assert {r.id for r in tree.knn(queries.limit(1), 3).collect()} == {0, 1, 2}


def test_euclidean_tree_and_metric_pruning(points, queries):
    from divsearch.operators.baselines import EuclideanRTree, metric_prune_recall, min_dist

    tree = EuclideanRTree.build(points, 512)
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(points, queries, "sq_euclidean", 5)
    box = points.limit(1).select(min_dist(F.array(F.lit(0.0), F.lit(2.0)), F.array(F.lit(1.0), F.lit(3.0)), F.array(F.lit(0.5), F.lit(0.5)), 2).alias("x"))
    assert box.first().x == pytest.approx(2.25)
    rows = metric_prune_recall(points, points.select(F.col("id").alias("qid"), "vec").limit(40), 5, "kl").collect()
    assert all(r.wanted == 5 for r in rows) and sum(r.got for r in rows) < sum(r.wanted for r in rows)


def test_joins(spark, points, queries):
    from divsearch.operators.joins import asof_join, interval_join, range_join

    want = {(r.qid, r.id) for r in range_scan(points, queries, 0.05, "kl").collect()}
    assert {(r.qid, r.id) for r in range_join(points, queries, 0.05, "kl").collect()} == want
    assert range_join(points, queries.limit(0), 0.05, "kl").count() == 0
    spans = spark.createDataFrame([(1, -2.0, 3.5), (2, 3.0, 3.0), (3, 9.0, 8.0)], "span int, low double, high double")
    met = interval_join(spark.range(-3, 6), F.col("id").cast("double"), spans, 0.7)
    assert {(r.id, r.span) for r in met.collect()} == {(i, 1) for i in range(-2, 4)} | {(3, 2)}
    left = spark.sql("SELECT * FROM VALUES ('a', timestamp'2024-01-01 00:00:00', 1), ('a', timestamp'2024-01-05 10:00:00', 2), ('b', timestamp'2024-01-02 00:00:00', 3), (NULL, NULL, 4) t(k, t, n)")
    right = spark.sql("SELECT * FROM VALUES ('a', timestamp'2024-01-01 00:00:00', 10), ('a', timestamp'2024-01-02 00:00:00', 11), ('a', timestamp'2024-01-06 00:00:00', 12), ('b', timestamp'2024-01-03 00:00:00', 13) t(k, t, y)")
    found = {r.n: r.found.y if r.found else None for r in asof_join(left, right, "k", "t", "y").collect()}
    assert found == {1: 10, 2: 11, 3: None, 4: None}


def test_sql_surface_and_source(spark, points, queries):
    from divsearch.sources import datasource, sqlapi

    sqlapi.register(spark)
    sqlapi.register_search(spark, "t", points, "kl", 4)
    q = "array(" + ", ".join(f"{x!r}D" for x in queries.where("qid = 3").first().vec) + ")"
    assert [r.id for r in spark.sql(f"SELECT * FROM t_knn({q}) ORDER BY round(distance, 9), id").collect()] == [
        i for _, i, _ in sorted((x for x in brute(points, queries, "kl", 4) if x[0] == 3), key=lambda x: x[2])]
    datasource.register(spark)
    read = lambda rows: spark.read.format("divsearch_uniform").option("rows", rows).option("d", 2).option("partitions", 3).load()
    assert [r.id for r in read(10).orderBy("id").collect()] == list(range(10)) and read(0).count() == 0


def test_a_task_of_a_scan_gives_its_nearest_only(spark, points):
    """what a task found before nearer points came is dropped before anything is shuffled."""
    from divsearch.operators.search import block_scores, lift

    every = points.select(F.col("id").alias("qid"), "vec")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "50")
    try:
        found = block_scores(lift(points.coalesce(1), "kl", 4), query_vectors(every, "kl", 4), 4, k=2).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert len(found) <= 2 * 300 + 10  # equal points stay
    assert {(r.qid, r.id) for r in found} >= {(q, i) for q, i, _ in brute(points, every, "kl", 2)}


def test_second_wave_ranks_only_what_is_within_reach(spark, points, queries):
    """of the points in chosen boxes those beyond the threshold are dropped before ranking."""
    from divsearch.operators import boxes as bx

    seen, rank = [], bx.top_k

    def counted(found, k):
        seen.append(found.count())
        return rank(found, k)

    tree = RTree.build(points, "kl", 512)
    bx.top_k = counted
    try:
        got = {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5, "naive").collect()}
    finally:
        bx.top_k = rank
    assert got == brute(points, queries, "kl", 5) and seen[-1] <= 3 * 20


def test_source_query_reads_a_given_table(spark, tmp_path):
    """the seeded vectors go with the keys of orders, whatever they are."""
    from hashlib import md5

    from divsearch.plans.queries import queries as plans

    spark.createDataFrame([(3,), (7,), (1000,)], "o_orderkey bigint").write.parquet(str(tmp_path / "orders.parquet"))
    value = lambda i, c: round(0.001 + 0.999 * int(md5(f"u|{i}|{c}".encode()).hexdigest()[:8], 16) / 4294967296.0, 6)
    assert {tuple(r) for r in plans()["datasource_uniform"](spark, str(tmp_path)).collect()} == {(i, *(value(i, c) for c in range(3))) for i in (3, 7, 1000)}


def test_index_files_round_trip(spark, points, queries, tmp_path):
    from divsearch.sources.tables import read_rtree, read_va, write_rtree, write_va

    want = brute(points, queries, "kl", 5)
    write_rtree(RTree.build(points, "kl", 512), str(tmp_path / "r"))
    write_va(VAFile.build(points, "kl", 6), str(tmp_path / "v"))
    for index in (read_rtree(spark, str(tmp_path / "r")), read_va(spark, str(tmp_path / "v"))):
        assert {(r.qid, r.id, r["rank"]) for r in index.knn(queries, 5).collect()} == want


def test_domain_is_checked_alike_by_every_method(spark, queries):
    """Zero, negative, NaN and null coordinates, in points and in queries."""
    good = [(i, [0.1 + i / 100, 0.2, 0.3, 0.4]) for i in range(40)]
    schema = "id bigint, vec array<double>"
    for gen, bad in (("neglog", [0.0, 0.2, 0.3, 0.4]), ("kl", [-0.1, 0.2, 0.3, 0.4]), ("kl", [float("nan"), 0.2, 0.3, 0.4]), ("kl", [None, 0.2, 0.3, 0.4]), ("kl", None)):
        points = spark.createDataFrame([*good, (99, bad)], schema)
        for code in costs.METHODS:
            with pytest.raises(ValueError):
                costs.run_method(code, points, queries, gen, k=3, workload=queries)
        assert {r.id for r in knn_scan(points, queries, 100, gen, policy="drop").collect()} == set(range(40))
    zero = spark.createDataFrame([(1, [0.0, 0.3, 0.3, 0.4])], "qid bigint, vec array<double>")
    points = spark.createDataFrame(good, schema)
    for code in costs.METHODS:
        with pytest.raises(ValueError):
            costs.run_method(code, points, zero, "kl", theta=0.1, workload=queries)
    clipped = knn_scan(spark.createDataFrame([*good, (99, [0.0, 0.2, 0.3, 0.4])], schema), queries, 100, "neglog", policy="clip")
    assert clipped.where("id = 99 and distance > 0").count() == 3
    with pytest.raises(ValueError):
        check_domain(spark.createDataFrame([(1, [None, 1.0])], schema), "kl", policy="clip")


@pytest.mark.parametrize("code", ["LS", "R-BQ", "V-B", "BBT"])
def test_zeros_in_points(spark, queries, code):
    r = np.random.default_rng(9)
    x = r.dirichlet([0.3] * 4, 200)
    x[r.random(x.shape) < 0.3] = 0.0
    points = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "id bigint, vec array<double>")
    found = {(r.qid, r.id, r["rank"]) for r in costs.run_method(code, points, queries, "kl", k=4, page_bytes=512).collect()}
    assert found == brute(points, queries, "kl", 4)


def test_more_queries_than_a_block(points, monkeypatch):
    from divsearch.operators import search

    every = points.select(F.col("id").alias("qid"), "vec")
    want = brute(points, every, "kl", 2)
    monkeypatch.setattr(search, "MAX_QUERIES", 200)
    assert {(r.qid, r.id, r["rank"]) for r in knn_scan(points, every, 2, "kl").collect()} == want
    assert {(r.qid, r.id, r["rank"]) for r in RTree.build(points, "kl", 512).knn(every, 2).collect()} == want
    repeated = every.limit(1).crossJoin(points.select(F.col("id").alias("x"))).drop("x")
    with pytest.raises(ValueError):
        knn_scan(points, repeated, 2, "kl").count()


def test_cuts_in_several_levels(points, queries):
    """A sample too small for all leaves: slabs are cut again from samples of their own."""
    tree = RTree.build(points, "kl", 256, sample_size=60, cut_bits=2)
    assert tree.leaves.count() > 16 and tree.leaves.agg(F.sum("n")).first()[0] == 300
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(points, queries, "kl", 5)


def test_cuts_beyond_one_place_are_exact(spark, points):
    """F25-F32: leaves of points that are cut by counts, and of slabs cut in tasks, are those
    of points that the driver cuts; ties and a coordinate of one value too."""
    tied = points.select("id", F.transform("vec", lambda x: F.round(x, 1) + 0.1).alias("vec"))
    flat = points.select("id", F.array(F.col("vec")[0], F.lit(0.5), F.when(F.col("id") % 3 == 0, 0.2).otherwise(0.9)).alias("vec"))
    boxes = lambda tree: {(r.leaf_id, r.n, tuple(r.lo), tuple(r.hi)) for r in tree.leaves.collect()}
    for data in (points, tied, flat):
        want = boxes(RTree.build(data, "kl", 512))
        assert boxes(RTree.build(data, "kl", 512, sample_size=60)) == want
        assert boxes(RTree.build(data, "kl", 512, sample_size=5, cut_bits=2)) == want


def test_inserts_split_leaves(points, queries):
    tree = RTree.build(points.where("id < 40"), "kl", 512).insert(points.where("id >= 40"))
    assert tree.leaves.agg(F.max("n")).first()[0] <= 512 // 40 and tree.points.count() == 300
    for mode in ("flat", "best_first"):
        assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5, mode=mode).collect()} == brute(points, queries, "kl", 5)
    nodes = tree.nodes().alias("c").join(tree.nodes().alias("p"), F.expr("c.parent = p.node and c.level = p.level + 1"))
    assert nodes.where("exists(zip_with(c.lo, p.lo, (x, y) -> x < y), b -> b) or exists(zip_with(c.hi, p.hi, (x, y) -> x > y), b -> b)").count() == 0


def test_arrays_and_expressions_give_the_same_bounds(spark):
    from divsearch.operators import boxes as bx
    from divsearch.operators.search import block_scores, lift
    from divsearch.operators.rtree import box_table

    x = np.random.default_rng(6).dirichlet([1.0] * 12, 90)
    points = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "id bigint, vec array<double>")
    vectors = query_vectors(points.where("id < 4").withColumnRenamed("id", "qid"), "kl", 12)
    lifted = lift(points, "kl", 12)
    leaves = box_table(lifted.withColumn("leaf_id", F.col("id") % 9), ["leaf_id"], 12)
    gen = generator("kl")
    for bound in ("naive", "separable", "both"):
        a = {(r.qid, r.leaf_id): (r.lb, r.ub) for r in bx.block_bounds(leaves.select("leaf_id", "n", "lo", "hi"), vectors, gen, 12, bound).collect()}
        b = {(r.qid, r.leaf_id): (r.lb, r.ub) for r in bx.bounds_of(leaves.join(vectors, how="cross"), gen, 12, bound).collect()}
        assert a.keys() == b.keys() and all(a[k] == pytest.approx(b[k]) for k in a)
    near = {(r.qid, r.id): r.distance for r in block_scores(lifted, vectors, 12, theta=0.5).collect()}
    plain = {(r.qid, r.id): r.distance for r in scored(lifted, vectors, 12).where("distance <= 0.5").collect()}
    assert near.keys() == plain.keys() and all(near[k] == pytest.approx(plain[k], abs=1e-12) for k in near)


def test_ball_tree_is_a_tree(points, queries):
    from divsearch.operators.balltree import BallTree

    tree = BallTree.build(points, "kl", leaf_size=10, slab_points=100)
    balls = {(r.tree, r.node): r for r in tree.balls.collect()}
    assert tree.roots.agg(F.sum("n")).first()[0] == 300 and tree.roots.count() >= 3
    inner = [r for r in balls.values() if r.left >= 0]
    assert inner and all(r.n == balls[r.tree, r.left].n + balls[r.tree, r.right].n for r in inner)
    for r in tree.points.collect():
        b = balls[r.tree, r.node]
        assert float(generator("kl").np_divergence(np.array(r.vec), np.array(b.mu))) <= b.radius
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(points, queries, "kl", 5)
    cost = tree.cost(queries, k=5).collect()
    assert len(cost) == 3 and all(0 < r.distances < 300 and 0 < r.bounds_made < len(balls) + 3 for r in cost)


def test_search_in_files_reads_chosen_directories(spark, points, queries, tmp_path):
    from divsearch.operators import boxes as bx
    from divsearch.operators.search import query_vectors
    from divsearch.sources.tables import read_index, write_rtree

    write_rtree(RTree.build(points, "kl", 256), str(tmp_path / "r"), 2)
    tree = read_index(spark, str(tmp_path / "r"))
    one = queries.limit(1)
    vectors = query_vectors(one, "kl", 4)
    chosen = bx.bound_table(tree.leaves, vectors, tree.gen, 4, "both").where("lb <= 0.001").select("qid", "leaf_id")
    met = bx.members(tree.points, chosen, tree.leaves)
    plan = met._jdf.queryExecution().executedPlan().toString()
    assert "bucket" in plan.split("PartitionFilters")[1].split("]")[0]
    every = tree.points.select("bucket").distinct().count()
    assert met.select("bucket").distinct().count() < every // 2
    assert {(r.qid, r.id, r["rank"]) for r in tree.knn(queries, 5).collect()} == brute(points, queries, "kl", 5)


def test_event_types_have_no_limit(spark):
    from divsearch.sources import fixtures as fx

    events = spark.range(300).select(F.concat(F.lit("t"), F.format_string("%03d", F.col("id") % 90)).alias("event_type"))
    assert len(fx.event_types(events)) == 90


def test_vector_import_and_late_rows(spark, tmp_path):
    from divsearch.sources.tables import read_vectors
    from divsearch.streaming.windows import drain, hour_windows, late_rows

    (tmp_path / "v.csv").write_text("id,a,b\n1,0.5,0.5\n2,1,3\n")
    (tmp_path / "v.json").write_text('{"id": 7, "vec": [1, 2.5]}\n')
    assert [(r.id, r.vec) for r in read_vectors(spark, str(tmp_path / "v.csv"), "csv", columns=["a", "b"]).orderBy("id").collect()] == [(1, [0.5, 0.5]), (2, [1.0, 3.0])]
    assert [(r.id, r.vec) for r in read_vectors(spark, str(tmp_path / "v.json"), "json").collect()] == [(7, [1.0, 2.5])]
    for part, hours in (("0", range(0, 48)), ("1", (48,)), ("2", (1, 2, 47, 60))):
        spark.createDataFrame([(h,) for h in hours], "h int").select(F.expr("timestamp'2024-01-01' + make_interval(0, 0, 0, 0, h)").alias("ts"), F.lit("a").alias("event_type")).coalesce(1).write.parquet(str(tmp_path / "s" / part))
    stream, report = spark.readStream.schema("ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "s" / "*")), []
    got = {r.start.hour + 24 * (r.start.day - 1): r.n for r in drain(hour_windows(stream, "6 hours", None, "2 hours"), "append", report).collect()}
    assert got[0] == 6 and got[42] == 7 and 60 not in got and late_rows(report) > 0
