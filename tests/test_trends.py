"""How the measures move with the parameters, on deterministic counters."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from divsearch.operators import costs
from divsearch.operators.vafile import VAFile
from divsearch.plans import experiments as ex
from divsearch.streaming.windows import drain, row_windows


@pytest.fixture(scope="module")
def points(spark):
    r = np.random.default_rng(7)
    centre = r.dirichlet([0.6] * 4, 4)
    x = np.vstack([r.dirichlet(60 * c + 0.3, 400) for c in centre]) + 1e-4
    return spark.createDataFrame([(i, [float(v) for v in row / row.sum()]) for i, row in enumerate(x)], "id bigint, vec array<double>").cache()


@pytest.fixture(scope="module")
def queries(points):
    return points.where("id % 320 = 5").select(F.col("id").alias("qid"), "vec").cache()


def table(df, measure):
    return {(r.method, r.value): r[measure] for r in df.collect()}


def test_pages_against_k_and_theta(points, queries):
    by_k = table(ex.sweep(points, queries, "kl", "k", [5, 40], ["R", "R-B", "V"], bits=6), "pages")
    assert by_k["R-B", 5] <= by_k["R", 5] and by_k["R-B", 40] <= by_k["R", 40]
    assert all(by_k[m, 5] <= by_k[m, 40] for m in ("R", "R-B", "V"))
    rows = ex.sweep(points, queries, "kl", "theta", [0.005, 0.08], ["R-B", "V"], bits=6, page_bytes=512)
    pages, bounds = table(rows, "pages"), table(rows, "bounds")
    # a tree computes more bounds as theta grows, an approximation file always the same
    assert pages["R-B", 0.005] < pages["R-B", 0.08] and bounds["R-B", 0.005] < bounds["R-B", 0.08]
    assert bounds["V", 0.005] == bounds["V", 0.08] == 1600


def test_pages_against_page_size_and_bits(points, queries):
    pages = table(ex.sweep(points, queries, "kl", "page_bytes", [512, 4096], ["LS", "R-B"]), "pages")
    assert pages["R-B", 4096] <= pages["R-B", 512] and pages["LS", 4096] < pages["LS", 512]
    refined = table(ex.sweep(points, queries, "kl", "bits", [3, 6, 12], ["V"]), "distances")
    assert refined["V", 12] <= refined["V", 6] <= refined["V", 3]
    sizes = [costs.code_pages(10_000_000, [b] * 5, 4096) for b in (4, 8, 12)]
    assert sizes[2] - sizes[1] == pytest.approx(sizes[1] - sizes[0], abs=2)


def test_improved_bounds_matter_less_with_many_bits(points, queries):
    limits = costs.kth_distance(points, queries, 10, "kl")
    seen = {}
    for bits in (3, 12):
        va = VAFile.build(points, "kl", bits)
        for bound in ("naive", "both"):
            seen[bits, bound] = costs.va_cost(va, queries, limits, bound, 4096).agg(F.sum("refined")).first()[0]
    gain = {bits: seen[bits, "naive"] / seen[bits, "both"] for bits in (3, 12)}
    assert 1.0 <= gain[12] < 0.5 * gain[3]


def test_scan_grows_linearly(points):
    sizes = ex.over_sizes(points, "kl", [0.5, 1.0], ["LS", "V"])
    n = table(sizes, "bounds")["V", 0.5]
    assert 650 < n < 950 and table(sizes, "distances")["LS", 1.0] == 1600


def test_row_windows_over_batches(spark, tmp_path):
    r = np.random.default_rng(3)
    cats = {k: r.integers(0, 3, 57).tolist() for k in ("a", "b")}
    for part in range(3):
        rows = [(k, 100 * part + i, cats[k][19 * part + i]) for k in cats for i in range(19)]
        spark.createDataFrame(rows, "key string, ts bigint, cat int").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("key string, ts bigint, cat int").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = {(x.key, x.id): list(x.counts) for x in drain(row_windows(stream, 3, width=20, step=5), "append").collect()}
    assert got == {(k, i): [cats[k][5 * i:5 * i + 20].count(c) for c in range(3)] for k in cats for i in range(8)}


def test_query_stream_against_a_static_index(spark, points, queries, tmp_path):
    from divsearch.operators.rtree import RTree
    from divsearch.operators.search import knn_scan
    from divsearch.streaming.windows import probe

    queries.repartition(2).write.parquet(str(tmp_path / "q"))
    tree, found = RTree.build(points, "kl"), []
    stream = spark.readStream.schema(queries.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    run = probe(stream, lambda batch: tree.knn(batch, 3), lambda answer, n: found.extend((r.qid, r.id) for r in answer.collect()))
    run.option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    assert set(found) == {(r.qid, r.id) for r in knn_scan(points, queries, 3, "kl").collect()} and len(found) == 15


def test_ball_tree_counters_and_cpu(points, queries):
    rows = ex.sweep(points, queries, "kl", "k", [5, 40], ["BBT"])
    bounds, distances, pages = (table(rows, m) for m in ("bounds", "distances", "pages"))
    assert 0 < bounds["BBT", 5] <= bounds["BBT", 40] and distances["BBT", 5] <= distances["BBT", 40] < 1600 and pages["BBT", 5] is None
    seen = ex.query_cpu("V", points, "kl", [queries, queries], queries, 5)
    assert 0 < seen["least"] <= seen["mean"] <= seen["most"]
    assert ex.build_ratios({"R": 2.0, "BBT": 6.0, "V": 1.0}) == {"BBT/R": 3.0, "R/V": 2.0}


def test_workload_bits_lower_the_distortion_of_skewed_data(points, queries):
    from divsearch.functions.workload import allocate_bits, grid_distortion

    w = ex.grid_weights(points, queries, "neglog")
    assert grid_distortion(w, allocate_bits(w, 6 * len(w))) < grid_distortion(w, [6] * len(w))
    size = {m: costs.index_size(costs.index_of(m, points, queries, "neglog", bits=6)).first() for m in ("V", "V-BQ", "R", "BBT")}
    assert size["V"].bytes == size["V-BQ"].bytes == 1600 * 5 * 6 // 8 and size["R"].points == size["BBT"].points == 1600
