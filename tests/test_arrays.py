"""Searches by arrays: answers of a scan, and no pair of a box and a query is written."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from divsearch.functions.workload import query_stats
from divsearch.operators import boxes
from divsearch.operators.rtree import RTree
from divsearch.operators.search import knn_scan, query_vectors, range_scan


@pytest.fixture(scope="module")
def data(spark):
    x = np.random.default_rng(5).dirichlet([2.0] * 5, 3000)
    points = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id bigint, vec array<double>").cache()
    return points, points.where("id % 7 = 0").select(F.col("id").alias("qid"), "vec")


def ranks(found):
    return sorted((r.qid, r.id, r["rank"]) for r in found.collect())


@pytest.mark.parametrize("gen", ["kl", "neglog"])
@pytest.mark.parametrize("mode", ["flat", "descend", "best_first"])
def test_pairs_are_not_written(data, monkeypatch, mode, gen):
    points, queries = data

    def never(*_, **__):
        raise AssertionError("a table of pairs is written")

    monkeypatch.setattr(boxes, "stored", never)
    want = ranks(knn_scan(points, queries, 4, gen))
    for bound in ("naive", "both"):
        assert ranks(RTree.build(points, gen, 1024).knn(queries, 4, bound, mode)) == want
    stats = query_stats(query_vectors(queries, gen, 5))
    grown = RTree.build(points, gen, 512, "insert", "distortion", stats, slab_points=700)
    assert ranks(grown.knn(queries, 4, "naive", mode)) == want


def test_equal_points_and_radius(data, spark):
    points, queries = data
    many = points.unionByName(points.where("id < 3").crossJoin(spark.range(400).withColumnRenamed("id", "c")).select((F.col("id") + 10000 + 3 * F.col("c")).alias("id"), "vec"))
    tree = RTree.build(many, "kl", 1024)
    for k in (1, 10, 700):
        assert ranks(tree.knn(queries, k)) == ranks(knn_scan(many, queries, k, "kl"))
    for theta in (0.0, 0.02):
        near = {(r.qid, r.id) for r in tree.range(queries, theta).collect()}
        assert near == {(r.qid, r.id) for r in range_scan(many, queries, theta, "kl").collect()} and near
    assert tree.knn(queries.where("qid < 0"), 3).count() == 0 and RTree.build(points.limit(0), "kl").knn(queries, 3).count() == 0


@pytest.mark.parametrize("code", ["V", "V-BQ"])
def test_candidates_of_cells_are_not_written(data, monkeypatch, code):
    from divsearch.operators import costs, vafile

    labels, keep = [], vafile.stored
    monkeypatch.setattr(vafile, "stored", lambda df, label="rows", spread=False: (labels.append(label), keep(df, label, spread))[1])
    points, queries = data
    assert ranks(costs.run_method(code, points, queries, "kl", 4, bits=4)) == ranks(knn_scan(points, queries, 4, "kl"))
    assert "within" not in labels
