"""Searches in which equal vectors meet once give the answers of all rows."""

import numpy as np
import pytest

from divsearch.operators import costs
from divsearch.operators.search import by_vector, knn_scan, range_scan


def copies(spark, n, times, key, shift=0):
    rng = np.random.default_rng(7)
    x = rng.integers(1, 5, (n, 3)).astype(float)
    rows = [(int(i + n * c + shift), (x[i] / x[i].sum()).tolist()) for i in range(n) for c in range(times)]
    return spark.createDataFrame(rows, f"{key} bigint, vec array<double>").cache()


@pytest.mark.parametrize("code", ["LS", "R", "R-BQ", "V-B", "BBT"])
def test_answers_are_of_all_rows(spark, code):
    points, queries = copies(spark, 60, 7, "id"), copies(spark, 20, 3, "qid", 1000)
    met = []
    wanted = sorted(map(tuple, knn_scan(points, queries, 9, "kl").selectExpr("qid", "id", "rank", "round(distance, 9)").collect()))
    found = costs.run_method(code, points, queries, "kl", 9).selectExpr("qid", "id", "rank", "round(distance, 9)")
    assert sorted(map(tuple, found.collect())) == wanted and len(wanted) == 60 * 9
    near = sorted(map(tuple, range_scan(points, queries, 0.02, "kl").select("qid", "id").collect()))
    assert sorted(map(tuple, costs.run_method(code, points, queries, "kl", None, 0.02).select("qid", "id").collect())) == near

    def scan(p, q):
        met.append((p.count(), q.count()))
        return knn_scan(p, q, 9, "kl")

    assert sorted(map(tuple, by_vector(points, queries, 9, scan).selectExpr("qid", "id", "rank", "round(distance, 9)").collect())) == wanted
    assert met[0][0] <= 60 and met[0][1] <= 20


def test_rows_without_a_name_of_their_own(spark):
    points = copies(spark, 10, 4, "id")
    for odd in (points.unionByName(points.limit(3)), points.selectExpr("IF(id = 1, NULL, id) AS id", "vec")):
        met = []
        by_vector(odd, copies(spark, 5, 3, "qid"), 4, lambda p, q: (met.append(p.count()), knn_scan(p, q, 4, "kl"))[1])
        assert met == [odd.count()]
