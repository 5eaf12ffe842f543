"""Counters of the experiments, from blocks of arrays."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from divsearch.operators import costs, search
from divsearch.operators.boxes import np_bounds
from divsearch.operators.rtree import RTree
from divsearch.operators.search import query_vectors
from divsearch.operators.vafile import VAFile, cell_box
from divsearch.sources import fixtures as fx


@pytest.mark.parametrize("bound", ["naive", "both"])
def test_counters_make_no_rows_for_pairs(spark, monkeypatch, bound):
    rng = np.random.default_rng(3)
    df = spark.createDataFrame([(i, [float(x) for x in v]) for i, v in enumerate(rng.uniform(0.01, 1, (700, 3)))], "id bigint, vec array<double>").cache()
    queries = fx.query_set(df)
    limits = spark.createDataFrame([(float(t), q.qid, t * (1 + q.qid % 3)) for t in (0.01, 0.3) for q in queries.collect()], "value double, qid bigint, t double")
    tree, va = RTree.build(df, "neglog", 512), VAFile.build(df, "neglog", 3)
    lo, hi = cell_box(va.ranges, va.bits)
    cells = va.codes.select(lo.alias("lo"), hi.alias("hi")).collect()
    asked = query_vectors(queries, "neglog", 3).collect()
    side = [np.array([r[c] for r in asked]) for c in ("q", "v", "offset")]
    within = lambda rows: np_bounds(np.array([r.lo for r in rows]), np.array([r.hi for r in rows]), *side, tree.gen, 3, bound)[0]
    nodes, reach = tree.nodes().collect(), {(r.value, r.qid): r.t for r in limits.collect()}
    boxes, codes = within(nodes), within(cells)
    found = costs.rtree_cost(tree, queries, limits, bound)
    counted = costs.va_cost(va, queries, limits, bound, 4096, False)
    for made in (found, counted):
        plan = made._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "MapInArrow" in plan
    found, counted = ({(r.value, r.qid): r for r in t.collect()} for t in (found, counted))
    assert len(found) == len(counted) == len(reach) and {r.level for r in nodes} > {0}
    for j, q in enumerate(asked):
        for value in (0.01, 0.3):
            t = reach[value, q.qid]
            hit = [n for n, lb in zip(nodes, boxes[:, j]) if lb <= t or n.level == 0]
            assert found[value, q.qid].distances == sum(n.n for n in hit if n.leaf) and found[value, q.qid].leaves_read == sum(n.leaf for n in hit)
            assert counted[value, q.qid].refined == int((codes[:, j] <= t).sum())


def test_held_rows_are_cut_and_queries_sent_together(spark, monkeypatch):
    rng = np.random.default_rng(4)
    df = spark.createDataFrame([(i, [float(x) for x in v]) for i, v in enumerate(rng.uniform(0.01, 1, (3000, 3)))], "id bigint, vec array<double>").cache()
    queries = df.where("id % 6 = 0").select(F.col("id").alias("qid"), "vec")
    wanted = search.knn_scan(df, queries, 7, "kl", "definition").selectExpr("qid", "id", "rank", "round(distance, 9)").collect()
    monkeypatch.setattr(search, "MAX_QUERIES", 50)
    parts = []
    whole = search.block_scores
    monkeypatch.setattr(search, "block_scores", lambda lifted, vectors, *a, **o: (parts.append(1), whole(lifted, vectors, *a, **o))[1])
    found = search.knn_scan(df, queries, 7, "kl").selectExpr("qid", "id", "rank", "round(distance, 9)").collect()
    assert sorted(map(tuple, found)) == sorted(map(tuple, wanted)) and len(parts) == 1


def test_keys_are_dealt_before_vectors_are_made(spark, tmp_path):
    spark.range(40).coalesce(1).write.parquet(str(tmp_path / "keys"))
    one = spark.read.parquet(str(tmp_path / "keys"))
    assert one.rdd.getNumPartitions() == 1 and fx.dealt(one).rdd.getNumPartitions() > 1
    assert fx.md5_mixture(one, 3).count() == 40


@pytest.mark.parametrize("buyers, shift", [(1000, 0), (6, 0), (1000, 1 << 33)])
def test_shared_parts_are_counted_without_rows_for_pairs(spark, tmp_path, monkeypatch, buyers, shift):
    rng = np.random.default_rng(5)
    items = [(i, int(p)) for i in range(60) for p in rng.integers(0, 25, 8)]
    spark.createDataFrame(items, "l_orderkey bigint, l_partkey bigint").write.parquet(str(tmp_path / "lineitem.parquet"))
    spark.createDataFrame([(i, i // 2 + shift) for i in range(60)], "o_orderkey bigint, o_custkey bigint").write.parquet(str(tmp_path / "orders.parquet"))
    monkeypatch.setattr(fx, "PART_PAIRS", 100)
    owns = {c: {p for i, p in items if i // 2 == c} for c in range(30)}
    wanted = {(a + shift, b + shift) for a in owns for b in owns if a < b and len(owns[a] & owns[b]) >= 6}
    found = fx.co_customers(spark, str(tmp_path), 6, buyers)
    rows = [tuple(r) for r in found.collect()]
    assert set(rows) == wanted and len(rows) == len(wanted) > 10
    if not shift:  # pairs that fit one number travel as compressed differences
        assert "Aggregate" not in found._jdf.queryExecution().optimizedPlan().toString().split("MapInArrow")[1]
