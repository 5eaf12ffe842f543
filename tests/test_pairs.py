"""Counts over pairs, from blocks of arrays."""

import math

import numpy as np
from pyspark.sql import functions as F

from divsearch.functions.generators import generator
from divsearch.operators import costs
from divsearch.operators.boxes import np_bounds
from divsearch.operators.rtree import box_table
from divsearch.operators.search import lift, metric_violations, query_vectors


def test_rules_are_counted_without_rows_for_pairs(spark):
    rng = np.random.default_rng(8)
    few = rng.dirichlet(np.ones(3), 7)
    rows = [(i, [float(x) for x in few[i % 7]]) for i in range(40)]
    df = spark.createDataFrame(rows, "id bigint, vec array<double>")
    asked = [(i, v) for i, v in rows if i % 4 == 0]
    found = metric_violations(df, df.where("id % 4 = 0").withColumnRenamed("id", "qid"), "kl", 3)
    assert "NestedLoopJoin" not in found._jdf.queryExecution().toString()
    kl = lambda p, q: sum(a * math.log(a / b) - a + b for a, b in zip(p, q))
    pairs = [(q, x) for i, q in asked for j, x in rows if i != j]
    triples = [(q, p, x) for i, q in asked for k, p in asked[:3] for j, x in rows if len({i, j, k}) == 3]
    row = found.first()
    assert (row.pairs, row.triples) == (len(pairs), len(triples))
    assert row.asymmetric == sum(abs(kl(q, x) - kl(x, q)) > 1e-9 for q, x in pairs)
    assert row.broken == sum(kl(q, x) > kl(q, p) + kl(p, x) + 1e-9 for q, p, x in triples)


def test_bounds_are_checked_without_rows_for_pairs(spark):
    rng = np.random.default_rng(9)
    few = rng.dirichlet(np.ones(3), 12)
    df = spark.createDataFrame([(i, [float(x) for x in few[i % 12]], i % 4) for i in range(60)], "id bigint, vec array<double>, leaf_id bigint")
    queries = df.where("id % 5 = 0").select(F.col("id").alias("qid"), "vec")
    # each box is that of another leaf: many distances are outside its bounds
    boxes = box_table(lift(df, "kl", 3), ["leaf_id"], 3).withColumn("leaf_id", (F.col("leaf_id") + 1) % 4)
    own = {r.leaf_id: (np.array([r.lo]), np.array([r.hi])) for r in boxes.collect()}
    asked = query_vectors(queries, "kl", 3).collect()
    points = lift(df, "kl", 3).collect()
    for bound in ("naive", "both"):
        found = costs.bound_violations(df, boxes, queries, generator("kl"), 3, bound)
        assert "NestedLoopJoin" not in found._jdf.queryExecution().toString()
        outside = 0
        for q in asked:
            for p in points:
                low, high = np_bounds(*own[p.leaf_id], np.array([q.q]), np.array([q.v]), np.array([q.offset]), generator("kl"), 3, bound)
                dist = float(np.dot([*p.vec, p.f], q.v)) + q.offset
                outside += not low[0, 0] <= dist <= high[0, 0]
        assert tuple(found.first()) == (60 * 12, outside) and outside > 0
