"""Lifting, divergences, and linear-scan search: the exact answer every index must give."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DoubleType, StructField, StructType

from ..functions.bounds import implied_intervals
from ..functions.generators import UNROLL, Generator, generator, summed, total
from ..shipping import ship_code
from ..storage import stored

#: Queries that are broadcast at once; larger sets are answered block by block.
MAX_QUERIES = 4096
#: Queries that are sent at once to counts over pairs, and the queries and cells of the blocks
#: that a task makes of them.
MAX_SENT, PAIR_QUERIES, PAIR_CELLS = 1 << 17, 1024, 1 << 16


def dimension(points: DataFrame) -> int:
    """The common vector length; an error if lengths differ, 0 for an empty table."""
    low, high = points.agg(F.min(F.size("vec")), F.max(F.size("vec"))).first()
    if low != high:
        raise ValueError(f"vectors of length {low} and {high} in one table")
    return low or 0


def prepared(points: DataFrame, gen: str | Generator, query: bool = False, policy: str = "reject") -> tuple[DataFrame, int, int]:
    """(points, vector length, number of points), after one pass over the vectors.

    ``reject`` raises when a vector lies outside the generator's domain (also for nulls and
    NaN), ``drop`` leaves such rows out, ``clip`` lifts coordinates to 1e-3 (and to 0.999 for
    ``unit``) and raises for what is left.  Vectors of different lengths are an error."""
    gen = generator(gen)
    if policy not in ("reject", "drop", "clip"):
        raise ValueError("policy must be reject, drop or clip")
    ok = gen.in_domain(F.col("vec"), query)
    if policy == "clip":
        top = F.lit(0.999 if gen.domain == "unit" else 1.7e308)
        known = lambda x: x.isNotNull() & ~F.isnan(x)
        points = points.withColumn("vec", F.transform("vec", lambda x: F.when(known(x), F.least(F.greatest(x, F.lit(1e-3)), top)).otherwise(x)))
    if policy == "drop":
        points = points.where(ok)
    low, high, n, bad = points.agg(
        F.min(F.size("vec")), F.max(F.size("vec")), F.count(F.lit(1)), F.count_if(~ok)).first()
    if bad:
        raise ValueError(f"{bad} vectors outside the domain of {gen.key}")
    if low != high:
        raise ValueError(f"vectors of length {low} and {high} in one table")
    return points, low or 0, n


def check_domain(points: DataFrame, gen: str | Generator, query: bool = False, policy: str = "reject") -> DataFrame:
    """The points that may be searched, under a policy of ``prepared``."""
    return prepared(points, gen, query, policy)[0]


def lift(points: DataFrame, gen: str | Generator, d: int) -> DataFrame:
    """Append ``f``, the generator's value: the extended point is (vec, f)."""
    return points.withColumn("f", generator(gen).f(F.col("vec"), d))


def query_vectors(queries: DataFrame, gen: str | Generator, d: int, *keep: str) -> DataFrame:
    """(qid, q, v, offset, keep): the divergence is offset plus the product of (vec, f) with v."""
    gen = generator(gen)
    s = gen.grad(F.col("vec"), d)
    offset = total([x * F.col("vec")[i] for i, x in enumerate(s)]) - gen.f(F.col("vec"), d)
    return queries.select("qid", F.col("vec").alias("q"), F.array(*[-x for x in s], F.lit(1.0)).alias("v"), offset.alias("offset"), *keep)


def query_blocks(queries: DataFrame, gen: str | Generator, d: int, policy: str = "reject", most: int | None = None) -> list[DataFrame]:
    """The queries (qid, vec), checked, in blocks of at most ``most`` rows (one where they fit)."""
    most = most or MAX_QUERIES
    queries, length, n = prepared(queries.select("qid", "vec"), gen, True, policy)
    if n and d and length != d:
        raise ValueError(f"queries of length {length} for points of length {d}")
    if n > MAX_QUERIES and queries.groupBy("qid").count().agg(F.max("count")).first()[0] > MAX_QUERIES:
        raise ValueError("query ids repeat too often")
    if n <= most:
        return [queries]
    parts = -(-2 * n // most)
    part = F.pmod(F.xxhash64("qid"), F.lit(parts))
    if queries.groupBy(part.alias("b")).count().agg(F.max("count")).first()[0] > most:
        raise ValueError("query ids repeat too often to be dealt to blocks")
    return [queries.where(part == i) for i in range(parts)]


def distinct_blocks(queries: DataFrame, gen: str | Generator, d: int, most: int | None = None) -> list[DataFrame]:
    """The different vectors of the queries (qid, vec, times), checked, in blocks: counts over
    pairs need each once, with the number of its copies."""
    most = most or MAX_SENT
    queries, length, n = prepared(queries.select("qid", "vec"), gen, True)
    if n and d and length != d:
        raise ValueError(f"queries of length {length} for points of length {d}")
    groups = stored(queries.groupBy("vec").agg(F.min("qid").alias("qid"), F.count(F.lit(1)).alias("times")).select("qid", "vec", "times"), "distinct")
    parts = max(1, -(-2 * groups.count() // most) if n > most else 1)
    return [groups.where(F.pmod(F.xxhash64("vec"), F.lit(parts)) == i) for i in range(parts)]


def in_blocks(queries: DataFrame, gen: str | Generator, d: int, search: Callable[[DataFrame], DataFrame], policy: str = "reject", most: int | None = None) -> DataFrame:
    """``search`` over broadcast tables of query vectors (qid, q, v, offset), block by block."""
    return reduce(DataFrame.unionByName, [search(F.broadcast(query_vectors(b, gen, d))) for b in query_blocks(queries, gen, d, policy, most)])


def projection(vec: Column, f: Column, v: Column, d: int) -> Column:
    return f + summed(d, lambda i: vec[i] * v[i])


def divergence(p: Column, q: Column, gen: str | Generator, d: int) -> Column:
    """Straight from the definition: f(p) - f(q) - <gradient at q, p - q>."""
    gen = generator(gen)
    if gen.separable:
        return summed(d, lambda i: gen.term(p[i], q[i]))
    return gen.f(p, d) - gen.f(q, d) - total([s * (p[i] - q[i]) for i, s in enumerate(gen.grad(q, d))])


def scored(points: DataFrame, vectors: DataFrame, d: int) -> DataFrame:
    """(qid, id, distance) of all points to a broadcast table of query vectors, through the
    projection; points carry ``f``."""
    score = projection(F.col("vec"), F.col("f"), F.col("v"), d) + F.col("offset")
    return points.join(vectors, how="cross").select("qid", "id", F.greatest(score, F.lit(0.0)).alias("distance"))


#: Cells of points that a task holds at once, rows and queries of a block of scores (it stays in
#: the cache of a core), rows of a first threshold, and found rows that a task holds or gives.
BLOCK_CELLS, BLOCK_ROWS, BLOCK_QUERIES, SEED_ROWS, HELD_ROWS = 1 << 21, 256, 256, 1024, 1 << 20


def most_queries(k: int) -> int:
    """Queries that are sent at once to a search of the ``k`` nearest by blocks."""
    return max(MAX_QUERIES, min(MAX_SENT, 2 * BLOCK_CELLS // k))


def block_scores(lifted: DataFrame, vectors: DataFrame, d: int, k: int | None = None, theta: float | None = None) -> DataFrame:
    """(qid, id, distance) by matrix products of blocks of points with blocks of queries: all
    within ``theta``, or a superset of the ``k`` nearest, as each task keeps what is within the
    k-th distance of its points.  Products of arrays are far faster than a row for each pair,
    and generated code for many coordinates is too long to be compiled."""
    ship_code(lifted.sparkSession)
    found = vectors.select("qid", "v", "offset").toArrow()  # at most a block
    m = found.num_rows
    matrix = np.hstack([listed(found["v"], m, d + 1), found["offset"].to_numpy()[:, None]])
    qid_type, id_type = vectors.schema["qid"].dataType, lifted.schema["id"].dataType
    schema = StructType([StructField("qid", qid_type), StructField("id", id_type), StructField("distance", DoubleType())])
    qids = pa.concat_arrays(found["qid"].chunks) if m else pa.array([], to_arrow_type(qid_type))
    sent = lifted.sparkSession.sparkContext.broadcast((qids, np.ascontiguousarray(matrix.T)))
    holds = k is not None and k * m <= 4 * BLOCK_CELLS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids, vt = sent.value
        m = len(qids)
        reach = np.full(m, np.inf if theta is None else theta)
        held: dict[int, tuple[np.ndarray, pa.Array, np.ndarray]] = {}  # by block of queries: query, id, distance

        def rows(j: np.ndarray, ids: pa.Array, x: np.ndarray) -> Iterator[pa.RecordBatch]:
            for at in range(0, len(j), HELD_ROWS):
                part = slice(at, at + HELD_ROWS)
                yield pa.RecordBatch.from_arrays([qids.take(pa.array(j[part])), ids[part], pa.array(x[part])], names=["qid", "id", "distance"])

        def cut(j: np.ndarray, x: np.ndarray) -> np.ndarray:
            """Which rows to keep: those within the k-th distance of their query, the new reach."""
            order = np.lexsort((x, j))
            by = j[order]
            first = np.flatnonzero(np.diff(by, prepend=-1))
            kth = order[first[np.diff(first, append=len(by)) >= k] + k - 1]
            reach[j[kth]] = np.minimum(reach[j[kth]], x[kth] + 2e-9)
            return np.flatnonzero(x <= reach[j])

        def block(ids: pa.Array, x: np.ndarray, at: int) -> Iterator[pa.RecordBatch]:
            """The points ``x`` meet the block of queries from ``at``."""
            width = min(BLOCK_QUERIES, m - at)
            v, near = np.ascontiguousarray(vt[:, at:at + width]), reach[at:at + width]
            cells, flags = np.empty((BLOCK_ROWS, width)), np.empty((BLOCK_ROWS, width), dtype=bool)
            if holds and k <= len(x) and np.isinf(near).any():
                near[:] = np.minimum(near, np.partition(np.maximum(x[:max(SEED_ROWS, 4 * k)] @ v, 0.0), k - 1, axis=0)[k - 1] + 2e-9)
            new: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # query, row of x, distance
            waiting, known = 0, 0
            for start in range(0, len(x), BLOCK_ROWS):
                rows_met = min(BLOCK_ROWS, len(x) - start)
                dist = np.matmul(x[start:start + rows_met], v, out=cells[:rows_met])
                flag = np.less_equal(dist, near, out=flags[:rows_met])
                if not np.count_nonzero(flag):
                    continue
                flat = np.flatnonzero(flag)
                i, j = np.divmod(flat, width)
                new.append((j + at, i + start, np.maximum(dist.ravel()[flat], 0.0)))
                waiting += len(flat)
                if holds and waiting - known > 2 * k * width + BLOCK_ROWS * width:
                    j, i, y = (np.concatenate(c) for c in zip(*new))
                    keep = cut(j, y)
                    new, known = [(j[keep], i[keep], y[keep])], len(keep)
                    waiting = known
                elif not holds and waiting > HELD_ROWS:
                    j, i, y = (np.concatenate(c) for c in zip(*new))
                    yield from rows(j, ids.take(pa.array(i)), y)
                    new, waiting = [], 0
            if not new:
                return
            j, i, y = (np.concatenate(c) for c in zip(*new))
            if not holds:
                yield from rows(j, ids.take(pa.array(i)), y)
                return
            keep = cut(j, y)
            j, fresh, y = j[keep], ids.take(pa.array(i[keep])), y[keep]
            if at in held:
                old = held[at]
                j, fresh, y = np.concatenate([old[0], j]), pa.concat_arrays([old[1], fresh]), np.concatenate([old[2], y])
                keep = cut(j, y)
                j, fresh, y = j[keep], fresh.take(pa.array(keep)), y[keep]
            held[at] = (j, fresh, y)
            if len(j) > 4 * k * width + HELD_ROWS:  # many equal distances: no more than this is held
                yield from rows(*held.pop(at))

        def meet(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            x = np.vstack([np.hstack([listed(b.column(1), b.num_rows, d), b.column(2).to_numpy()[:, None], np.ones((b.num_rows, 1))]) for b in parts])
            ids = pa.concat_arrays([b.column(0) for b in parts])
            for at in range(0, m, BLOCK_QUERIES):
                yield from block(ids, x, at)

        size, waiting, parts = max(1, BLOCK_CELLS // (d + 2)), 0, []
        for b in batches:
            for at in range(0, b.num_rows if m else 0, size):
                parts.append(b.slice(at, size))
                waiting += parts[-1].num_rows
                if waiting >= size:
                    yield from meet(parts)
                    waiting, parts = 0, []
        if parts:
            yield from meet(parts)
        for found in held.values():
            yield from rows(*found)

    return lifted.select("id", "vec", "f").mapInArrow(run, schema)


def listed(column: pa.Array | pa.ChunkedArray, n: int, d: int) -> np.ndarray:
    """A column of ``n`` arrays of ``d`` numbers as a matrix."""
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if n else pa.array([], column.type)
    return column.flatten().to_numpy(zero_copy_only=False).reshape(n, d)


def top_k(found: DataFrame, k: int) -> DataFrame:
    """(qid, id, distance, rank): the k nearest by (distance to 9 digits, id).  Each task
    keeps k rows a query before anything is shuffled."""
    if k <= 0:
        raise ValueError("k must be positive")
    order = Window.partitionBy("qid").orderBy(F.round("distance", 9), "id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def equal_rows(rows: DataFrame, key: str) -> tuple[DataFrame, DataFrame] | None:
    """((key, vec) of each different vector, named by its least key; (rep, key) of all rows), or
    None where less than half of the rows repeat a vector or keys do not name rows."""
    groups = stored(rows.groupBy("vec").agg(F.min(key).alias(key), F.count(F.lit(1)).alias("n")), "equal")
    different, n = groups.agg(F.count(F.lit(1)), F.sum("n")).first()
    if not n or 2 * different > n or rows.agg(F.count_distinct(key)).first()[0] != n:
        return None
    held = rows.join(groups.select("vec", F.col(key).alias("rep")), "vec").select("rep", key)
    return groups.select(key, "vec"), stored(held, "held")


def by_vector(points: DataFrame, queries: DataFrame, k: int | None, search: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """A search in which equal vectors of points and of queries meet once, where many are equal;
    the answers are of all rows.

    ``search`` takes (points, queries) and gives (qid, id, distance), with ``k`` the k nearest.
    In the order of (distance, id) a point among the k nearest has a vector among the k vectors
    of least (distance, least id): each vector before it holds a point before it."""
    few, asked = equal_rows(points.select("id", "vec"), "id"), equal_rows(queries.select("qid", "vec"), "qid")
    found = search(few[0] if few else points, asked[0] if asked else queries)
    if few or asked:
        found = stored(found, "by-vector", spread=True)  # few rows that stand for many: each core gives a share
    if few:
        held = few[1]
        if k is not None:
            held = held.withColumn("r", F.row_number().over(Window.partitionBy("rep").orderBy("id"))).where(F.col("r") <= k).drop("r")
        found = found.select("qid", F.col("id").alias("rep"), "distance").join(held, "rep").select("qid", "id", "distance")
        found = found if k is None else top_k(found, k)
    if asked:
        found = found.withColumnRenamed("qid", "rep").join(asked[1], "rep")
    return found.select("qid", "id", "distance", *(["rank"] if k is not None else []))


def knn_scan(points: DataFrame, queries: DataFrame, k: int, gen: str | Generator, score: str = "projection", policy: str = "reject") -> DataFrame:
    """Linear scan: exact k nearest neighbours of each query (all points if there are fewer)."""
    if k <= 0:
        raise ValueError("k must be positive")
    if score not in ("projection", "definition"):
        raise ValueError("score must be projection or definition")
    points, d, _ = prepared(points, gen, policy=policy)
    if score == "projection":
        lifted = lift(points.select("id", "vec"), gen, d)
        # a task holds k distances of each query; beyond a block of them, pairs are ranked as rows
        by_block = d > UNROLL or k * MAX_QUERIES <= BLOCK_CELLS
        scores = (lambda vectors: block_scores(lifted, vectors, d, k=k)) if by_block else (lambda vectors: scored(lifted, vectors, d))
        return in_blocks(queries, gen, d, lambda vectors: top_k(scores(vectors), k), policy, most_queries(k) if by_block else None)
    value = F.greatest(divergence(F.col("vec"), F.col("q"), gen, d), F.lit(0.0)).alias("distance")
    return in_blocks(queries, gen, d, lambda vectors: top_k(points.join(vectors.select("qid", "q"), how="cross").select("qid", "id", value), k), policy)


def range_scan(points: DataFrame, queries: DataFrame, theta: float, gen: str | Generator, policy: str = "reject") -> DataFrame:
    """All points within ``theta`` (inclusive), by the projection threshold."""
    if theta < 0:
        raise ValueError("theta must not be negative")
    points, d, _ = prepared(points, gen, policy=policy)
    lifted = lift(points.select("id", "vec"), gen, d)
    if d > UNROLL:
        return in_blocks(queries, gen, d, lambda vectors: block_scores(lifted, vectors, d, theta=float(theta)), policy)
    score = projection(F.col("vec"), F.col("f"), F.col("v"), d)
    near = score <= F.lit(float(theta)) - F.col("offset")
    value = F.greatest(projection(F.col("vec"), F.col("f"), F.col("v"), d) + F.col("offset"), F.lit(0.0)).alias("distance")
    return in_blocks(queries, gen, d, lambda vectors: lifted.join(vectors, near).select("qid", "id", value), policy)


def range_by_intervals(points: DataFrame, query: list[float], theta: float, gen: str | Generator) -> DataFrame:
    """Range search of one query over flat columns c1..cd: the implied intervals are plain
    comparisons that reach the Parquet scan, the exact test follows.  Rows outside the domain
    are not searched (no interval holds NaN or null)."""
    gen = generator(gen)
    d = len(query)
    for i, (low, high) in enumerate(implied_intervals(query, theta, gen), 1):
        points = points.where(F.col(f"c{i}").between(low, high))
    q = F.array(*map(F.lit, map(float, query)))
    vec = F.array(*[F.col(f"c{i}") for i in range(1, d + 1)])
    points = points.where(gen.in_domain(vec))
    return points.withColumn("distance", F.greatest(divergence(vec, q, gen, d), F.lit(0.0))).where(F.col("distance") <= theta).select("id", "distance")


def flat(points: DataFrame, d: int) -> DataFrame:
    """Coordinates as columns c1..cd, whose row-group statistics are boxes."""
    return points.select("id", *[F.col("vec")[i].alias(f"c{i + 1}") for i in range(d)], *[c for c in points.columns if c not in ("id", "vec")])


def gram_scores(points: DataFrame, queries: DataFrame, gen: str | Generator) -> DataFrame:
    """(qid, id, score): plain products of extended points and query vectors."""
    points, d, _ = prepared(points, gen)
    lifted = lift(points.select("id", "vec"), gen, d)
    score = projection(F.col("vec"), F.col("f"), F.col("v"), d)
    return in_blocks(queries, gen, d, lambda vectors: lifted.join(vectors, how="cross").select("qid", "id", score.alias("score")))


def metric_violations(points: DataFrame, queries: DataFrame, gen: str | Generator, pivots: int = 5) -> DataFrame:
    """(pairs, asymmetric, triples, broken): how often symmetry and the triangle inequality
    fail between queries and all points.

    A pair is a query and another point; a triple goes from a query to a point by way of one
    of the ``pivots`` queries of least id.  Tasks count their points by matrix products of
    blocks; no pair becomes a row."""
    points, d, _ = prepared(points.where("id is not null"), gen)
    queries = queries.where("qid is not null")
    ship_code(points.sparkSession)
    names = ["asymmetric", "broken"]
    first = queries.orderBy("qid").limit(pivots)
    by = _sides(_both_sides(first.withColumn("times", F.lit(1)), gen, d).collect(), d)

    def counts(part: DataFrame) -> DataFrame:
        sent = points.sparkSession.sparkContext.broadcast((_sides(_both_sides(part, gen, d).collect(), d), by))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (times, q, w), (_, p, z) = sent.value
            m, odd, broken = len(times), 0, 0
            qp = z @ q.T + 1e-9  # (pivot, query)
            to, fro = np.ascontiguousarray(q.T), np.ascontiguousarray(w.T)
            width = min(PAIR_QUERIES, max(1, m))
            size = max(1, PAIR_CELLS // width)
            for b in batches:
                n = b.num_rows
                vec, v = (b.column(k).flatten().to_numpy(zero_copy_only=False).reshape(n, -1) for k in (1, 3))
                f, offset, copies = (b.column(k).to_numpy() for k in (2, 4, 5))
                x, y = np.hstack([vec, f[:, None], np.ones((n, 1))]), np.hstack([v, offset[:, None]])
                px = y @ p.T
                for at in range(0, n, size):
                    i = slice(at, at + size)
                    for start in range(0, m, width):
                        j = slice(start, start + width)
                        there = y[i] @ to[:, j]
                        gap = x[i] @ fro[:, j]
                        np.subtract(there, gap, out=gap)
                        np.abs(gap, out=gap)
                        odd += weighted(gap > 1e-9, copies[i], times[j])
                        for k in range(len(p)):
                            np.add(px[i, k, None], qp[None, k, j], out=gap)
                            broken += weighted(there > gap, copies[i], times[j])
            yield pa.RecordBatch.from_arrays([pa.array([odd], pa.int64()), pa.array([broken], pa.int64())], names=names)

        return sides.mapInArrow(run, ", ".join(f"{x} bigint" for x in names))

    grouped = points.groupBy("vec").agg(F.min("id").alias("qid"), F.count(F.lit(1)).alias("times"))
    sides = stored(_both_sides(grouped, gen, d), "sides", spread=True)
    parts = [counts(b) for b in distinct_blocks(queries, gen, d)]
    found = reduce(DataFrame.unionByName, parts).agg(*[F.sum(x).alias(x) for x in names])
    # an id's distance to itself is 0, which breaks neither rule: only the numbers of pairs and
    # triples must leave out where two of the three are one
    n, m = points.count(), queries.count()
    same = points.join(queries.select("qid"), F.col("id") == F.col("qid")).count()
    met = lambda table, key: {r[0]: r[1] for r in table.join(F.broadcast(first.select(F.col("qid").alias("pid")).distinct()), F.col(key) == F.col("pid")).groupBy("pid").count().collect()}
    own, asked, triples = met(points, "id"), met(queries, "qid"), 0
    for (pid,) in first.select("qid").collect():
        held, others = own.get(pid, 0), m - asked[pid]
        triples += others * (n - held) - (same - asked[pid] * held)
    return found.select(F.lit(n * m - same).cast("long").alias("pairs"), "asymmetric", F.lit(triples).cast("long").alias("triples"), "broken")


def _both_sides(rows: DataFrame, gen: str | Generator, d: int) -> DataFrame:
    """Rows (qid, vec, times) as points (vec, f) and as queries (v, offset)."""
    return query_vectors(rows, gen, d, "times").select("qid", F.col("q").alias("vec"), generator(gen).f(F.col("q"), d).alias("f"), "v", "offset", "times")


def _sides(rows: list, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(times, (vec, f, 1), (v, offset)): the divergence from row a of the second to row b of the
    third array is their product."""
    point = np.array([[*r["vec"], r["f"], 1.0] for r in rows]).reshape(len(rows), d + 2)
    query = np.array([[*r["v"], r["offset"]] for r in rows]).reshape(len(rows), d + 2)
    return np.array([r["times"] for r in rows], dtype=np.int64), point, query


def weighted(hit: np.ndarray, rows: np.ndarray, columns: np.ndarray) -> int:
    """Number of hits where each row and column stands for so many."""
    return int(rows @ (hit.astype(np.float64) @ columns)) if hit.any() else 0
