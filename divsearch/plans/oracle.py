"""DuckDB SQL for the driver's queries: plain definitions and full scans, no lifting."""

from __future__ import annotations

from ..sources.fixtures import LETTERS, SHIP_ORDER

DIV = {
    "kl": "p[i] * ln(p[i] / q[i]) - p[i] + q[i]",
    "neglog": "p[i] / q[i] - ln(p[i] / q[i]) - 1",
    "sq_euclidean": "(p[i] - q[i]) * (p[i] - q[i])",
    "kl0": "CASE WHEN p[i] > 0 THEN p[i] * ln(p[i] / q[i]) ELSE 0 END - p[i] + q[i]",
    "exp": "exp(p[i]) - exp(q[i]) - exp(q[i]) * (p[i] - q[i])",
}


def share(counts: list[str], alpha: float = 1.0) -> str:
    return "list_transform([" + ", ".join(f"({c} + {alpha})::DOUBLE" for c in counts) + "], lambda x: x / list_sum([" + ", ".join(f"({c} + {alpha})::DOUBLE" for c in counts) + "]))"


def letters(table: str, key: str) -> str:
    counts = [f"(length(text) - length(replace(replace(text, '{c}', ''), '{c.upper()}', '')))" for c in LETTERS]
    named = ", ".join(f"{c} AS n{i}" for i, c in enumerate(counts))
    return f"SELECT id, {share([f'n{i}' for i in range(26)])} AS vec FROM (SELECT {key} AS id, {named} FROM {table})"


PARTS = "SELECT o_custkey AS cust, l_partkey AS part FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
FIELD_COUNTS = (
    "SELECT c_custkey AS id, " + ", ".join(f"count(*) FILTER (WHERE band = {b}) AS n{b}" for b in range(8))
    + f" FROM customer LEFT JOIN (SELECT cust, (p_size - 1) * 8 // 50 AS band FROM ({PARTS}) JOIN part ON part = p_partkey) ON cust = c_custkey GROUP BY 1")
#: Bands without the fourth, unsmoothed: zeros are many.
ZEROS = (
    "SELECT id, [" + ", ".join("0.0" if b == 3 else f"n{b}::DOUBLE / s" for b in range(8)) + f"] AS vec FROM (SELECT *, ({' + '.join(f'n{b}' for b in range(8) if b != 3)})::DOUBLE AS s FROM ({FIELD_COUNTS})) WHERE s > 0")
FIELDS = f"SELECT id, {share([f'n{b}' for b in range(8)])} AS vec FROM ({FIELD_COUNTS})"
EDGES = (
    f"SELECT a.cust AS src, b.cust AS dst FROM (SELECT DISTINCT * FROM ({PARTS})) a JOIN (SELECT DISTINCT * FROM ({PARTS})) b "
    "ON a.part = b.part AND a.cust < b.cust GROUP BY 1, 2 HAVING count(*) >= 6")
SHIPPED = (
    f"SELECT *, row_number() OVER (ORDER BY {', '.join(SHIP_ORDER)}) - 1 AS pos, "
    "24 * CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END + 12 * (l_linestatus = 'O')::INT + month(l_shipdate) - 1 AS cat FROM lineitem")
WINDOW_COUNTS = (
    f"SELECT w.id, s.cat, count(*) AS n FROM (SELECT pos, cat FROM ({SHIPPED})) s, "
    "LATERAL (SELECT unnest(range(greatest(0, (pos - 490) // 10), pos // 10 + 1)) AS id) w "
    "WHERE s.pos >= w.id * 10 AND s.pos < w.id * 10 + 500 AND w.id <= ((SELECT count(*) FROM lineitem) - 500) // 10 GROUP BY 1, 2")
WINDOWS = (
    "SELECT id, list_transform(u, lambda x: (x + 1.0) / 572.0) AS vec FROM (SELECT id, ["
    + ", ".join(f"sum(CASE WHEN cat = {c} THEN n ELSE 0 END)::DOUBLE" for c in range(72)) + f"] AS u FROM ({WINDOW_COUNTS}) GROUP BY id)")
BOX4 = f"SELECT pos AS id, [l_quantity / 50, l_extendedprice / 105000, (l_discount + 0.01) / 0.11, (l_tax + 0.01) / 0.09] AS vec FROM ({SHIPPED})"
SPECTRUM = "SELECT user_id AS id, [" + ", ".join(f"sum(CASE WHEN hour(ts) = {h} THEN value ELSE 0.0 END) + 1" for h in range(24)) + "] AS vec FROM events GROUP BY 1"
EMBED16 = (
    "SELECT id, list_transform(u, lambda x: x / list_sum(u)) AS vec FROM (SELECT vec_id AS id, "
    "list_transform(embedding[1:16], lambda x: exp(8.0 * x::DOUBLE)) AS u FROM embeddings)")
EMBED_RAW = "SELECT vec_id AS id, list_transform(embedding[1:16], lambda x: x::DOUBLE) AS vec FROM embeddings"


def uniform(seed: str, key: str, i) -> str:
    return f"(('0x' || substr(md5('{seed}|' || {key} || '|{i}'), 1, 8))::UBIGINT / 4294967296.0)"


def md5_uniform(d: int, seed: str = "u", key: str = "o_orderkey", table: str = "orders") -> str:
    return f"SELECT {key} AS id, [" + ", ".join(f"round(0.001 + 0.999 * {uniform(seed, key, i)}, 6)" for i in range(d)) + f"] AS vec FROM {table}"


def mixture(d: int, seed: str = "g", key: str = "o_orderkey", table: str = "orders") -> str:
    """Coordinates v0.. of the Gaussian mixture; named draws keep the text short."""
    comp = f"floor({uniform(seed + 'c', key, 0)} * 4)::INT"
    draws = ", ".join(
        f"{uniform(seed + 'm', 'comp', i)} AS m{i}, sqrt(0.5 * {uniform(seed + 's', 'comp', i)}) AS s{i}, {uniform(seed + 'a', key, i)} AS a{i}, {uniform(seed + 'b', key, i)} AS b{i}"
        for i in range(d))
    value = ", ".join(
        f"round(CASE WHEN noise THEN 0.001 + 0.999 * a{i} ELSE least(greatest(m{i} + s{i} * (sqrt(-2 * ln(1 - a{i})) * cos(2 * 3.141592653589793::DOUBLE * b{i})), 0.001), 1.0) END, 6) AS v{i}"
        for i in range(d))
    return f"SELECT {key} AS id, {value} FROM (SELECT *, {draws} FROM (SELECT {key}, {comp} AS comp, {uniform(seed + 'n', key, 0)} < 0.01 AS noise FROM {table}))"


def mixture_points(key: str, table: str, d: int) -> str:
    return f"SELECT id, [{', '.join(f'v{i}' for i in range(d))}] AS vec FROM ({mixture(d, key=key, table=table)})"


SESSIONS = (
    "WITH e AS (SELECT *, (ts - lag(ts) OVER w <= INTERVAL 1 HOUR) IS NOT TRUE AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), "
    "g AS (SELECT *, sum(fresh::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM e) "
    "SELECT user_id, min(ts) AS start, count(*) AS n, round(sum(value), 4) AS total FROM g GROUP BY user_id, s")


def asked(remainder: int = 0) -> str:
    """Every point whose id is divisible by 20, as a query."""
    return f"SELECT id AS qid, vec FROM pts WHERE id % 20 = {remainder}"


def sample(n: int, seed: int = 0) -> str:
    return f"SELECT id AS qid, vec FROM pts ORDER BY md5('{seed}|' || id), id LIMIT {n}"


def distances(points: str, queries: str, gen: str, d: int) -> str:
    term = lambda i: DIV[gen].replace("p[i]", f"p[{i}]").replace("q[i]", f"q[{i}]")
    total = " + ".join(f"({term(i)})" for i in range(1, d + 1))
    return (
        f"WITH pts AS MATERIALIZED ({points}), qs AS MATERIALIZED ({queries}), "
        f"dist AS (SELECT qid, id, greatest({total}, 0.0) AS d FROM (SELECT qid, id, pts.vec AS p, qs.vec AS q FROM pts, qs)) ")


def ranked(k: int, extra: str = "") -> str:
    return (
        "SELECT qid, id, rank::INT AS rank, round(d, 6) + 0.0 AS distance FROM "
        f"(SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM dist {extra}) WHERE rank <= {k}")


def knn(points: str, queries: str, gen: str, d: int, k: int, extra: str = "") -> str:
    return distances(points, queries, gen, d) + ranked(k, extra)


def within(points: str, queries: str, gen: str, d: int, theta: float) -> str:
    return distances(points, queries, gen, d) + f"SELECT qid, id, round(d, 6) + 0.0 AS distance FROM dist WHERE d <= {theta}"


# -- experiments: grids, codes, trees and counters in plain SQL -----------------

G = {"kl": "({x} * ln({x}))", "neglog": "(-ln({x}))", "sq_euclidean": "({x} * {x})"}
DG = {"kl": "(ln({x}) + 1)", "neglog": "(-1 / {x})", "sq_euclidean": "(2 * {x})"}


class Lab:
    """Common tables of an experiment over points (id, vec): ext, qs (queries with their
    vectors), st (workload weights), lim (thresholds by setting), and tables made on demand."""

    def __init__(self, points: str, d: int, gen: str, ks: list[int] | None = None, thetas: list[float] | None = None, levels: int = 12, name: str = ""):
        self.d, self.gen, self.levels, self.name, self.made = d, gen, levels, name, {}
        g, dg, n = (lambda x: G[gen].format(x=x)), (lambda x: DG[gen].format(x=x)), name
        rows = range(1, d + 1)
        f = " + ".join(g(f"vec[{i}]") for i in rows)
        v = ", ".join(f"-{dg(f'vec[{i}]')}" for i in rows)
        offset = " + ".join(f"{dg(f'vec[{i}]')} * vec[{i}]" for i in rows)
        self.parts = [
            f"{n}pts AS MATERIALIZED ({points})",
            f"{n}ext AS MATERIALIZED (SELECT id, vec, {f} AS f FROM {n}pts)",
            f"{n}vecs AS (SELECT id, vec AS q, [{v}, 1.0] AS v, {offset} - f AS o, [{', '.join(g(f'vec[{i}]') for i in rows)}] AS g FROM {n}ext)",
            f"{n}qs AS MATERIALIZED (SELECT id AS qid, q, v, o, g FROM {n}vecs WHERE id % 20 = 0)",
            f"{n}st AS MATERIALIZED (SELECT [" + ", ".join(f"avg(greatest(v[{i}], 0.0)) - avg(least(v[{i}], 0.0))" for i in range(1, d + 2)) + f"] AS w FROM {n}vecs WHERE id % 20 = 10)",
            f"{n}rng AS MATERIALIZED (SELECT [" + ", ".join([*(f"min(vec[{i}])" for i in rows), "min(f)"]) + "] AS a, [" + ", ".join([*(f"max(vec[{i}])" for i in rows), "max(f)"]) + f"] AS b, count(*) AS n FROM {n}ext)",
            f"{n}long AS MATERIALIZED (SELECT id, unnest(range(1, {d + 2}))::INT AS dim, unnest(list_append(vec, round(f, 9))) AS y FROM {n}ext)",
        ]
        if thetas is not None:
            lim = " UNION ALL ".join(f"SELECT {t}::DOUBLE AS value, qid, {t}::DOUBLE AS t FROM {n}qs" for t in thetas)
        elif ks is not None:
            total = " + ".join("(" + DIV[gen].replace("p[i]", f"vec[{i}]").replace("q[i]", f"q[{i}]") + ")" for i in rows)
            self.parts.append(f"{n}near AS MATERIALIZED (SELECT * FROM (SELECT qid, d, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM (SELECT qid, id, greatest({total}, 0.0) AS d FROM {n}pts, {n}qs)) WHERE rank <= {max(ks)})")
            lim = " UNION ALL ".join(f"SELECT {k}::DOUBLE AS value, qid, max(d) AS t FROM {n}near WHERE rank <= {k} GROUP BY qid" for k in ks)
        else:
            lim = f"SELECT 0::DOUBLE AS value, 0 AS qid, 0::DOUBLE AS t FROM {n}qs WHERE false"
        self.parts.append(f"{n}lim AS MATERIALIZED ({lim})")

    def low(self, bound: str) -> str:
        """Lower bound of a box (lo, hi) to a query (q, v, o, g), widened by the slack."""
        d = self.d
        naive = " + ".join(["o", *(f"least(v[{i}] * lo[{i}], v[{i}] * hi[{i}])" for i in range(1, d + 2))])
        if bound == "naive":
            best = naive
        else:
            clamp = lambda i: f"least(greatest(q[{i}], lo[{i}]), hi[{i}])"
            term = lambda i: f"greatest({G[self.gen].format(x=clamp(i))} - g[{i}] + v[{i}] * ({clamp(i)} - q[{i}]), 0.0)"
            sep = " + ".join(term(i) for i in range(1, d + 1))
            best = sep if bound == "separable" else f"greatest({naive}, {sep})"
        return f"(({best}) * (1 - 1e-9) - 1e-9)"

    def _add(self, key: str, *parts: str) -> str:
        if key not in self.made:
            self.made[key] = True
            self.parts += parts
        return key

    # -- approximation files

    def codes(self, bits: int, workload: bool) -> str:
        """Cells (id, lo, hi) and, in <key>b, the bits of each dimension."""
        n, d = self.name, self.d
        key = f"{n}v{bits}{'q' if workload else ''}"
        if workload:  # one bit after the other to the widest interval: the largest of all halvings
            each = (
                f"SELECT list(coalesce(b, 0) ORDER BY dim) AS b FROM (SELECT unnest(range(1, {d + 2}))::INT AS dim) LEFT JOIN (SELECT dim, count(*) AS b FROM (SELECT dim, row_number() OVER (ORDER BY x DESC, dim) AS r "
                f"FROM (SELECT dim, wide / pow(2, unnest(range(0, 16))) AS x FROM (SELECT unnest(range(1, {d + 2}))::INT AS dim, unnest(list_transform(range(1, {d + 2}), lambda i: (b[i] - a[i]) * w[i])) AS wide FROM {n}rng, {n}st) WHERE wide > 0)) "
                f"WHERE r <= {bits * (d + 1)} GROUP BY dim) USING (dim)")
        else:
            each = f"SELECT [{', '.join([str(bits)] * (d + 1))}] AS b"
        x = lambda i: "f" if i == d + 1 else f"vec[{i}]"
        lo, hi = [], []
        for i in range(1, d + 2):
            width, top = f"((r.b[{i}] - r.a[{i}]) / pow(2, k.b[{i}]))", f"(pow(2, k.b[{i}]) - 1)"
            code = f"CASE WHEN {width} > 0 THEN least(greatest(floor(({x(i)} - r.a[{i}]) / {width}), 0), {top}) ELSE 0 END"
            hair = f"1e-12 * (abs(r.a[{i}]) + abs(r.b[{i}]))"
            lo.append(f"r.a[{i}] + ({code}) * {width} - {hair}")
            hi.append(f"r.a[{i}] + ({code}) * {width} + ({width} + {hair})")
        return self._add(
            key, f"{key}bits AS MATERIALIZED ({each})",
            f"{key} AS MATERIALIZED (SELECT id, [{', '.join(lo)}] AS lo, [{', '.join(hi)}] AS hi FROM {n}ext, {n}rng r, {key}bits k)")

    def va(self, method: str, bits: int = 12, page: int = 4096) -> str:
        """(value, pages, bounds, distances) of a V method."""
        n, letters = self.name, method.partition("-")[2]
        key = self.codes(bits, "Q" in letters)
        cost = f"{key}{'B' if 'B' in letters else 'N'}"
        self._add(cost, f"{cost} AS MATERIALIZED (SELECT value, avg(m) AS m FROM (SELECT value, qid, count(*) AS m FROM (SELECT qid, {self.low('both' if 'B' in letters else 'naive')} AS lb FROM {key}, {n}qs) JOIN {n}lim USING (qid) WHERE lb <= t GROUP BY value, qid) GROUP BY value)")
        scan = f"(SELECT ceil(n * (SELECT list_sum(b)::BIGINT FROM {key}bits) / {8 * page}) FROM {n}rng)"
        return f"SELECT value, {scan} + m AS pages, (SELECT n FROM {n}rng)::DOUBLE AS bounds, m AS distances FROM {cost}"

    # -- trees

    def tree(self, weight: str, page: int = 4096) -> str:
        """Boxes (lv, node, n, lo, hi) of a bulk-loaded tree, lv 0 for leaves and, in <key>k,
        its shape; ``weight`` is one, w (workload) or plain (not along f)."""
        n, d = self.name, self.d
        key = f"{n}t{weight}{page}"
        if key in self.made:
            return key
        cap, fan = max(2, page // (8 * (d + 1))), max(2, page // (16 * (d + 1) + 8))
        by = {"one": "1.0", "w": f"(SELECT w FROM {n}st)[dim]", "plain": f"CASE WHEN dim <= {d} THEN 1.0 ELSE 0.0 END"}[weight]
        parts = [
            f"{key}k AS MATERIALIZED (SELECT *, greatest(1, ceil(ln(greatest(2, 1 << depth)) / ln({fan}.0)))::INT AS levels FROM (SELECT ceil(log2(greatest(1.0, n / {cap}.0)))::INT AS depth FROM {n}rng))",
            f"{key}n0 AS MATERIALIZED (SELECT id, 0 AS node FROM {n}pts)",
        ]
        for lv in range(self.levels):
            parts += [
                f"{key}s{lv} AS MATERIALIZED (SELECT node, dim FROM (SELECT node, dim, row_number() OVER (PARTITION BY node ORDER BY (max(y) - min(y)) * {by} DESC, dim) AS r FROM {key}n{lv} JOIN {n}long USING (id) WHERE {lv} < (SELECT depth FROM {key}k) GROUP BY node, dim) WHERE r = 1)",
                f"{key}c{lv} AS MATERIALIZED (SELECT node, dim, CASE WHEN m >= top THEN coalesce(low, m) ELSE m END AS cut FROM (SELECT node, dim, median(y) AS m, any_value(top) AS top, max(y) FILTER (WHERE y < top) AS low FROM (SELECT node, dim, y, max(y) OVER (PARTITION BY node) AS top FROM {key}n{lv} JOIN {key}s{lv} USING (node) JOIN {n}long USING (id, dim)) GROUP BY node, dim))",
                f"{key}n{lv + 1} AS MATERIALIZED (SELECT a.id, CASE WHEN cut IS NULL THEN a.node ELSE 2 * a.node + 1 + (y > cut)::INT END AS node FROM {key}n{lv} a LEFT JOIN {key}c{lv} c USING (node) LEFT JOIN {n}long e ON e.id = a.id AND e.dim = c.dim)",
            ]
        box = lambda fn: ", ".join([*(f"{fn}(vec[{i}])" for i in range(1, d + 1)), f"{fn}(f)"])
        parts += [
            f"{key} AS MATERIALIZED (SELECT lv, floor(leaf / pow({fan}, lv))::BIGINT AS node, count(*) AS n, [{box('min')}] AS lo, [{box('max')}] AS hi FROM (SELECT id, node - ((1 << depth) - 1) AS leaf, unnest(range(0, levels + 1)) AS lv FROM {key}n{self.levels}, {key}k) JOIN {n}ext USING (id) GROUP BY 1, 2)",
            f"{key}x AS MATERIALIZED (SELECT p.*, kids, CASE WHEN p.lv = 0 THEN ceil(p.n / {cap}) ELSE 1 END AS pages FROM {key} p LEFT JOIN (SELECT lv + 1 AS lv, node // {fan} AS node, count(*) AS kids FROM {key} GROUP BY 1, 2) USING (lv, node))",
        ]
        return self._add(key, *parts)

    def rtree(self, method: str, page: int = 4096, weight: str | None = None, bound: str | None = None) -> str:
        """(value, pages, bounds, distances) of an R method."""
        n, letters = self.name, method.partition("-")[2]
        key = self.tree(weight or ("w" if "Q" in letters else "one"), page)
        bound = bound or ("both" if "B" in letters else "naive")
        return (
            f"SELECT value, avg(pages) AS pages, avg(bounds) AS bounds, avg(distances) AS distances FROM (SELECT value, qid, sum(pages) AS pages, coalesce(sum(kids), 0) + 1 AS bounds, coalesce(sum(n) FILTER (WHERE lv = 0), 0) AS distances "
            f"FROM (SELECT qid, lv, n, kids, pages, lv = levels AS root, {self.low(bound)} AS lb FROM {key}x, {key}k, {n}qs) JOIN {n}lim USING (qid) WHERE lb <= t OR root GROUP BY value, qid) GROUP BY value")

    def scan(self, page: int = 4096) -> str:
        per = page // (8 * self.d)
        pages = f"ceil(n / {per})" if per else f"ceil(n * {8 * self.d} / {page})"
        return f"SELECT value, {pages} AS pages, 0.0 AS bounds, n::DOUBLE AS distances FROM (SELECT DISTINCT value FROM {self.name}lim), {self.name}rng"

    def cost(self, method: str, bits: int = 12, page: int = 4096) -> str:
        if method == "LS":
            return self.scan(page)
        return self.va(method, bits, page) if method[0] == "V" else self.rtree(method, page)

    def row(self, method: str, setting: str, value: float | None = None, bits: int = 12, page: int = 4096, cost: str | None = None) -> str:
        at = "value" if value is None else f"{float(value)}::DOUBLE"
        return f"SELECT '{method}' AS method, '{setting}' AS setting, {at} AS value, round(pages, 4) AS pages, round(pages * {page}, 4) AS bytes, round(bounds, 4) AS bounds, round(distances, 4) AS distances FROM ({cost or self.cost(method, bits, page)})"


def labs(parts: list[Lab], rows: list[str], last: str = "{rows}") -> str:
    """One statement from the tables of labs and the union of report rows."""
    return "WITH " + ", ".join(p for lab in parts for p in lab.parts) + " " + last.format(rows=" UNION ALL ".join(rows))


def sweep(points: str, d: int, gen: str, setting: str, values: list, methods: list[str], k: int = 10, theta: float | None = None, levels: int = 12, last: str = "{rows}") -> str:
    ks, thetas = (values, None) if setting == "k" else (None, values) if setting == "theta" else ([k], None) if theta is None else (None, [theta])
    lab = Lab(points, d, gen, ks, thetas, levels)
    if setting in ("k", "theta"):
        rows = [lab.row(m, setting) for m in methods]
    else:
        option = {"bits": "bits", "page_bytes": "page"}[setting]
        rows = [lab.row(m, setting, v, **{option: v}) for m in methods for v in values]
    return labs([lab], rows, last)


def over_dimensions(make, gen: str, dims: list[int], methods: list[str], k: int = 10) -> str:
    parts = {d: Lab(make(d), d, gen, [k], name=f"d{d}_") for d in dims}
    rows = [lab.row(m, "d", d) for d, lab in parts.items() for m in methods]
    return labs(list(parts.values()), rows)


def over_sizes(points: str, d: int, gen: str, shares: list[float], methods: list[str], k: int = 10) -> str:
    part = lambda s: f"SELECT * FROM ({points}) WHERE ('0x' || substr(md5(id::VARCHAR), 1, 8))::UBIGINT < {s} * 4294967296.0"
    parts = {s: Lab(part(s), d, gen, [k], name=f"s{i}_") for i, s in enumerate(shares)}
    rows = [lab.row(m, "share", s) for s, lab in parts.items() for m in methods]
    return labs(list(parts.values()), rows)


def index_sizes(data: str, lab: Lab, methods: list[str], bits: int = 12, page: int = 4096) -> list[str]:
    rows, d, n = [], lab.d, lab.name
    for m in methods:
        if m[0] == "R":
            key = lab.tree("w" if "Q" in m else "one", page)
            size = f"SELECT sum(n) FILTER (WHERE lv = 0)::BIGINT AS points, count(*) AS nodes, sum(pages)::BIGINT AS pages, count(*) * {16 * (d + 1) + 8} AS bytes FROM {key}x"
        else:
            key = lab.codes(bits, "Q" in m)
            size = f"SELECT n AS points, 0::BIGINT AS nodes, ceil(ceil(n * s / 8) / {page})::BIGINT AS pages, ceil(n * s / 8)::BIGINT AS bytes FROM {n}rng, (SELECT list_sum(b)::BIGINT AS s FROM {key}bits)"
        rows.append(f"SELECT '{data}' AS data, '{m}' AS method, points, nodes, pages, bytes, round(8 * bytes / points, 4) AS bits_a_point FROM ({size})")
    return rows


def matrix_knn(k: int) -> str:
    """2x2 matrices: tr(X ln X) - tr(X ln Y) - tr X + tr Y through eigenvalues."""
    base = (
        "SELECT user_id AS id, avg(x * x) - avg(x) * avg(x) + 0.01 AS a, avg(x * y) - avg(x) * avg(y) AS b, avg(y * y) - avg(y) * avg(y) + 0.01 AS c "
        "FROM (SELECT user_id, value / 100 AS x, hour(ts) / 24 AS y FROM events) GROUP BY 1")
    eig = f"SELECT *, (a + c) / 2 AS m, sqrt(((a - c) / 2) * ((a - c) / 2) + b * b) AS g FROM ({base})"
    logs = f"SELECT *, CASE WHEN g > 1e-12 THEN (ln(m + g) - ln(m - g)) / (2 * g) ELSE 1 / (m + g) END AS s FROM ({eig})"
    full = f"SELECT *, ln(m + g) - s * (m + g) AS t, (m + g) * ln(m + g) + (m - g) * ln(m - g) AS xlx FROM ({logs})"
    return (
        f"WITH pts AS MATERIALIZED ({full}), qs AS (SELECT id AS qid, a, b, c, s, t FROM pts WHERE id % 20 = 0), "
        "dist AS (SELECT qid, id, greatest(xlx - ((t + s * o.a) * p.a + 2 * s2 * p.b + (t + s * o.c) * p.c) - p.a - p.c + o.a + o.c, 0.0) AS d "
        "FROM (SELECT id, a, b, c, xlx FROM pts) p, (SELECT qid, a, b, c, s, t, s * b AS s2 FROM qs) o) "
        "SELECT qid, id, rank::INT AS rank, round(d, 6) + 0.0 AS distance FROM "
        f"(SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(d, 9), id) AS rank FROM dist) WHERE rank <= {k}")


def hop_points(hops: int) -> str:
    """Averages over everything within some hops, as points."""
    return f"SELECT id, [{', '.join(f'm{b}' for b in range(8))}] AS vec FROM ({hop_average(hops, None)})"


def hop_average(hops: int, digits: int | None = 6) -> str:
    value = lambda b: f"avg(vec[{b + 1}])" if digits is None else f"round(avg(vec[{b + 1}]), {digits})"
    return (
        f"WITH RECURSIVE pts AS MATERIALIZED ({FIELDS}), e AS MATERIALIZED ({EDGES}), "
        "ways AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e), "
        "reach AS (SELECT id AS root, id AS node, 0 AS h FROM pts UNION SELECT root, dst, h + 1 FROM reach JOIN ways ON node = src "
        f"WHERE h < {hops}) SELECT root AS id, " + ", ".join(f"{value(b)} AS m{b}" for b in range(8))
        + " FROM (SELECT DISTINCT root, node FROM reach) JOIN pts ON node = pts.id GROUP BY 1")
