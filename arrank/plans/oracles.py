"""SQL, for DuckDB, of what the queries should return: the definition, without any index."""

from __future__ import annotations

_CENTS = "CAST(round({} * 100) AS BIGINT)"
_DAY = "datediff('day', DATE '1970-01-01', CAST({} AS DATE))"
_U, _W = _CENTS.format("o_totalprice"), _CENTS.format("c_acctbal")
_OC = "orders JOIN customer ON o_custkey = c_custkey"
_LINE = """(SELECT *, packed * 4 + row_number() OVER (PARTITION BY packed ORDER BY l_extendedprice, l_shipdate, l_quantity) - 1 AS line_id
            FROM (SELECT *, ((l_orderkey * 8 + l_linenumber) * 65536 + l_partkey) * 1024 + l_suppkey AS packed FROM lineitem))"""


def _shape(lead: str) -> str:
    return f"""SELECT tuple_id, u AS x1, 9 * {lead} + (w - lo_w) * (hi_u - lo_u) // (hi_w - lo_w) AS x2
    FROM (SELECT o_orderkey AS tuple_id, {_U} AS u, {_W} AS w FROM {_OC}),
         (SELECT min({_U}) AS lo_u, max({_U}) AS hi_u, min({_W}) AS lo_w, max({_W}) AS hi_w FROM {_OC})"""


POINTS = {
    "orders_date": f"SELECT o_orderkey AS tuple_id, {_U} AS x1, {_DAY.format('o_orderdate')} AS x2 FROM orders",
    "uniform": f"SELECT o_orderkey AS tuple_id, {_U} AS x1, {_W} AS x2 FROM {_OC}",
    "correlated": _shape("u"),
    "anticorrelated": _shape("(hi_u - u)"),
    "part": f"SELECT p_partkey AS tuple_id, CAST(p_size AS BIGINT) AS x1, {_CENTS.format('p_retailprice')} AS x2 FROM part",
    "supplier": f"SELECT s_suppkey AS tuple_id, {_CENTS.format('s_acctbal')} AS x1, CAST((s_suppkey * 7919) % 1009 AS BIGINT) AS x2 FROM supplier",
    "events": f"SELECT event_id AS tuple_id, {_CENTS.format('value')} AS x1, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x2 FROM events",
    "events_drift": f"SELECT event_id AS tuple_id, CAST(round(value * 100) AS BIGINT) * (30 + datediff('day', DATE '2024-01-01', CAST(ts AS DATE))) AS x1, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x2 FROM events",
    "lineitem": f"SELECT line_id AS tuple_id, {_CENTS.format('l_extendedprice')} AS x1, {_DAY.format('l_shipdate')} AS x2 FROM {_LINE}",
    "lineitem_coarse": f"SELECT line_id AS tuple_id, CAST(l_quantity AS BIGINT) AS x1, {_CENTS.format('l_extendedprice')} AS x2 FROM {_LINE}",
    "lineitem_ties": f"SELECT line_id AS tuple_id, {_CENTS.format('l_discount')} AS x1, {_CENTS.format('l_tax')} AS x2 FROM {_LINE}",
    "documents": "SELECT doc_id AS tuple_id, n_chars AS x1, CAST(substr(source, 4) AS BIGINT) AS x2 FROM documents",
    "orders_3d": f"SELECT o_orderkey AS tuple_id, {_U} AS x1, {_DAY.format('o_orderdate')} AS x2, {_W} AS x3 FROM {_OC}",
}
for _d in (3, 4, 6, 8):
    POINTS[f"vectors{_d}"] = "SELECT vec_id AS tuple_id, " + ", ".join(f"CAST(round(CAST(embedding[{i + 1}] AS DOUBLE) * 1000000) AS BIGINT) AS x{i + 1}" for i in range(_d)) + " FROM embeddings"

STEPS = ((7, 23), (11, 19), (5, 17), (13, 29), (3, 13), (17, 31), (9, 37), (15, 41))


def with_points(name: str) -> str:
    return f"WITH p AS ({POINTS[name]})"


def queries_sql(d: int = 2, m: int = 32) -> str:
    """Common table q (query_id, w1, ..) after p: normalised weights times the ranges of the other attributes."""
    ranges = ", ".join(f"max(x{i + 1}) - min(x{i + 1}) AS r{i + 1}" for i in range(d))
    if d > 2:
        w = ", ".join(f"CAST((1 + ({s} * i) % {p}) * (1099511627776 // r{n + 1}) AS BIGINT) AS w{n + 1}" for n, (s, p) in enumerate(STEPS[:d]))
        return f"r AS (SELECT {ranges} FROM p), q AS (SELECT i AS query_id, {w} FROM range({m}) t(i), r)"
    w = ", ".join(f"CAST((1 + ({s} * i) % {p}) * " + " * ".join(f"r{j + 1}" for j in range(d) if j != n) + f" AS BIGINT) AS w{n + 1}" for n, (s, p) in enumerate(STEPS[:d]))
    return f"r AS (SELECT {ranges} FROM p), q AS (SELECT i AS query_id, {w} FROM range({m}) t(i), r)"


def topk_sql(name: str, d: int = 2, m: int = 32, k: int = 20, columns: str = "query_id, rank, tuple_id, score") -> str:
    total = " + ".join(f"w{i + 1} * x{i + 1}" for i in range(d))
    return f"""{with_points(name)}, {queries_sql(d, m)}
    SELECT {columns} FROM (
        SELECT query_id, tuple_id, {total} AS score, row_number() OVER (PARTITION BY query_id ORDER BY {total} DESC, tuple_id) AS rank FROM p, q)
    WHERE rank <= {k}"""


def one_topk_sql(name: str, w1: int, w2: int, k: int) -> str:
    return f"""{with_points(name)}, r AS (SELECT max(x1) - min(x1) AS r1, max(x2) - min(x2) AS r2 FROM p)
    SELECT row_number() OVER (ORDER BY score DESC, tuple_id) AS rank, tuple_id, score
    FROM (SELECT tuple_id, {w1} * r2 * x1 + {w2} * r1 * x2 AS score FROM p, r ORDER BY score DESC, tuple_id LIMIT {k})"""


LINES = ", h AS (SELECT max(x1) AS h1, max(x2) AS h2 FROM p), l AS (SELECT tuple_id, h2 - x2 AS a, h1 - x1 AS b FROM p, h)"


def crossing_counts_sql() -> str:
    return f"""{with_points('supplier')} {LINES},
    c AS (SELECT x.tuple_id AS i, y.tuple_id AS j FROM l x JOIN l y ON x.tuple_id < y.tuple_id AND (y.b - x.b) * (x.a - y.a) > 0)
    SELECT tuple_id, count(i) AS n_crossings FROM l LEFT JOIN c ON tuple_id IN (i, j) GROUP BY tuple_id"""


def arrangement_counts_sql() -> str:
    return f"""{with_points('supplier')} {LINES},
    c AS (SELECT count(*) AS x FROM l x JOIN l y ON x.tuple_id < y.tuple_id AND (y.b - x.b) * (x.a - y.a) > 0),
    n AS (SELECT count(*) AS n FROM l)
    SELECT x + 2 * n + 4 AS vertices, 3 * n + 2 * x + 4 AS edges, x + n + 1 AS faces, 3 * n + 2 * x + 4 + x + 2 * n + 4 + x + n + 1 AS complexity FROM c, n"""


def kth_sql(name: str, m: int, k: int) -> str:
    return f"""{with_points(name)}, {queries_sql(2, m)} {LINES}
    SELECT query_id AS border_id, rank, tuple_id, a, b FROM (
        SELECT query_id, tuple_id, a, b, row_number() OVER (PARTITION BY query_id ORDER BY a * w2 + b * w1, tuple_id) AS rank FROM l, q) WHERE rank <= {k}"""


def band_sql(mode: str, x1: str, x2: str, k: int) -> str:
    having = "" if mode == "union" else "HAVING count(*) = (SELECT count(*) FROM xs)"
    return f"""{with_points('supplier')} {LINES}, r AS (SELECT max(x1) - min(x1) AS r1, max(x2) - min(x2) AS r2 FROM p),
    e AS (SELECT {x1} AS lo, {x2} AS hi FROM r),
    c AS (SELECT DISTINCT (y.b - x.b) / (x.a - y.a) AS x FROM l x JOIN l y ON x.tuple_id < y.tuple_id AND x.a <> y.a),
    g AS (SELECT x FROM c, e WHERE x > lo AND x < hi UNION SELECT lo FROM e UNION SELECT hi FROM e),
    xs AS (SELECT (x + nx) / 2 AS x FROM (SELECT x, lead(x) OVER (ORDER BY x) AS nx FROM g) WHERE nx IS NOT NULL),
    s AS (SELECT x, tuple_id, row_number() OVER (PARTITION BY x ORDER BY a * x + b, tuple_id) AS rank FROM xs, l)
    SELECT CAST(0 AS BIGINT) AS band_id, tuple_id FROM s WHERE rank <= {k} GROUP BY tuple_id {having}"""


def window_sql(name: str, n: int, step: int, cycles: int, m: int, k: int) -> str:
    return f"""{with_points(name)}, {queries_sql(2, m)}, f AS (SELECT min(tuple_id) AS f FROM p), c AS (SELECT i AS cycle FROM range({cycles}) t(i))
    SELECT cycle, query_id, rank, tuple_id, score FROM (
        SELECT cycle, query_id, tuple_id, w1 * x1 + w2 * x2 AS score, row_number() OVER (PARTITION BY cycle, query_id ORDER BY w1 * x1 + w2 * x2 DESC, tuple_id) AS rank
        FROM p, f, c, q WHERE tuple_id >= f + cycle * {step} AND tuple_id < f + cycle * {step} + {n})
    WHERE rank <= {k}"""


def stream_sql(name: str, n: int | str, step: int | str, m: int, k: int) -> str:
    """As window_sql, but to the end of the stream, where the last window ends. n and step may be expressions of f and l, the first and the last arrival number."""
    return f"""{with_points(name)}, {queries_sql(2, m)}, f0 AS (SELECT min(tuple_id) AS f, max(tuple_id) AS l FROM p), f AS (SELECT f, l, {n} AS n, {step} AS step FROM f0),
    c AS (SELECT unnest(range(1 + greatest(0, (l - f + step - n) // step))) AS cycle FROM f),
    w AS (SELECT cycle, n, least(f + cycle * step + n, l + 1) AS hi FROM c, f)
    SELECT cycle, query_id, rank, tuple_id, score FROM (
        SELECT cycle, query_id, tuple_id, w1 * x1 + w2 * x2 AS score, row_number() OVER (PARTITION BY cycle, query_id ORDER BY w1 * x1 + w2 * x2 DESC, tuple_id) AS rank
        FROM p, w, q WHERE tuple_id >= hi - n AND tuple_id < hi)
    WHERE rank <= {k}"""


def checks_sql(rows: list[tuple[str, str, str, str, int, int, tuple[str, ...]]]) -> str:
    """label, method, n_answers, checksum of an experiment: rows of label, data, n, step, m, k and the methods that have to agree."""
    parts = []
    for label, name, n, step, m, k, methods in rows:
        values = ", ".join(f"('{x}')" for x in methods)
        parts.append(f"""SELECT '{label}' AS label, method, n_answers, checksum FROM (VALUES {values}) v(method),
        (SELECT count(*) AS n_answers, CAST(sum((query_id + 1) * rank * (tuple_id % 9973)) AS BIGINT) AS checksum FROM ({stream_sql(name, n, step, m, k)}))""")
    return " UNION ALL ".join(parts)


def late_sql(periods: int, m: int, k: int) -> str:
    """Batches of five days, in which every 7th event comes one period late and every 11th three: what is in time is in the window from its own batch on."""
    return f"""WITH p0 AS (SELECT event_id AS tuple_id, {_CENTS.format('value')} AS x1, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x2, {_DAY.format('ts')} // 5 AS period FROM events),
    p AS (SELECT *, period + CASE WHEN tuple_id % 11 = 0 THEN 3 WHEN tuple_id % 7 = 0 THEN 1 ELSE 0 END AS came FROM p0), {queries_sql(2, m)},
    c AS (SELECT came AS due, row_number() OVER (ORDER BY came) - 1 AS cycle FROM (SELECT DISTINCT came FROM p)),
    w AS (SELECT cycle, due, max(period) AS newest FROM c JOIN p ON came <= due GROUP BY cycle, due)
    SELECT cycle, query_id, rank, tuple_id, score FROM (
        SELECT cycle, query_id, tuple_id, w1 * x1 + w2 * x2 AS score, row_number() OVER (PARTITION BY cycle, query_id ORDER BY w1 * x1 + w2 * x2 DESC, tuple_id) AS rank
        FROM p, w, q WHERE came <= due AND period > newest - {periods}) WHERE rank <= {k}"""


def pane_sql(days: int, m: int, k: int) -> str:
    return f"""WITH p0 AS (SELECT event_id AS tuple_id, {_CENTS.format('value')} AS x1, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x2, {_DAY.format('ts')} AS day FROM events),
    p AS (SELECT * FROM p0), {queries_sql(2, m)}, c AS (SELECT DISTINCT day AS cycle FROM p0)
    SELECT cycle, query_id, rank, tuple_id, score FROM (
        SELECT cycle, query_id, tuple_id, w1 * x1 + w2 * x2 AS score, row_number() OVER (PARTITION BY cycle, query_id ORDER BY w1 * x1 + w2 * x2 DESC, tuple_id) AS rank
        FROM p, c, q WHERE day > cycle - {days} AND day <= cycle) WHERE rank <= {k}"""


def skyband_sql(name: str, k: int) -> str:
    return f"""{with_points(name)}
    SELECT p.tuple_id, p.x1, p.x2 FROM p LEFT JOIN p o ON o.x1 >= p.x1 AND o.x2 >= p.x2 AND (o.x1 > p.x1 OR o.x2 > p.x2)
    GROUP BY ALL HAVING count(o.tuple_id) < {k}"""


def skyline_sql(name: str) -> str:
    return f"""{with_points(name)}, g AS (SELECT x1, max(x2) AS top FROM p GROUP BY x1),
    s AS (SELECT x1, top, max(top) OVER (ORDER BY x1 DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM g)
    SELECT tuple_id, p.x1, p.x2 FROM p JOIN s ON p.x1 = s.x1 AND p.x2 = s.top WHERE before IS NULL OR before < top"""


def histogram_sql(buckets: int, depth: int | None = None) -> str:
    base = f"""{with_points('supplier')} {LINES}, r AS (SELECT (max(x1) - min(x1)) / (max(x2) - min(x2)) * 4 AS hi FROM p),
    c AS (SELECT (y.b - x.b) / (x.a - y.a) AS x FROM l x JOIN l y ON x.tuple_id < y.tuple_id AND (y.b - x.b) * (x.a - y.a) > 0),
    n AS (SELECT CAST(floor(x / (hi / {buckets})) AS BIGINT) AS bucket, count(*) AS n FROM c, r WHERE x < hi GROUP BY 1),
    w AS (SELECT i AS bucket, i * (hi / {buckets}) AS x_lo, (i + 1) * (hi / {buckets}) AS x_hi, coalesce(n, 0) AS n_vertices FROM range({buckets}) t(i) CROSS JOIN r LEFT JOIN n ON n.bucket = i)"""
    if depth is None:
        return base + " SELECT bucket, n_vertices FROM w"
    return base + f""", d AS (SELECT *, CAST(coalesce(sum(n_vertices) OVER (ORDER BY bucket ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // {depth} AS BIGINT) AS strip FROM w)
    SELECT strip, min(bucket) AS first_bucket, max(bucket) AS last_bucket, CAST(sum(n_vertices) AS BIGINT) AS n_vertices FROM d GROUP BY strip"""


def level_sql(name: str, k: int) -> str:
    """Distinct tuples of the k-level, in order of the first abscissa at which they have rank k: found between all crossings."""
    return f"""{with_points(name)} {LINES},
    c AS (SELECT DISTINCT (y.b - x.b) / (x.a - y.a) AS x FROM l x JOIN l y ON x.tuple_id < y.tuple_id AND (y.b - x.b) * (x.a - y.a) > 0),
    g AS (SELECT x FROM c UNION SELECT 0.0 UNION SELECT max(x) * 2 FROM c),
    xs AS (SELECT (x + nx) / 2 AS x FROM (SELECT x, lead(x) OVER (ORDER BY x) AS nx FROM g) WHERE nx IS NOT NULL),
    s AS (SELECT x, tuple_id, row_number() OVER (PARTITION BY x ORDER BY a * x + b, tuple_id) AS rank FROM xs, l)
    SELECT DISTINCT tuple_id FROM s WHERE rank = {k}"""


def zones_sql() -> str:
    """Faces that each probe line meets: one more than the distinct points at which it crosses a line of the arrangement within the frame."""
    return f"""{with_points('supplier')} {LINES}, r AS (SELECT max(x1) - min(x1) AS r1, max(x2) - min(x2) AS r2 FROM p),
    probe AS (SELECT i AS line_id, r2 * i // 6 AS a, r1 * (6 - i) // 6 AS b FROM range(1, 6) t(i), r)
    SELECT line_id, count(DISTINCT (l.b - probe.b) / (probe.a - l.a)) + 1 AS faces FROM probe, l, r
    WHERE probe.a <> l.a AND (l.b - probe.b) / (probe.a - l.a) > 1 / (2.0 * r2) AND (l.b - probe.b) / (probe.a - l.a) < 2 * r1 GROUP BY line_id"""
