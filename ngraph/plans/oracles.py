"""DuckDB SQL for the queries, put together from a few named pieces.

Every piece is a list of common table expressions; `sql(pieces, body)` joins them."""

from __future__ import annotations

ROUND = "round({}, 9)"


def u(*parts: str) -> str:
    """Uniform value of a key: SQL text, in the same arithmetic as the engine's."""
    key = " || ".join(parts)
    return f"(CAST(('0x' || substr(md5({key}), 1, 8)) AS UBIGINT) / 4294967296.0)"


def _mixture(source: str, ident: str, axes: int, components: int) -> str:
    cells = []
    for a in range(axes):
        centre = f"10.0 * {u(chr(39) + 'c:' + chr(39), 'CAST(component AS VARCHAR)', chr(39) + f':{a}' + chr(39))}"
        words = " + ".join(f"CAST(('0x' || substr(md5('g:' || i || ':{a}:{t}'), {1 + 8 * w}, 8)) AS UBIGINT)" for t in range(3) for w in range(4))
        cells.append(f"{centre} + 0.5 * (CAST({words} AS DOUBLE) / 4294967296.0 - 6.0)")
    comp = f"CAST(floor({u(chr(39) + 'm:' + chr(39), 'i')} * {components}) AS BIGINT)"
    return f"SELECT CAST(ident AS BIGINT) AS node_id, [{', '.join(cells)}]::DOUBLE[] AS point FROM (SELECT ident, i, {comp} AS component FROM (SELECT {ident} AS ident, CAST({ident} AS VARCHAR) AS i FROM {source}))"


POINTS = {
    "gm3": _mixture("part", "p_partkey", 3, 8),
    "gm20": _mixture("customer", "c_custkey", 20, 8),
    "ord3": _mixture("orders", "o_orderkey", 3, 64),
    "li3": "SELECT CAST(l_orderkey * 8 + l_linenumber AS BIGINT) AS node_id, [l_quantity, l_extendedprice / 1000.0, l_discount * 100.0]::DOUBLE[] AS point FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount) AS rn FROM lineitem) WHERE rn = 1",
    "part3": "SELECT CAST(p_partkey AS BIGINT) AS node_id, [CAST(p_size AS DOUBLE), p_retailprice / 10.0, CAST(length(p_name) AS DOUBLE)]::DOUBLE[] AS point FROM part",
    "sup3": "SELECT CAST(s_suppkey AS BIGINT) AS node_id, [s_acctbal / 1000.0, CAST(s_nationkey AS DOUBLE), CAST(length(s_name) AS DOUBLE)]::DOUBLE[] AS point FROM supplier",
    "label": "SELECT CAST(p_partkey AS BIGINT) AS node_id, concat_ws(' ', p_name, p_brand, p_type) AS point FROM part",
    "emb64": "SELECT CAST(vec_id AS BIGINT) AS node_id, embedding::DOUBLE[] AS point FROM embeddings",
    "emb20": "SELECT node_id, list_transform(p, lambda x: x / n) AS point FROM (SELECT node_id, p, sqrt(list_sum(list_transform(p, lambda x: x * x))) AS n FROM (SELECT CAST(vec_id AS BIGINT) AS node_id, (embedding::DOUBLE[])[1:20] AS p FROM embeddings))",
    "doc": "SELECT CAST(doc_id AS BIGINT) AS node_id, substring(split_part(text, chr(10), 1), 1, 60) AS point FROM documents",
    "page": "SELECT CAST(page_id AS BIGINT) AS node_id, regexp_extract(html, '<title>(.*?)</title>', 1) AS point FROM pages",
    "tok": "SELECT CAST(item_id AS BIGINT) AS node_id, list_sort(list_distinct(list_filter(string_split(lower(text), ' '), lambda w: w <> ''))) AS point FROM benchmark",
    "ev3": "SELECT CAST(event_id AS BIGINT) AS node_id, [value / 50.0, (hour(ts) + minute(ts) / 60.0) / 24.0, CAST(json_extract_string(props, '$.k') AS DOUBLE) / 100.0]::DOUBLE[] AS point, ts FROM events",
}

SIMS = {
    "euclidean": "round(1.0 / (1.0 + list_distance({a}, {b})), 9)",
    "euclidean3": "round(1.0 / (1.0 + sqrt(({a}[1] - {b}[1]) * ({a}[1] - {b}[1]) + ({a}[2] - {b}[2]) * ({a}[2] - {b}[2]) + ({a}[3] - {b}[3]) * ({a}[3] - {b}[3]))), 9)",
    "cosine": "round((1.0 + list_cosine_similarity({a}, {b})) / 2.0, 9)",
    "jaro_winkler": "round(jaro_winkler_similarity({a}, {b}), 9)",
    "jaro": "round(jaro_similarity({a}, {b}), 9)",
    "levenshtein": "round(1.0 - levenshtein({a}, {b}) / CAST(greatest(length({a}), length({b}), 1) AS DOUBLE), 9)",
    "jaccard": "round(len(list_intersect({a}, {b})) / CAST(greatest(len(list_distinct(list_concat({a}, {b}))), 1) AS DOUBLE), 9)",
}

BASE = u("'split:'", "CAST(node_id AS VARCHAR)") + " < 0.8"
ADDED = u("'split:'", "CAST(node_id AS VARCHAR)") + " >= 0.8"
REMOVED = u("'rm:'", "CAST(node_id AS VARCHAR)") + " < 0.02"


def sim(name: str, a: str, b: str) -> str:
    return SIMS[name].format(a=a, b=b)


def points(name: str, where: str = "true", as_: str = "p", below: int | None = None) -> str:
    bound = f" AND node_id < {below}" if below else ""
    return f"{as_} AS MATERIALIZED (SELECT * FROM ({POINTS[name]}) WHERE {where}{bound})"


def knn(as_: str, left: str, right: str, similarity: str, k: int) -> str:
    """Ranked edges from every left point to its k best right points."""
    return f"{as_} AS MATERIALIZED (SELECT src, dst, sim, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY sim DESC, dst) AS rank FROM (SELECT a.node_id AS src, b.node_id AS dst, {sim(similarity, 'a.point', 'b.point')} AS sim FROM {left} a JOIN {right} b ON a.node_id <> b.node_id)) WHERE rank <= {k})"


def top(as_: str, rows: str, by: str, k: int) -> str:
    """The k best (by, id, sim) of a query's rows."""
    return f"{as_} AS MATERIALIZED (SELECT {by}, id, sim, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY sim DESC, id) AS rank FROM ({rows})) WHERE rank <= {k})"


def reach(as_: str, edges: str, starts: str, depth: int) -> str:
    """Least depth at which each group reaches each node."""
    return f"{as_}_walk AS (SELECT group_id, node_id, 0 AS depth FROM {starts} UNION SELECT w.group_id, e.dst, w.depth + 1 FROM {as_}_walk w JOIN {edges} e ON e.src = w.node_id WHERE w.depth < {depth}), {as_} AS MATERIALIZED (SELECT group_id, node_id, CAST(min(depth) AS INTEGER) AS depth FROM {as_}_walk GROUP BY group_id, node_id)"


def sql(pieces: list[str], body: str) -> str:
    return ("WITH RECURSIVE " + ",\n".join(pieces) + "\n" if pieces else "") + body
