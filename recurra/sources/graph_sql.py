"""DuckDB text of the derived graphs, for the oracles."""

from __future__ import annotations


def _next(table: str, group: str, order: str, node: str, where: str = "true") -> str:
    return f"SELECT DISTINCT src, dst FROM (SELECT {node} AS src, lead({node}) OVER (PARTITION BY {group} ORDER BY {order}) AS dst FROM {table} WHERE {where}) WHERE dst IS NOT NULL"


def part_dag(least: int = 45) -> str:
    big = f"(SELECT DISTINCT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= {least})"
    return f"SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM {big} a JOIN {big} b USING (l_orderkey) WHERE a.l_partkey < b.l_partkey"


TRADE = "SELECT s_nationkey::BIGINT AS src, c_nationkey::BIGINT AS dst, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey GROUP BY ALL"

GRAPHS = {
    "turn_next": "SELECT DISTINCT a.conv_id * 100 + a.turn AS src, b.conv_id * 100 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn + 1 = b.turn",
    "order_next": _next("orders", "o_custkey", "o_orderdate, o_orderkey", "o_orderkey"),
    "event_next": _next("events", "user_id", "ts, event_id", "event_id"),
    "part_dag": part_dag(),
    "handoff": "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events WHERE event_type = 'purchase' AND value >= 120) WHERE src <> dst",
    "supplier_pass": f"SELECT src, dst FROM ({_next('lineitem', 'l_partkey', 'l_shipdate, l_orderkey, l_linenumber, l_suppkey', 'l_suppkey', 'l_quantity >= 49')}) WHERE src <> dst",
    "page_links": (
        "SELECT DISTINCT w.src, t.dst FROM (SELECT page_id AS src, lower(regexp_replace(unnest(regexp_extract_all(html, 'href=\"/([^\"]*)\"', 1)), '[.,]', '', 'g')) AS w FROM pages) w "
        "JOIN (SELECT page_id AS dst, lower(regexp_replace(regexp_extract(html, '<h1>\\s*([^\\s<]+)', 1), '[.,]', '', 'g')) AS w FROM pages) t ON w.w = t.w AND t.w <> '' WHERE w.src <> t.dst"
    ),
    "nation_trade": f"SELECT src, dst FROM ({TRADE})",
    "nation_trade_top2": f"SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY n DESC, dst) AS k FROM ({TRADE})) WHERE k <= 2",
    "geo_tree": (
        "SELECT n_regionkey::BIGINT + 1000000000 AS src, n_nationkey::BIGINT + 2000000000 AS dst FROM nation UNION ALL SELECT c_nationkey::BIGINT + 2000000000, c_custkey + 3000000000 FROM customer "
        "UNION ALL SELECT s_nationkey::BIGINT + 2000000000, s_suppkey + 4000000000 FROM supplier"
    ),
    "copy_cluster": (
        "SELECT d.doc_id AS src, l.low AS dst FROM documents d JOIN (SELECT md5(text) AS h, min(doc_id) AS low FROM documents GROUP BY 1) l ON md5(d.text) = l.h AND d.doc_id <> l.low "
        "UNION ALL SELECT l.low, d.doc_id FROM documents d JOIN (SELECT md5(text) AS h, min(doc_id) AS low FROM documents GROUP BY 1) l ON md5(d.text) = l.h AND d.doc_id <> l.low"
    ),
    "nearest_neighbour": (
        "SELECT src, arg_min(dst, (-near, dst)) AS dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_inner_product(a.x, b.x) / (sqrt(list_inner_product(a.x, a.x)) * sqrt(list_inner_product(b.x, b.x))), 6) AS near "
        "FROM (SELECT vec_id, label, embedding::DOUBLE[] AS x FROM embeddings) a JOIN (SELECT vec_id, label, embedding::DOUBLE[] AS x FROM embeddings) b ON a.label = b.label AND a.vec_id <> b.vec_id) GROUP BY src"
    ),
}


def closure(edges: str, columns: str = "x AS src, y AS dst") -> str:
    """Closure by linear recursion, the only form that recursive SQL computes right."""
    return f"WITH RECURSIVE e AS ({edges}), p(x, y) AS (SELECT src, dst FROM e UNION SELECT p.x, e.dst FROM p JOIN e ON p.y = e.src) SELECT {columns} FROM p"


def distances(edges: str, cap: int = 400) -> str:
    """Least number of edges between the nodes of each closure pair, loops dropped."""
    return (
        f"WITH RECURSIVE e AS (SELECT src, dst FROM ({edges}) WHERE src <> dst), walk(x, y, d) AS (SELECT src, dst, 1 FROM e UNION SELECT w.x, e.dst, w.d + 1 FROM walk w JOIN e ON w.y = e.src WHERE w.d < {cap}) "
        "SELECT x AS src, y AS dst, min(d)::BIGINT AS dist FROM walk WHERE x <> y GROUP BY x, y"
    )


def later_of(table: str, group: str, order: str, node: str) -> str:
    """Closure of a chain graph in closed form: every pair in order."""
    ranked = f"(SELECT {node} AS node, {group} AS g, row_number() OVER (PARTITION BY {group} ORDER BY {order}) AS k FROM {table})"
    return f"SELECT a.node AS src, b.node AS dst FROM {ranked} a JOIN {ranked} b ON a.g = b.g AND a.k < b.k"


CHAINS = {
    "turn_next": "SELECT DISTINCT a.conv_id * 100 + a.turn AS src, b.conv_id * 100 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn",
    "order_next": later_of("orders", "o_custkey", "o_orderdate, o_orderkey", "o_orderkey"),
    "event_next": later_of("events", "user_id", "ts, event_id", "event_id"),
}
