"""The registry, and named SQL parts that mirror the worlds' rules in DuckDB."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}

PARTS = {
    # World P
    "lines": "SELECT l.*, o.o_custkey AS person FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey",
    "seen": "SELECT DISTINCT person, l_partkey, floor(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) / 7.0) AS week FROM lines",
    "knows": "SELECT DISTINCT a.person AS i, b.person AS j FROM seen a JOIN seen b ON a.l_partkey = b.l_partkey AND a.week = b.week AND a.person <> b.person",
    "born": "SELECT o_custkey AS id, min(CAST(o_orderdate AS DATE)) AS birthday FROM orders GROUP BY o_custkey",
    "person": "SELECT c_custkey AS id, birthday, CAST(c_nationkey AS BIGINT) AS place FROM customer LEFT JOIN born ON c_custkey = id",
    "tagged": "SELECT p_partkey, p_brand || '/' || p_type AS tag FROM part",
    "interest_lines": "SELECT person AS i, tag, count(*) AS n FROM lines JOIN tagged ON l_partkey = p_partkey GROUP BY person, tag",
    "member": "SELECT DISTINCT l_partkey AS i, person AS j FROM lines WHERE l_quantity >= 25",
    "place": "SELECT CAST(n_nationkey AS BIGINT) AS id, n_name AS name, CAST(n_regionkey + 1000 AS BIGINT) AS parent FROM nation UNION ALL SELECT CAST(r_regionkey + 1000 AS BIGINT), r_name, NULL FROM region",
    "organisation": "SELECT s_suppkey AS id, CAST(s_nationkey AS BIGINT) AS place FROM supplier",
    "works_at": "SELECT person AS i, l_suppkey AS j FROM lines QUALIFY row_number() OVER (PARTITION BY person ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_suppkey, l_partkey) = 1",
    "studies_at": "SELECT person AS i, l_suppkey AS j FROM lines QUALIFY row_number() OVER (PARTITION BY person ORDER BY l_shipdate, l_orderkey, l_linenumber, l_suppkey, l_partkey) = 1",
    # World M
    "comment": "SELECT event_id AS id, ts, user_id AS person, CAST(json_extract_string(props, '$.k') AS INTEGER) AS thread FROM events",
    "reply_of": "SELECT * FROM (SELECT id AS i, lag(id) OVER (PARTITION BY thread ORDER BY ts, id) AS j FROM comment) WHERE j IS NOT NULL",
    "meet": "SELECT DISTINCT person, thread, date_trunc('hour', ts) AS hour FROM comment",
    "mknows": "SELECT DISTINCT a.person AS i, b.person AS j FROM meet a JOIN meet b ON a.thread = b.thread AND a.hour = b.hour AND a.person <> b.person",
    "replies": "SELECT a.person AS i, b.person AS j, count(*) AS x FROM reply_of r JOIN comment a ON a.id = r.i JOIN comment b ON b.id = r.j WHERE a.person <> b.person GROUP BY a.person, b.person",
    "mreplies": "SELECT r.* FROM replies r JOIN mknows k ON r.i = k.i AND r.j = k.j",
}
NEEDS = {
    "seen": ["lines"],
    "knows": ["seen"],
    "person": ["born"],
    "interest_lines": ["lines", "tagged"],
    "member": ["lines"],
    "works_at": ["lines"],
    "studies_at": ["lines"],
    "reply_of": ["comment"],
    "meet": ["comment"],
    "mknows": ["meet"],
    "replies": ["reply_of", "comment"],
    "mreplies": ["replies", "mknows"],
}


def sql(body: str, *parts: str, more: dict[str, str] | None = None, recursive: bool = False) -> str:
    """``body`` after the named parts and what these need; ``more`` are further parts, written as given."""
    order: list[str] = []

    def add(name: str) -> None:
        for need in NEEDS.get(name, []):
            add(need)
        if name not in order:
            order.append(name)

    for name in parts:
        add(name)
    named = [f"{n} AS MATERIALIZED ({PARTS[n]})" for n in order] + [f"{n} AS {text}" if "(" in n or text.startswith("MATERIALIZED") else f"{n} AS ({text})" for n, text in (more or {}).items()]
    return (f"WITH {'RECURSIVE ' * recursive}" + ",\n".join(named) + "\n" if named else "") + body


def query(text: str | None = None, name: str | None = None):
    """Register a query ``(spark, sf_dir) -> DataFrame`` and, where SQL can express it, its SQL."""

    def add(f: Callable) -> Callable:
        key = name or f.__name__
        QUERIES[key] = f
        if text is not None:
            SQL[key] = text
        return f

    return add
