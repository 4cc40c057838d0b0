"""The Steiner optimum in SQL: graph, shortest paths by squaring, dynamic programming over sets of terminals."""

from __future__ import annotations

PAIRS = {
    "nation": """
        SELECT least(c_nationkey, s_nationkey) AS a, greatest(c_nationkey, s_nationkey) AS b, count(*) AS n
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
        WHERE c_nationkey <> s_nationkey GROUP BY 1, 2""",
    "brand": """
        SELECT x.k AS a, y.k AS b, count(*) AS n FROM m AS x JOIN m AS y ON x.o = y.o AND x.k < y.k GROUP BY 1, 2""",
    "supplier": """
        SELECT x.k AS a, y.k AS b, count(*) AS n FROM m AS x JOIN m AS y ON x.o = y.o AND x.k < y.k GROUP BY 1, 2""",
}
MEMBERS = {
    "nation": "SELECT 1 AS o, 1 AS k",
    "brand": "SELECT DISTINCT l_orderkey AS o, CAST(regexp_extract(p_brand, '#([0-9]+)$', 1) AS BIGINT) AS k FROM lineitem JOIN part ON l_partkey = p_partkey",
    "supplier": "SELECT DISTINCT l_orderkey AS o, l_suppkey AS k FROM lineitem",
}
KEYS = {
    "nation": "SELECT CAST(n_nationkey AS BIGINT) AS v FROM nation",
    "brand": "SELECT DISTINCT CAST(regexp_extract(p_brand, '#([0-9]+)$', 1) AS BIGINT) AS v FROM part",
    "supplier": "SELECT s_suppkey AS v FROM supplier",
}


def graph_ctes(kind: str, top: int | None, terminals: int, terminal_sql: str | None = None) -> str:
    """CTEs ``keys(v)``, ``term(i, v)``, ``pairs(a, b, n)``, ``kept`` and ``edges(u, v, n, w)``."""
    if terminal_sql is None:
        if kind == "nation":
            terminal_sql = f"SELECT v AS i, v FROM keys WHERE v < {terminals}"
        else:
            at = f"SELECT i, CAST(floor(i * (SELECT count(*) FROM keys) / {terminals}) AS BIGINT) AS p FROM range({terminals}) AS r(i)"
            terminal_sql = f"SELECT s.i, k.v FROM ({at}) AS s JOIN (SELECT v, row_number() OVER (ORDER BY v) - 1 AS p FROM keys) AS k ON k.p = s.p"
    keep = (
        "SELECT a, b, n FROM pairs"
        if top is None
        else f"""SELECT DISTINCT least(u, p) AS a, greatest(u, p) AS b, n FROM (
            SELECT u, p, n, row_number() OVER (PARTITION BY u ORDER BY n DESC, p) AS rk
            FROM (SELECT a AS u, b AS p, n FROM pairs UNION ALL SELECT b, a, n FROM pairs)) WHERE rk <= {top}"""
    )
    return f"""keys AS MATERIALIZED ({KEYS[kind]}),
        term AS MATERIALIZED ({terminal_sql}),
        m AS MATERIALIZED ({MEMBERS[kind]}),
        pairs AS MATERIALIZED ({PAIRS[kind]}),
        kept AS MATERIALIZED ({keep}),
        edges AS MATERIALIZED (SELECT CAST(a AS BIGINT) AS u, CAST(b AS BIGINT) AS v, n,
            CAST(100 * (1 + (a IN (SELECT v FROM term))::INT + (b IN (SELECT v FROM term))::INT) + n % 11 - 5 AS BIGINT) AS w FROM kept)"""


def dp_ctes(terminals: int, squarings: int = 4) -> str:
    """CTEs up to ``best(opt)``; shortest paths of up to 2 ** squarings edges."""
    k = terminals - 1
    out = ["d0 AS MATERIALIZED (SELECT u, v, min(w) AS d FROM (SELECT u, v, w FROM edges UNION ALL SELECT v, u, w FROM edges UNION ALL SELECT v, v, 0 FROM keys) GROUP BY 1, 2)"]
    for i in range(squarings):
        out.append(f"d{i + 1} AS MATERIALIZED (SELECT a.u, b.v, min(a.d + b.d) AS d FROM d{i} AS a JOIN d{i} AS b ON a.v = b.u GROUP BY 1, 2)")
    dist = f"d{squarings}"
    out.append(f"p1 AS MATERIALIZED (SELECT (1::BIGINT << i) AS mask, x.v, x.d AS c FROM (SELECT row_number() OVER (ORDER BY i) - 1 AS i, v FROM term) AS t JOIN {dist} AS x ON x.u = t.v WHERE t.i < {k})")
    for s in range(2, k + 1):
        joins = []
        for a in range(1, s // 2 + 1):
            b = s - a
            joins.append(f"SELECT x.mask | y.mask AS mask, x.v, x.c + y.c AS c FROM p{a} AS x JOIN p{b} AS y ON x.v = y.v AND x.mask & y.mask = 0" + (" AND x.mask < y.mask" if a == b else ""))
        out.append(f"j{s} AS MATERIALIZED (SELECT mask, v, min(c) AS c FROM ({' UNION ALL '.join(joins)}) GROUP BY 1, 2)")
        out.append(f"p{s} AS MATERIALIZED (SELECT j.mask, x.v, min(j.c + x.d) AS c FROM j{s} AS j JOIN {dist} AS x ON x.u = j.v GROUP BY 1, 2)")
    last = "(SELECT v FROM term ORDER BY i DESC LIMIT 1)"
    out.append(f"best AS (SELECT c AS opt FROM p{k} WHERE v = {last} AND mask = {2**k - 1})")
    return ",\n".join(out)


def optimum(kind: str, top: int | None, terminals: int) -> str:
    return f"""WITH {graph_ctes(kind, top, terminals)}, {dp_ctes(terminals)}
        SELECT (SELECT count(*) FROM keys) AS n_vertices, (SELECT count(*) FROM edges) AS n_edges, (SELECT count(DISTINCT v) FROM term) AS n_terminals, CAST((SELECT opt FROM best) AS BIGINT) AS opt"""


def optimum_only(kind: str, top: int | None, terminals: int) -> str:
    """A query of one column, ``opt``."""
    return f"WITH {graph_ctes(kind, top, terminals)}, {dp_ctes(terminals)} SELECT CAST(opt AS BIGINT) AS opt FROM best"
