"""DuckDB SQL of the registered queries, generated from a few building blocks."""

from __future__ import annotations

ALPHA = "CAST(0.462 AS DOUBLE)"
ORDER = "((({0})%2147483647*48271)%2147483647)"
MIXED = "(((({0})%2147483647*48271)%2147483647*48271)%2147483647)"


def hash_weight(a: str, b: str) -> str:
    return f"((((least({a},{b})*7919+greatest({a},{b})*104729+11)*48271)%2147483647%1000)+1)/CAST(1000 AS DOUBLE)"


def _both(pairs: str) -> str:
    return f"SELECT src, dst, sum(w) AS w FROM (WITH pr AS ({pairs}) SELECT a AS src, b AS dst, w FROM pr UNION ALL SELECT b, a, w FROM pr) GROUP BY src, dst"


def edges(name: str, weight: str = "hash") -> str:
    w = hash_weight("a", "b")
    if name == "part_supplier":
        m = {"hash": w, "cnt": "c", "qty": "q"}[weight]
        return _both(f"SELECT a, b, CAST({m} AS DOUBLE) AS w FROM (SELECT l_partkey*4 AS a, l_suppkey*4+1 AS b, count(*) AS c, sum(l_quantity) AS q FROM lineitem GROUP BY 1, 2)")
    if name == "part_copurchase":
        m = {"hash": w, "cnt": "c"}[weight]
        return _both(f"SELECT a, b, CAST({m} AS DOUBLE) AS w FROM (SELECT x.p*4 AS a, y.p*4 AS b, count(*) AS c FROM (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) x JOIN (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) y ON x.o = y.o AND x.p < y.p GROUP BY 1, 2)")
    if name == "customer_supplier":
        m = {"hash": w, "revenue": "v"}[weight]
        return _both(f"SELECT a, b, CAST({m} AS DOUBLE) AS w FROM (SELECT o_custkey*4+2 AS a, l_suppkey*4+1 AS b, sum(l_extendedprice*(1-l_discount)) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2)")
    if name == "user_succession":
        return "SELECT user_id*4 AS src, n*4 AS dst, CAST(count(*) AS DOUBLE) AS w FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS n FROM events) WHERE n IS NOT NULL GROUP BY 1, 2"
    if name == "embedding_knn":
        return """SELECT src, dst, max(w) AS w FROM (WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
          s AS (SELECT x.vec_id AS a, y.vec_id AS b, list_cosine_similarity(x.e, y.e) AS w FROM v x JOIN v y ON x.vec_id <> y.vec_id),
          t AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY round(w, 12) DESC, b) AS rn FROM s), k AS (SELECT a, b, w FROM t WHERE rn <= 10 AND w > 0)
          SELECT a*4 AS src, b*4 AS dst, w FROM k UNION ALL SELECT b*4, a*4, w FROM k) GROUP BY src, dst"""
    if name == "page_link":
        return """SELECT page_id*4 AS src, CAST('0x' || substr(md5(path), 1, 15) AS BIGINT)*4+1 AS dst, CAST(1 AS DOUBLE) AS w FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS path FROM pages)"""
    if name == "geo_tree":
        return _both("SELECT CAST(n_nationkey AS BIGINT)*4+1 AS a, CAST(n_regionkey AS BIGINT)*4 AS b, CAST(1 AS DOUBLE) AS w FROM nation UNION ALL SELECT c_custkey*4+2, CAST(c_nationkey AS BIGINT)*4+1, 1 FROM customer UNION ALL SELECT s_suppkey*4+3, CAST(s_nationkey AS BIGINT)*4+1, 1 FROM supplier")
    if name == "doc_source":
        one = "SELECT doc_id*4 AS a, k*4+{1} AS b, CAST(1 AS DOUBLE) AS w FROM documents JOIN (SELECT {0}, row_number() OVER (ORDER BY {0})-1 AS k FROM (SELECT DISTINCT {0} FROM documents WHERE {0} IS NOT NULL)) USING ({0})"
        return _both(one.format("source", 1) + " UNION ALL " + one.format("lang", 2))
    raise KeyError(name)


def degrees() -> str:
    return "SELECT node, sum(w) AS wdeg, CAST(sum(c) AS BIGINT) AS deg FROM (SELECT src AS node, w, 1 AS c FROM e UNION ALL SELECT dst, 0, 0 FROM e) GROUP BY node"


def queries(n: int) -> str:
    o = ORDER.format("src")
    return f"SELECT CAST(row_number() OVER (ORDER BY {o}, src) - 1 AS BIGINT) AS query_id, src AS source FROM (SELECT DISTINCT src FROM e) QUALIFY row_number() OVER (ORDER BY {o}, src) <= {n}"


def base(graph: str, q: int | None = None, weight: str = "hash", extra: str = "") -> str:
    out = f"WITH RECURSIVE e AS MATERIALIZED ({edges(graph, weight)}), d AS MATERIALIZED ({degrees()})"
    if q is not None:
        out += f", q AS MATERIALIZED ({queries(q)})"
    return out + extra


def hash_shard(node: str, k: int) -> str:
    return f"CAST({MIXED.format(node)} % {k} AS INTEGER)"


def _unit(threshold: str) -> str:
    return {"weighted": "d.wdeg", "count": "CAST(d.deg AS DOUBLE)", "absolute": "1"}[threshold]


def push(graph: str, q: int, eps: str, weight: str = "hash", threshold: str = "weighted", dangling: str = "drop") -> str:
    """CTEs e, d, q, st (step, query, node, residual, hot) and p (query_id, source, node, p)."""
    u, back = _unit(threshold), ""
    if dangling == "source":
        back = f" UNION ALL SELECT st.step, st.qid, q.source, (1-{ALPHA})*st.r FROM st JOIN d ON d.node = st.node AND d.wdeg <= 0 JOIN q ON q.query_id = st.qid WHERE st.hot"
    gain = f"CASE WHEN d.wdeg <= 0 THEN r ELSE {ALPHA}*r END" if dangling == "self" else f"{ALPHA}*r"
    return base(graph, q, weight) + f""", st AS (
      SELECT 0 AS step, query_id AS qid, source AS node, CAST(1 AS DOUBLE) AS r, 1 > {eps}*{u} AS hot FROM q JOIN d ON d.node = source
      UNION ALL
      SELECT x.step+1, x.qid, x.node, sum(x.r), sum(x.r) > {eps}*max({u}) FROM (
        SELECT step, qid, node, r FROM st WHERE NOT hot
        UNION ALL SELECT st.step, st.qid, e.dst, (1-{ALPHA})*st.r*e.w/d.wdeg FROM st JOIN d ON d.node = st.node JOIN e ON e.src = st.node WHERE st.hot{back}
      ) x JOIN d ON d.node = x.node WHERE EXISTS (SELECT 1 FROM st WHERE hot) GROUP BY x.step, x.qid, x.node
    ), p AS (SELECT qid AS query_id, any_value(q.source) AS source, st.node, sum({gain}) AS p FROM st JOIN q ON q.query_id = st.qid JOIN d ON d.node = st.node WHERE hot GROUP BY qid, st.node)"""


def local_first(graph: str, q: int, eps: str, k: int) -> str:
    """Two half steps: frozen local rows push, then the frozen remote rows with what they have by then."""
    home, here = hash_shard("q.source", k), hash_shard("st.node", k)
    return base(graph, q) + f""", st AS (
      SELECT 0 AS step, query_id AS qid, source AS node, CAST(1 AS DOUBLE) AS r, 1 > {eps}*d.wdeg AS hot, false AS held, false AS pushed FROM q JOIN d ON d.node = source
      UNION ALL
      SELECT x.step+1, x.qid, x.node, sum(x.r), CASE WHEN x.step % 2 = 0 THEN bool_or(x.held) ELSE sum(x.r) > {eps}*max(d.wdeg) END, bool_or(x.held), false FROM (
        SELECT step, qid, st.node, r, step % 2 = 0 AND hot AS held FROM st JOIN q ON q.query_id = st.qid WHERE NOT hot OR (step % 2 = 0 AND {here} <> {home})
        UNION ALL SELECT st.step, st.qid, e.dst, (1-{ALPHA})*st.r*e.w/d.wdeg, false FROM st JOIN d ON d.node = st.node JOIN e ON e.src = st.node JOIN q ON q.query_id = st.qid WHERE st.hot AND (st.step % 2 = 1 OR {here} = {home})
      ) x JOIN d ON d.node = x.node WHERE EXISTS (SELECT 1 FROM st WHERE hot OR step % 2 = 1) GROUP BY x.step, x.qid, x.node
    ), p AS (SELECT qid AS query_id, any_value(q.source) AS source, st.node, sum({ALPHA}*r) AS p FROM st JOIN q ON q.query_id = st.qid WHERE hot AND (step % 2 = 1 OR {here} = {home}) GROUP BY qid, st.node)"""


def power(graph: str, q: int, n: int, weight: str = "hash") -> str:
    return base(graph, q, weight) + f""", y AS (
      SELECT 0 AS step, query_id AS qid, source AS node, CAST(1 AS DOUBLE) AS m FROM q
      UNION ALL SELECT y.step+1, y.qid, e.dst, sum((1-{ALPHA})*y.m*e.w/d.wdeg) FROM y JOIN d ON d.node = y.node JOIN e ON e.src = y.node WHERE y.step < {n} GROUP BY y.step, y.qid, e.dst
    ), t AS (SELECT qid AS query_id, any_value(q.source) AS source, y.node, sum({ALPHA}*m) AS p FROM y JOIN q ON q.query_id = y.qid GROUP BY qid, y.node)"""


def after_push(pushed: str, graph: str, q: int, n: int) -> str:
    """The CTEs of a push with those of a power iteration over the same e, d and q added."""
    return pushed + power(graph, q, n)[len(base(graph, q)) :]


def ranked(table: str, k: int) -> str:
    return f"SELECT query_id, node FROM {table} QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY round(p, 12) DESC, node) <= {k}"


P = " SELECT query_id, source, node, round(p, 9) AS p FROM p"
T = " SELECT query_id, source, node, round(p, 9) AS p FROM t"


def walk(graph: str, q: int, length: int, seed: int) -> str:
    h = f"(((wk.walk_id*7919+(wk.step+1)*104729+{seed})%2147483647*48271)%2147483647*48271)%2147483647"
    return base(graph, q) + f""", ix AS MATERIALIZED (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst)-1 AS i, count(*) OVER (PARTITION BY src) AS n FROM e), wk AS (
      SELECT query_id AS walk_id, CAST(0 AS BIGINT) AS step, source AS node FROM q
      UNION ALL SELECT wk.walk_id, wk.step+1, ix.dst FROM wk JOIN ix ON ix.src = wk.node AND ix.i = {h} % ix.n WHERE wk.step < {length})"""


def monte_carlo(graph: str, q: int, walks: int, seed: int, steps: int) -> str:
    def h(step: str, s: int) -> str:
        return f"(((walk_id*7919+{step}*104729+{s})%2147483647*48271)%2147483647*48271)%2147483647"

    stop = f"CAST({h('step', seed + 1000)} AS DOUBLE)/CAST(2147483647 AS DOUBLE) < {ALPHA}"
    return base(graph, q) + f""", ix AS MATERIALIZED (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst)-1 AS i, count(*) OVER (PARTITION BY src) AS n FROM e), wk AS (
      SELECT query_id*{walks}+i AS walk_id, CAST(0 AS BIGINT) AS step, source AS node FROM q, (SELECT unnest(range(0, {walks})) AS i)
      UNION ALL SELECT wk.walk_id, wk.step+1, ix.dst FROM wk JOIN ix ON ix.src = wk.node AND ix.i = {h('step', seed)} % ix.n WHERE NOT ({stop}) AND wk.step < {steps - 1})
    SELECT query_id, any_value(source) AS source, node, round(count(*)/CAST({walks} AS DOUBLE), 9) AS p FROM (SELECT walk_id // {walks} AS qid, node FROM wk WHERE {stop}) JOIN q ON q.query_id = qid GROUP BY query_id, node"""


def assignment(k: int) -> str:
    return f"SELECT node, shard_id, CAST(row_number() OVER (PARTITION BY shard_id ORDER BY node) - 1 AS INTEGER) AS local_id FROM (SELECT node, {hash_shard('node', k)} AS shard_id FROM d)"


def bfs(graph: str, q: int, depth: int) -> str:
    return base(graph, q) + f", r AS (SELECT source AS root, source AS node, CAST(0 AS BIGINT) AS depth FROM q UNION SELECT r.root, e.dst, r.depth+1 FROM r JOIN e ON e.src = r.node WHERE r.depth < {depth}), b AS (SELECT root, node, min(depth) AS depth FROM r GROUP BY root, node)"
