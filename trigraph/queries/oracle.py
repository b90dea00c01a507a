"""Building blocks of the DuckDB oracles."""

from __future__ import annotations

#: Raw pairs of each graph, from the tables as registered.
RAW = {
    "part_basket": "SELECT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey",
    "supp_basket": "SELECT a.l_suppkey AS src, b.l_suppkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey",
    "order_part_ids": "SELECT l_orderkey AS src, l_partkey AS dst FROM lineitem",
    "event_next": "SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events",
    "event_window": "SELECT a.user_id AS src, b.user_id AS dst FROM (SELECT DISTINCT user_id, event_type, epoch_us(ts) // 600000000 AS w FROM events) a JOIN (SELECT DISTINCT user_id, event_type, epoch_us(ts) // 600000000 AS w FROM events) b ON a.event_type = b.event_type AND a.w = b.w AND a.user_id < b.user_id",
    "page_nav": "SELECT a.page_id AS src, b.page_id AS dst FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) a JOIN (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) b ON a.href = b.href AND a.page_id < b.page_id",
    "doc_line": "SELECT a.doc_id AS src, b.doc_id AS dst FROM (SELECT DISTINCT doc_id, trim(unnest(string_split(text, chr(10)))) AS line FROM documents) a JOIN (SELECT DISTINCT doc_id, trim(unnest(string_split(text, chr(10)))) AS line FROM documents) b ON a.line = b.line AND length(a.line) >= 20 AND a.doc_id < b.doc_id",
    "emb_cos": "SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) >= 0.2",
    "cust_part_supp": "SELECT unnest([o_custkey * 3, l_partkey * 3 + 1, o_custkey * 3]) AS src, unnest([l_partkey * 3 + 1, l_suppkey * 3 + 2, l_suppkey * 3 + 2]) AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "cust_part": "SELECT o_custkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "supp_part": "SELECT l_suppkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM lineitem",
    "cust_copart": "SELECT a.o_custkey AS src, b.o_custkey AS dst FROM (SELECT DISTINCT l_partkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey) a JOIN (SELECT DISTINCT l_partkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey) b ON a.l_partkey = b.l_partkey AND a.o_custkey < b.o_custkey",
}
WORDS = r"SELECT w[i] AS src, w[i + 1] AS dst FROM (SELECT w, unnest(range(1, len(w))) AS i FROM (SELECT list_filter(regexp_split_to_array(lower(text), '[^\p{L}]+'), lambda x: x <> '') AS w FROM documents))"
RAW["word_bigram"] = f"SELECT s.id AS src, d.id AS dst FROM pairs JOIN names s ON pairs.src = s.name JOIN names d ON pairs.dst = d.name"
NAMES = f"pairs AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({WORDS})), names AS MATERIALIZED (SELECT name, row_number() OVER (ORDER BY name) - 1 AS id FROM (SELECT DISTINCT unnest([src, dst]) AS name FROM pairs))"


def pref_attach(n: int, d: int, seed: int = 42, slots: str | None = None) -> str:
    """Raw pairs of the synthetic graph by recursion over unsettled slots."""
    pos = lambda k: f"(((((({k}) + 1) * 48271 % 2147483647) * ((({k}) + 1) * 48271 % 2147483647) + {seed}) % 2147483647) * 69621 % 2147483647 % (2 * ({k}) + 1))"
    return f"SELECT k // {d} AS src, r // 2 // {d} AS dst FROM (WITH RECURSIVE walk AS (SELECT k, {pos('k')} AS r FROM ({slots or f'SELECT unnest(range({n * d})) AS k'}) UNION ALL SELECT k, {pos('(r - 1) // 2')} FROM walk WHERE r % 2 = 1) SELECT k, r FROM walk WHERE r % 2 = 0)"


def customer_slots(d: int) -> str:
    """The slots of the customers, d each."""
    return f"SELECT c_custkey * {d} + j AS k FROM customer, (SELECT unnest(range({d})) AS j)"


def edges(raw: str, name: str = "e") -> str:
    return f"{name} AS MATERIALIZED (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM ({raw}) WHERE src <> dst)"


TRIANGLES = "t AS MATERIALIZED (SELECT e1.u AS a, e1.v AS b, e2.v AS c FROM e e1 JOIN e e2 ON e1.v = e2.u JOIN e e3 ON e3.u = e1.u AND e3.v = e2.v)"
DEGREES = "d AS MATERIALIZED (SELECT x, CAST(count(*) AS BIGINT) AS deg FROM (SELECT unnest([u, v]) AS x FROM e) GROUP BY x)"


def given(graph: str, *more: str) -> str:
    """WITH clause that defines the edges e of a graph, and what is asked for beside."""
    raw = RAW.get(graph, graph)
    first = [NAMES] if graph == "word_bigram" else []
    return "WITH " + ", ".join([*first, edges(raw), *more]) + " "


def p(x: str, rho: int, kind: str = "mod") -> str:
    """The partition of a node."""
    return {"mod": f"({x} % {rho})", "mixed": f"(({x} * 2654435761) % 4294967291 % {rho})"}[kind] if kind in ("mod", "mixed") else f"least({x} // {kind}, {rho - 1})"


def typed(rho: int, kind: str = "mod") -> str:
    return f"tt AS MATERIALIZED (SELECT a, b, c, len(list_distinct([{p('a', rho, kind)}, {p('b', rho, kind)}, {p('c', rho, kind)}])) AS ttype FROM t)"


def emitted(rho: int, method: str = "type_split") -> str:
    """Keyed copies of the edges, by trying every pair and triple of partitions against every edge."""
    pair = f"SELECT i * {rho} + j AS key, 'pair' AS kind, u, v FROM e JOIN pr ON u % {rho} IN (i, j) AND v % {rho} IN (i, j)"
    triple = f"SELECT {rho * rho} + (i * {rho} + j) * {rho} + k AS key, 'triple' AS kind, u, v FROM e JOIN tr ON u % {rho} IN (i, j, k) AND v % {rho} IN (i, j, k)"
    ids = f"ids AS (SELECT unnest(range({rho})) AS i), pr AS (SELECT a.i, b.i AS j FROM ids a JOIN ids b ON a.i < b.i), tr AS (SELECT pr.i, pr.j, c.i AS k FROM pr JOIN ids c ON pr.j < c.i)"
    body = f"{pair} UNION ALL {triple} WHERE u % {rho} <> v % {rho}" if method == "type_split" else triple
    return f"{ids}, em AS MATERIALIZED ({body})"


COUNT = "CAST(count(*) AS BIGINT)"


def big(x: str) -> str:
    return f"CAST({x} AS BIGINT)"


TYPES = f"SELECT {big('count(*) FILTER (ttype = 1)')} AS t1, {big('count(*) FILTER (ttype = 2)')} AS t2, {big('count(*) FILTER (ttype = 3)')} AS t3, {COUNT} AS total FROM tt"
