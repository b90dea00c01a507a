"""Queries on graph preparation: canonical edges, degrees, subgraphs, partitioners, dictionaries."""

from __future__ import annotations

from pyspark.sql import functions as F

from trigraph.functions import canonical, partition, prep
from trigraph.operators import emit
from trigraph.operators.wedge import wedge_triangles
from trigraph.queries.oracle import COUNT, DEGREES, NAMES, RAW, TRIANGLES, big, edges, given
from trigraph.sources import graphs, synthetic, tables
from trigraph.sources.graphs import GRAPHS, edges_of

MAIN = "part_basket"


def customers(spark, d):
    return tables.load(spark, d, "customer", ["c_custkey"], "c_custkey >= 0")


def tops(spark, d) -> int:
    """One more than the largest key of a customer."""
    return (customers(spark, d).agg(F.max("c_custkey")).first()[0] or 0) + 1


def grown(spark, d, slots, seed=42):
    """The preferential-attachment graph of the customers, each with so many edge slots."""
    return synthetic.pref_attach(spark, tops(spark, d), slots, seed, customers(spark, d))


def on(graph, make):
    return lambda spark, d: make(edges_of(spark, d, graph))


def register(r) -> None:
    for name in GRAPHS:
        if name != "cust_copart":
            r.add(f"q_edges_{name}", on(name, lambda e: e), given(name) + "SELECT u, v FROM e")
    r.add("q_canonical_edges", on(MAIN, lambda e: e.agg(F.count("*").alias("edges"), F.sum("u").alias("sum_u"), F.sum("v").alias("sum_v"))), given(MAIN) + f"SELECT {COUNT} AS edges, {big('sum(u)')} AS sum_u, {big('sum(v)')} AS sum_v FROM e")
    r.add("q_edge_defects", lambda s, d: canonical.edge_defects(graphs.order_part_ids(s, d)), f"WITH raw AS ({RAW['order_part_ids']}), g AS (SELECT count(*) AS n FROM raw WHERE src <> dst GROUP BY least(src, dst), greatest(src, dst)) SELECT {COUNT} AS pairs, {big('count(*) FILTER (src IS NULL OR dst IS NULL)')} AS nulls, {big('count(*) FILTER (src = dst)')} AS loops, {big('count(*) FILTER (src > dst)')} AS reversed, (SELECT {big('sum(n - 1)')} FROM g) AS repeats FROM raw")
    r.add("q_node_dictionary", lambda s, d: canonical.build_dictionary(graphs.word_pairs(s, d))[0], f"WITH {NAMES} SELECT name, {big('id')} AS id FROM names")
    r.add("q_degrees", on(MAIN, prep.degrees), given(MAIN, DEGREES) + "SELECT x, deg FROM d")
    r.add("q_adjacency", on("supp_basket", lambda e: prep.adjacency(e).select("x", F.concat_ws(",", F.transform("nbrs", lambda n: n.cast("string"))).alias("nbrs"))), given("supp_basket") + "SELECT x, string_agg(CAST(y AS VARCHAR), ',' ORDER BY y) AS nbrs FROM (SELECT u AS x, v AS y FROM e UNION ALL SELECT v, u FROM e) GROUP BY x")
    def summary(s, d, g=MAIN):
        raw = GRAPHS[g](s, d)
        return prep.summary(raw, canonical.canonical_edges(raw), wedge_triangles).withColumn("density", F.round("density", 6))
    r.add("q_graph_summary", lambda s, d: summary(s, d, "order_part_ids"), given("order_part_ids", TRIANGLES) + f"SELECT (SELECT {COUNT} FROM t) AS triangles, (SELECT {big('count(DISTINCT x)')} FROM (SELECT unnest([u, v]) AS x FROM e)) AS nodes, (SELECT {COUNT} FROM ({RAW['order_part_ids']})) AS pairs, {COUNT} AS edges, round(count(*) / (SELECT count(DISTINCT x) FROM (SELECT unnest([u, v]) AS x FROM e)), 6) AS density FROM e")
    for f in (8, 24):
        r.add(f"q_induced_{f}", lambda s, d, f=f: (lambda e: prep.induced_subgraph(e, e.select(F.explode(F.array("u", "v")).alias("x")).where(F.col("x") % 42 < f)))(edges_of(s, d, MAIN)), given(MAIN) + f"SELECT u, v FROM e WHERE u % 42 < {f} AND v % 42 < {f}")
    mod = partition.Mod(4)
    r.add("q_one_partition_edges", on(MAIN, lambda e: prep.partition_subgraph(e, mod, [1])), given(MAIN) + "SELECT u, v FROM e WHERE u % 4 = 1 AND v % 4 = 1")
    r.add("q_two_partition_edges", on(MAIN, lambda e: prep.partition_subgraph(e, mod, [0, 2])), given(MAIN) + "SELECT u, v FROM e WHERE u % 4 IN (0, 2) AND v % 4 IN (0, 2)")
    r.add("q_three_partition_edges", on(MAIN, lambda e: prep.partition_subgraph(e, mod, [0, 1, 3])), given(MAIN) + "SELECT u, v FROM e WHERE u % 4 IN (0, 1, 3) AND v % 4 IN (0, 1, 3)")
    r.add("q_three_prime_edges", on(MAIN, lambda e: prep.partition_subgraph(e, mod, [0, 1, 3], outer_only=True)), given(MAIN) + "SELECT u, v FROM e WHERE u % 4 IN (0, 1, 3) AND v % 4 IN (0, 1, 3) AND u % 4 <> v % 4")
    r.add("q_oriented", on(MAIN, prep.orient), given(MAIN, DEGREES) + "SELECT CASE WHEN a.deg > b.deg THEN v ELSE u END AS lo, CASE WHEN a.deg > b.deg THEN u ELSE v END AS hi FROM e JOIN d a ON a.x = u JOIN d b ON b.x = v")
    def core_sql(rounds):
        parts = [edges(RAW["order_part_ids"], "e0")]
        for k in range(rounds):
            parts.append(f"d{k} AS (SELECT x FROM (SELECT unnest([u, v]) AS x FROM e{k}) GROUP BY x HAVING count(*) >= 2), e{k + 1} AS MATERIALIZED (SELECT u, v FROM e{k} WHERE u IN (SELECT x FROM d{k}) AND v IN (SELECT x FROM d{k}))")
        return f"WITH {', '.join(parts)} SELECT u, v FROM e{rounds}"
    r.add("q_two_core", on("order_part_ids", lambda e: prep.two_core(e, 3)), core_sql(3))
    r.add("q_partition_sizes", lambda s, d: (lambda e: partition.balanced(7, e).table.groupBy("p").agg(F.count("*").alias("nodes")).select(F.col("p").cast("long").alias("p"), "nodes"))(edges_of(s, d, MAIN)), given(MAIN) + f"SELECT (row_number() OVER (ORDER BY x) - 1) % 7 AS p, x FROM (SELECT DISTINCT unnest([u, v]) AS x FROM e)".join(["SELECT " + big("p") + " AS p, " + COUNT + " AS nodes FROM (", ") GROUP BY p"]))
    def load(s, d):
        e = edges_of(s, d, "word_bigram")
        both = partition.DegreeBalanced(8, e, 200).parts(e).select(F.explode(F.array("pu", "pv")).alias("p"))
        return both.groupBy("p").agg(F.count("*").alias("load"))
    heavy = "h AS MATERIALIZED (SELECT x, deg, row_number() OVER (ORDER BY deg DESC, x) AS k FROM d QUALIFY k <= 200)"
    deal = "w AS (SELECT CAST(0 AS BIGINT) AS k, CAST(NULL AS BIGINT) AS x, CAST(NULL AS BIGINT) AS p, [CAST(0 AS BIGINT) FOR i IN range(8)] AS l UNION ALL SELECT h.k, h.x, list_position(l, list_min(l)) - 1, [CASE WHEN i = list_position(l, list_min(l)) THEN l[i] + h.deg ELSE l[i] END FOR i IN range(1, 9)] FROM w JOIN h ON h.k = w.k + 1)"
    r.add("q_partition_load", load, given("word_bigram", DEGREES, heavy, deal).replace("WITH ", "WITH RECURSIVE ", 1) + f"SELECT CAST(coalesce(w.p, (d.x * 2654435761) % 4294967291 % 8) AS INT) AS p, {big('sum(d.deg)')} AS load FROM d LEFT JOIN w ON w.x = d.x GROUP BY ALL")
    r.add("q_w9_pref_attach", lambda s, d: canonical.canonical_edges(grown(s, d, 10)), given(_pref(10)) + "SELECT u, v FROM e")
    def source(s, d):
        synthetic.register(s)
        return canonical.canonical_edges(s.read.format("pref_attach").options(n=str(tops(s, d)), d="6", seed="7", partitions="4").load().join(customers(s, d), F.col("src") == F.col("c_custkey"), "left_semi"))
    r.add("q_pref_attach_source", source, given(_pref(6, 7)) + "SELECT u, v FROM e")
    r.add("q_w9_degree_hist", lambda s, d: prep.degrees(canonical.canonical_edges(grown(s, d, 8))).groupBy("deg").agg(F.count("*").alias("nodes")), given(_pref(8), DEGREES) + f"SELECT deg, {COUNT} AS nodes FROM d GROUP BY deg")
    for c in tables.TABLES:
        key = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "turn"}[c]
        r.add(f"q_scan_{c}", lambda s, d, c=c, key=key: tables.load(s, d, c, [key], F.col(key) >= 3).agg(F.count("*").alias("n"), F.sum(F.col(key).cast("long")).alias("keys")), f"SELECT {COUNT} AS n, {big(f'sum({key})')} AS keys FROM {c} WHERE {key} >= 3")
    r.add("q_key_struct", on("supp_basket", lambda e: emit.type_split_emit(e, mod).select(emit.unpacked(F.col("key"), 4).alias("k")).select("k.*").groupBy("kind", "i", "j", "k").agg(F.count("*").alias("edges"))), given("supp_basket") + _keys())


def _pref(d, seed=42):
    from trigraph.queries.oracle import customer_slots, pref_attach

    return pref_attach(0, d, seed, customer_slots(d))


def _keys() -> str:
    return f", ids AS (SELECT unnest(range(4)) AS i), pr AS (SELECT a.i, b.i AS j FROM ids a JOIN ids b ON a.i < b.i), tr AS (SELECT pr.i, pr.j, c.i AS k FROM pr JOIN ids c ON pr.j < c.i) SELECT 'pair' AS kind, CAST(i AS INT) AS i, CAST(j AS INT) AS j, CAST(NULL AS INT) AS k, {COUNT} AS edges FROM e JOIN pr ON u % 4 IN (i, j) AND v % 4 IN (i, j) GROUP BY ALL UNION ALL SELECT 'triple', CAST(i AS INT), CAST(j AS INT), CAST(k AS INT), {COUNT} FROM e JOIN tr ON u % 4 IN (i, j, k) AND v % 4 IN (i, j, k) WHERE u % 4 <> v % 4 GROUP BY ALL"
