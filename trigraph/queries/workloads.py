"""The experiment workloads re-expressed on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from trigraph.functions import canonical, partition, prep
from trigraph.operators import count, emit, wedge
from trigraph.plans.cost import emission_gap
from trigraph.queries.oracle import COUNT, DEGREES, NAMES, RAW, TRIANGLES, big, edges, emitted, given, pref_attach
from trigraph.sources import synthetic
from trigraph.sources.graphs import GRAPHS, edges_of
from trigraph.sources.tables import load

RHOS = (3, 4, 5, 6, 8, 10, 15, 16, 20, 31, 32, 40, 45)
SHARES = (1, 2, 4, 8, 16, 24, 32, 42)
GAP_SHARES = (4, 16, 42)
DENSITIES = (2, 4, 6, 8, 10, 16, 32, 64)
MAIN = "part_basket"
#: The partitions tried for a memory of so small a share of the edges.
FEASIBLE, MEMORY_SHARE = (3, 4, 5, 6, 8, 10), 4
#: Partitions of type-split and of the baseline for smaller and for larger graphs.
PAIRS = ((15, 16), (31, 32))


def union(frames):
    out = None
    for f in frames:
        out = f if out is None else out.union(f)
    return out


def emission_sweep(e, rhos=RHOS):
    """rho, rows each method shuffles: one pass over the edges for all rho."""
    inner = [F.count_if(F.pmod("u", F.lit(r)) == F.pmod("v", F.lit(r))).alias(f"i{r}") for r in rhos]
    one = e.agg(F.count("*").alias("m"), *inner)
    rows = F.array(*[F.struct(F.lit(r).alias("rho"), (F.col("m") * (r - 1)).alias("split_rows"), (F.col(f"i{r}") * ((r - 1) * (r - 2) // 2) + (F.col("m") - F.col(f"i{r}")) * (r - 2)).alias("triple_rows")) for r in rhos])
    return one.select(F.inline(rows))


def three_counts(e, rho, other):
    """One row: the triangles by each of the three methods."""
    parts = [count.count_triangles(e, m, r, kernel="compact_forward").select(F.col("total").alias(m)) for m, r in (("type_split", rho), ("triple", other))]
    return parts[0].crossJoin(parts[1]).crossJoin(count.count_triangles(e, "wedge_join").select(F.col("total").alias("wedge_join")))


def emitted_rows(rho, other, u="u", v="v"):
    """Aggregates: the rows that either partitioned method ships, with the modular partitioner."""
    inner = F.pmod(F.col(u), F.lit(other)) == F.pmod(F.col(v), F.lit(other))
    return [(F.count("*") * (rho - 1)).alias("split_rows"), F.coalesce(F.sum(F.when(inner, (other - 1) * (other - 2) // 2).otherwise(other - 2)), F.lit(0)).cast("long").alias("triple_rows")]


def induced(spark, d, graph=MAIN, shares=SHARES):
    """share, edges, rows shipped, triangles by each method of the subgraphs on the first f / 42 of the ids; more partitions beyond 24 / 42."""
    e = canonical.checkpointed(edges_of(spark, d, graph))
    n = e.agg(F.max("v")).first()[0] + 1
    out = []
    for f in shares:
        pair = PAIRS[f > 24]
        sub = e.where(F.col("v") < n * f // 42)
        out.append(sub.agg(F.count("*").alias("edges"), *emitted_rows(*pair)).crossJoin(three_counts(sub, *pair)).select(F.lit(f).alias("share"), "*"))
    return union(out)


def over_rho(spark, d, rhos=(3, 5, 8, 15)):
    """rho, what either method ships and its largest subgraph, what it counts: the sweep whose times bench.py measures."""
    e = canonical.checkpointed(edges_of(spark, d, MAIN))
    out = []
    for rho in rhos:
        for method, make in (("type_split", emit.type_split_emit), ("triple", emit.triple_emit)):
            sizes = make(e, partition.Mod(rho)).groupBy("key").agg(F.count("*").alias("n")).agg(F.sum("n").alias("rows"), F.max("n").alias("largest"))
            total = count.count_triangles(e, method, rho, kernel="compact_forward").select("total")
            out.append(sizes.crossJoin(total).select(F.lit(rho).alias("rho"), F.lit(method).alias("method"), "rows", "largest", "total"))
    return union(out)


def gap_induced(spark, d, graph=MAIN):
    """share, gap: how many rows more the baseline emits at rho 15 on the subgraphs of the first f / 42 of the ids."""
    e = canonical.checkpointed(edges_of(spark, d, graph))
    top = e.agg((F.max("v") + 1).alias("n"))
    one = e.crossJoin(F.broadcast(top)).agg(*[F.count_if(F.expr(f"v < n * {f} div 42")).alias(f"e{f}") for f in GAP_SHARES])
    rows = F.array(*[F.struct(F.lit(f).alias("share"), F.round(F.col(f"e{f}") * (emission_gap(42_000, 15) / 42_000), 4).alias("gap")) for f in GAP_SHARES])
    return one.select(F.inline(rows))


def feasible(spark, d):
    """method, rho: the fewest partitions whose largest subgraph holds a MEMORY_SHARE-th of all edges at most; fewer overflow such a memory."""
    e = canonical.checkpointed(edges_of(spark, d, MAIN))
    most = e.count() // MEMORY_SHARE
    out = []
    for rho in FEASIBLE:
        for method, make in (("type_split", emit.type_split_emit), ("triple", emit.triple_emit)):
            out.append(make(e, partition.Mod(rho)).groupBy("key").agg(F.count("*").alias("n")).agg(F.max("n").alias("largest")).select(F.lit(method).alias("method"), F.lit(rho).alias("rho"), "largest"))
    return union(out).where(F.col("largest") <= most).groupBy("method").agg(F.min("rho").alias("rho"))


def density(spark, d):
    """density, edges, largest degree, wedges by orientation, rows either method ships, triangles by each of the three methods."""
    # One slot for each customer; g of them are a node's.
    owners = load(spark, d, "customer", ["c_custkey"], "c_custkey >= 0")
    slots = (owners.agg(F.max("c_custkey")).first()[0] or 0) + 1
    out = []
    for g in DENSITIES:
        e = canonical.checkpointed(canonical.canonical_edges(synthetic.pref_attach(spark, -(-slots // g), g, slots=owners)))
        v = wedge.wedge_volume(e)
        flat = v.groupBy().pivot("orientation", ["none", "id", "degree"]).agg(F.first("wedges"))
        top = prep.degrees(e).agg(F.max("deg").alias("largest"))
        one = e.agg(F.count("*").alias("edges"), *emitted_rows(*PAIRS[0])).crossJoin(top).crossJoin(flat).crossJoin(three_counts(e, *PAIRS[0]))
        out.append(one.select(F.lit(g).alias("density"), "edges", "largest", F.col("none").alias("plain_wedges"), F.col("degree").alias("ordered_wedges"), "split_rows", "triple_rows", "type_split", "triple", "wedge_join"))
    return union(out)


def register(r) -> None:
    sweep = lambda rho: f"SELECT CAST({rho} AS INT) AS rho, {big(f'count(*) * {rho - 1}')} AS split_rows, {big(f'sum(CASE WHEN u % {rho} = v % {rho} THEN {(rho - 1) * (rho - 2) // 2} ELSE {rho - 2} END)')} AS triple_rows FROM e"
    r.add("q_w1_shuffle_vs_rho", lambda s, d: emission_sweep(edges_of(s, d, MAIN)), given(MAIN) + " UNION ALL ".join(map(sweep, RHOS)))
    def shipped(rho, other, where=""):
        return f"(SELECT {big(f'count(*) * {rho - 1}')} FROM e {where}) AS split_rows, (SELECT {big(f'coalesce(sum(CASE WHEN u % {other} = v % {other} THEN {(other - 1) * (other - 2) // 2} ELSE {other - 2} END), 0)')} FROM e {where}) AS triple_rows"
    def thrice(n):
        return ", ".join(f"{n} AS {m}" for m in ("type_split", "triple", "wedge_join"))
    def dens(g):
        low = "o AS (SELECT CASE WHEN a.deg > b.deg THEN v ELSE u END AS lo FROM e JOIN d a ON a.x = u JOIN d b ON b.x = v)"
        total = f"(SELECT {COUNT} FROM t)"
        return f"(WITH {edges(pref_attach(0, g, slots="SELECT c_custkey AS k FROM customer"))}, {DEGREES}, {TRIANGLES}, {low} SELECT CAST({g} AS INT) AS density, {COUNT} AS edges, (SELECT max(deg) FROM d) AS largest, (SELECT {big('sum(deg * (deg - 1) // 2)')} FROM d) AS plain_wedges, (SELECT {big('sum(k * (k - 1) // 2)')} FROM (SELECT count(*) AS k FROM o GROUP BY lo)) AS ordered_wedges, {shipped(*PAIRS[0])}, {thrice(total)} FROM e)"
    r.add("q_w3_density", density, " UNION ALL ".join(f"SELECT * FROM {dens(g)}" for g in DENSITIES))
    def ind(f):
        total = f"(SELECT {COUNT} FROM t, top WHERE c < n * {f} // 42)"
        return f"SELECT CAST({f} AS INT) AS share, (SELECT {COUNT} FROM e, top WHERE v < n * {f} // 42) AS edges, {shipped(*PAIRS[f > 24], f', top WHERE v < n * {f} // 42')}, {thrice(total)}"
    top = "top AS (SELECT max(v) + 1 AS n FROM e)"
    r.add("q_w4_induced", induced, given(MAIN, TRIANGLES, top) + " UNION ALL ".join(map(ind, SHARES)))
    r.add("q_w4_induced_words", lambda s, d: induced(s, d, "word_bigram", GAP_SHARES), given("word_bigram", TRIANGLES, top) + " UNION ALL ".join(map(ind, GAP_SHARES)))
    def at_rho(rho, method):
        rows = f"(WITH {emitted(rho, method)} SELECT key, count(*) AS n FROM em GROUP BY key)"
        return f"SELECT CAST({rho} AS INT) AS rho, '{method}' AS method, (SELECT {big('sum(n)')} FROM {rows}) AS rows, (SELECT {big('max(n)')} FROM {rows}) AS largest, (SELECT {COUNT} FROM t) AS total"
    r.add("q_w2_over_rho", over_rho, given(MAIN, TRIANGLES) + " UNION ALL ".join(at_rho(x, m) for x in (3, 5, 8, 15) for m in ("type_split", "triple")))
    r.add("q_feasible_rho", feasible, given(MAIN) + " UNION ALL ".join(f"SELECT '{m}' AS method, CAST(min(rho) AS INT) AS rho FROM (" + " UNION ALL ".join(f"SELECT {x} AS rho, (SELECT max(n) FROM (WITH {emitted(x, m)} SELECT key, count(*) AS n FROM em GROUP BY key)) AS largest" for x in FEASIBLE) + f") WHERE largest <= (SELECT count(*) // {MEMORY_SHARE} FROM e)" for m in ("type_split", "triple")))
    r.add("q_emission_gap_induced", gap_induced, given(MAIN, top) + " UNION ALL ".join(f"SELECT CAST({f} AS INT) AS share, round(CAST(count(*) AS DOUBLE) * CAST(4.2 AS DOUBLE), 4) AS gap FROM e, top WHERE v < n * {f} // 42" for f in GAP_SHARES))
    graphs = {"page_nav": 0, "order_part_ids": 0, MAIN: 0, "supp_basket": 0, "word_bigram": 1}
    def real(s, d):
        return union([three_counts(canonical.checkpointed(edges_of(s, d, g)), *PAIRS[k]).select(F.lit(g).alias("graph"), "*") for g, k in graphs.items()])
    r.add("q_w5_counts", real, " UNION ALL ".join(f"SELECT * FROM ({given(g, TRIANGLES)} SELECT '{g}' AS graph, {thrice(COUNT)} FROM t)" for g in graphs))
    r.add("q_w6_emission", lambda s, d: emission_sweep(edges_of(s, d, "word_bigram"), (40, 45)), given("word_bigram") + " UNION ALL ".join(map(sweep, (40, 45))))
    def summaries(s, d, names):
        out = []
        for g in names:
            raw = canonical.checkpointed(GRAPHS[g](s, d))
            e = canonical.checkpointed(canonical.canonical_edges(raw))
            n = e.select(F.explode(F.array("u", "v")).alias("x")).agg(F.count_distinct("x").alias("nodes"))
            directed = raw.where("src <> dst").distinct().agg(F.count("*").alias("directed"))
            total = count.count_triangles(prep.ranked(e), "type_split", 8, kernel="ranked_forward").select(F.col("total").alias("triangles"))
            out.append(n.crossJoin(e.agg(F.count("*").alias("edges"))).crossJoin(directed).crossJoin(total).select(F.lit(g).alias("graph"), "nodes", "directed", "edges", "triangles", F.round(F.col("edges") / F.col("nodes"), 6).alias("density")))
        return union(out)
    def summary_sql(names):
        return " UNION ALL ".join(f"SELECT * FROM ({given(g, TRIANGLES)} SELECT '{g}' AS graph, {big('(SELECT count(DISTINCT x) FROM (SELECT unnest([u, v]) AS x FROM e))')} AS nodes, (SELECT {COUNT} FROM (SELECT DISTINCT src, dst FROM ({RAW[g]}) WHERE src <> dst)) AS directed, {COUNT} AS edges, (SELECT {COUNT} FROM t) AS triangles, round(count(*) / (SELECT count(DISTINCT x) FROM (SELECT unnest([u, v]) AS x FROM e)), 6) AS density FROM e)" for g in names)
    most = tuple(g for g in GRAPHS if g != "cust_copart")
    r.add("q_w7_summary", lambda s, d: summaries(s, d, most), summary_sql(most))
    r.add("q_w7_summary_dense", lambda s, d: summaries(s, d, ("cust_copart",)), summary_sql(("cust_copart",)))
    two = ("event_next", "order_part_ids", "word_bigram")
    def directed(s, d):
        out = []
        for g in two:
            raw = GRAPHS[g](s, d).where("src <> dst")
            out.append(raw.distinct().agg(F.count("*").alias("directed")).crossJoin(canonical.canonical_edges(raw).agg(F.count("*").alias("undirected"))).select(F.lit(g).alias("graph"), "directed", "undirected"))
        return union(out)
    def symmetrised(g):
        names = f"WITH {NAMES} " if g == "word_bigram" else ""
        return f"SELECT * FROM ({names}SELECT '{g}' AS graph, (SELECT {COUNT} FROM (SELECT DISTINCT src, dst FROM ({RAW[g]}) WHERE src <> dst)) AS directed, (SELECT {COUNT} FROM (SELECT DISTINCT least(src, dst), greatest(src, dst) FROM ({RAW[g]}) WHERE src <> dst)) AS undirected)"
    r.add("q_w8_symmetrise", directed, " UNION ALL ".join(map(symmetrised, two)))
