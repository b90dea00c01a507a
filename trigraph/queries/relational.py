"""Queries on the operators around the methods: joins, aggregates, windows, sorts, sets, functions, streams' batch twins."""

from __future__ import annotations

import uuid
from math import ceil, log2

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from trigraph.functions import canonical, partition, prep
from trigraph.functions.components import checkpointed
from trigraph.operators import analytics, count, sqlapi, wedge
from trigraph.queries.oracle import COUNT, DEGREES, RAW, TRIANGLES, big, given, typed
from trigraph.sources import graphs, tables
from trigraph.sources.graphs import edges_of
from trigraph.sources.tables import load
from trigraph.streaming import incremental

MAIN = "part_basket"


def on(graph, make):
    return lambda spark, d: make(edges_of(spark, d, graph))


def table(name, make):
    return lambda spark, d: make(load(spark, d, name))


def scratch(spark) -> str:
    context = spark.sparkContext
    checkpointed(spark.range(1))
    return f"{context.getCheckpointDir()}/{uuid.uuid4()}"


#: Letters whose upper case is one letter by Unicode's simple mapping, but several by the full one, and that letter.
SHARP = "ß" + "".join(map(chr, [*range(0x1F80, 0x1F88), *range(0x1F90, 0x1F98), *range(0x1FA0, 0x1FA8), 0x1FB3, 0x1FC3, 0x1FF3]))
SHARP_UPPER = "ẞ" + "".join(map(chr, [*range(0x1F88, 0x1F90), *range(0x1F98, 0x1FA0), *range(0x1FA8, 0x1FB0), 0x1FBC, 0x1FCC, 0x1FFC]))


def simple_upper(text):
    """Upper case letter by letter, so that a text keeps its length: SQL's upper(); Spark's makes SS of a sharp s."""
    letter = lambda c: F.when(F.char_length(F.upper(c)) == 1, F.upper(c)).otherwise(F.translate(c, SHARP, SHARP_UPPER))
    return F.when(text == "", text).otherwise(F.array_join(F.transform(F.split(text, ""), letter), ""))


def about(e, deviation=0.02):
    """nodes, their ends, and whether estimated degrees are near: on average, and each one.

    The sketches keep small degrees as lists of hashes; a register sketch from the start would be off by a whole
    neighbour where two of a few share a register."""
    size = ceil(2 * log2(1.04 / deviation))
    sizes = e.groupBy("u").agg(F.hll_sketch_estimate(F.hll_sketch_agg("v", F.lit(size))).alias("about"), F.count("*").alias("exact"))
    off = F.abs(F.col("about") - F.col("exact")) / F.col("exact")
    return sizes.agg(F.count("*").alias("nodes"), F.sum("exact").alias("ends"), (F.avg(off) <= deviation).alias("mean_within"), (F.max(off) <= 5 * deviation).alias("all_within"))


def halves(spark, d):
    """The edges of the orders before and from the start of 1999."""
    orders = load(spark, d, "orders", ["o_orderkey", "o_orderdate"])
    lines = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"]).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    cut = F.lit("1999-01-01").cast("timestamp_ntz")
    return [canonical.canonical_edges(graphs.together(lines.where(w), "l_orderkey", "l_partkey")) for w in (F.col("o_orderdate") < cut, F.col("o_orderdate") >= cut)]


def half_sql() -> str:
    one = "{n} AS MATERIALIZED (SELECT DISTINCT a.l_partkey AS u, b.l_partkey AS v FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey JOIN orders ON a.l_orderkey = o_orderkey WHERE o_orderdate {op} TIMESTAMP '1999-01-01')"
    return "WITH " + one.format(n="x", op="<") + ", " + one.format(n="y", op=">=") + " "


def register(r) -> None:
    _joins(r)
    _aggregates(r)
    _windows(r)
    _sorts_and_sets(r)
    _functions(r)
    _surface(r)
    _streams(r)


def _joins(r) -> None:
    low = "o AS MATERIALIZED (SELECT CASE WHEN a.deg > b.deg THEN v ELSE u END AS lo, CASE WHEN a.deg > b.deg THEN u ELSE v END AS hi FROM e JOIN d a ON a.x = u JOIN d b ON b.x = v)"
    closed = given("order_part_ids", TRIANGLES) + f"SELECT {COUNT} AS total FROM t"
    for hint in ("merge", "shuffle_hash", "broadcast"):
        def closing(e, hint=hint):
            e = checkpointed(e)
            if hint == "broadcast" and e.count() > prep.FEW_NODES:  # a larger table is no candidate for a broadcast
                hint = "merge"
            w = wedge.wedges(prep.orient(e))
            return w.join(e.select(F.col("u").alias("a"), F.col("v").alias("b")).hint(hint), ["a", "b"]).agg(F.count("*").alias("total"))
        r.add(f"q_join_{hint}", on("order_part_ids", closing), closed)
    r.add("q_join_theta", lambda s, d: load(s, d, "nation").join(load(s, d, "region"), F.col("n_regionkey") < F.col("r_regionkey")).select("n_name", "r_name"), "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
    r.add("q_semi_induced", lambda s, d: prep.induced_subgraph(edges_of(s, d, MAIN), load(s, d, "part", ["p_partkey"], "p_size < 10")), given(MAIN) + "SELECT u, v FROM e WHERE u IN (SELECT p_partkey FROM part WHERE p_size < 10) AND v IN (SELECT p_partkey FROM part WHERE p_size < 10)")
    r.add("q_anti_open_wedges", on("order_part_ids", lambda e: wedge.wedges(prep.orient(e)).join(e.select(F.col("u").alias("a"), F.col("v").alias("b")), ["a", "b"], "left_anti").agg(F.count("*").alias("open"))), given("order_part_ids", DEGREES, low) + f"SELECT {COUNT} AS open FROM o x JOIN o y ON x.lo = y.lo AND x.hi < y.hi WHERE NOT EXISTS (SELECT 1 FROM e WHERE u = x.hi AND v = y.hi)")
    r.add("q_anti_isolated", lambda s, d: load(s, d, "documents", ["doc_id"]).join(edges_of(s, d, "doc_line").select(F.explode(F.array("u", "v")).alias("doc_id")), "doc_id", "left_anti"), given("doc_line") + "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT unnest([u, v]) FROM e)")
    r.add("q_outer_zero_fill", lambda s, d: load(s, d, "customer", ["c_custkey"]).join(load(s, d, "orders", ["o_custkey"]).groupBy("o_custkey").agg(F.count("*").alias("n")), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("orders")), f"SELECT c_custkey, {big('count(o_custkey)')} AS orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
    def diff(s, d):
        x, y = halves(s, d)
        both = x.withColumn("old", F.lit(1)).join(y.withColumn("new", F.lit(1)), ["u", "v"], "full")
        return both.groupBy(F.when(F.col("new").isNull(), "lost").when(F.col("old").isNull(), "gained").otherwise("kept").alias("change")).agg(F.count("*").alias("edges"))
    r.add("q_full_graph_diff", diff, half_sql() + f"SELECT CASE WHEN y.u IS NULL THEN 'lost' WHEN x.u IS NULL THEN 'gained' ELSE 'kept' END AS change, {COUNT} AS edges FROM x FULL JOIN y ON x.u = y.u AND x.v = y.v GROUP BY ALL")
    r.add("q_interval_pairs", lambda s, d: sqlapi.interval_pairs(load(s, d, "events"), 600), "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND (epoch_us(a.ts), a.event_id) < (epoch_us(b.ts), b.event_id) AND epoch_us(b.ts) - epoch_us(a.ts) <= 600000000")
    r.add("q_asof_last_error", lambda s, d: sqlapi.last_before(load(s, d, "events"), "error", "purchase"), "SELECT p.event_id, (SELECT max(x.ts) FROM events x WHERE x.user_id = p.user_id AND x.event_type = 'error' AND x.ts < p.ts) AS last_ts FROM events p WHERE p.event_type = 'purchase'")
    def lateral(s, d):
        e = checkpointed(edges_of(s, d, "supp_basket"))
        deg = prep.degrees(e)
        both = e.select("u", "v").union(e.select("v", "u")).toDF("x", "y").join(deg.select(F.col("x").alias("y"), "deg"), "y")
        return both.withColumn("place", F.row_number().over(W.partitionBy("x").orderBy(F.desc("deg"), "y"))).where("place <= 3").select("x", "y", "place")
    r.add("q_lateral_top_neighbours", lateral, given("supp_basket", DEGREES) + "SELECT x, y, CAST(place AS INT) AS place FROM (SELECT b.x, b.y, row_number() OVER (PARTITION BY b.x ORDER BY d.deg DESC, b.y) AS place FROM (SELECT u AS x, v AS y FROM e UNION ALL SELECT v, u FROM e) b JOIN d ON d.x = b.y) WHERE place <= 3")
    r.add("q_edges_same_brand", lambda s, d: sqlapi.edges_where(edges_of(s, d, MAIN), load(s, d, "part"), "p_partkey", "p_brand"), given(MAIN) + "SELECT u, v FROM e JOIN part a ON a.p_partkey = u JOIN part b ON b.p_partkey = v WHERE a.p_brand = b.p_brand")
    r.add("q_edges_quality_docs", lambda s, d: prep.induced_subgraph(edges_of(s, d, "doc_line"), load(s, d, "labels", ["doc_id"], "quality = 1")), given("doc_line") + "SELECT u, v FROM e WHERE u IN (SELECT doc_id FROM labels WHERE quality = 1) AND v IN (SELECT doc_id FROM labels WHERE quality = 1)")


def _aggregates(r) -> None:
    r.add("q_degree_stats", on(MAIN, lambda e: prep.degrees(e).agg(F.count("*").alias("nodes"), F.sum("deg").alias("total"), F.min("deg").alias("least"), F.max("deg").alias("most"), F.round(F.avg("deg"), 6).alias("mean"))), given(MAIN, DEGREES) + f"SELECT {COUNT} AS nodes, {big('sum(deg)')} AS total, min(deg) AS least, max(deg) AS most, round(avg(deg), 6) AS mean FROM d")
    r.add("q_distinct_nodes", on("word_bigram", lambda e: e.select(F.explode(F.array("u", "v")).alias("x")).distinct().agg(F.count("*").alias("nodes"))), given("word_bigram") + f"SELECT {big('count(DISTINCT x)')} AS nodes FROM (SELECT unnest([u, v]) AS x FROM e)")
    r.add("q_approx_degree", on(MAIN, about), given(MAIN) + f"SELECT {big('count(DISTINCT u)')} AS nodes, {big('count(DISTINCT (u, v))')} AS ends, true AS mean_within, true AS all_within FROM e")
    r.add("q_cube_type_kind", on(MAIN, lambda e: partition.Mod(4).parts(e).cube(F.col("pu").alias("p"), (F.col("pu") == F.col("pv")).alias("within")).agg(F.count("*").alias("edges"))), given(MAIN) + f"SELECT CAST(p AS INT) AS p, within, {COUNT} AS edges FROM (SELECT u % 4 AS p, u % 4 = v % 4 AS within FROM e) GROUP BY CUBE (p, within)")
    r.add("q_rollup_region_nation", lambda s, d: load(s, d, "customer").join(load(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("customers")), f"SELECT r_name, n_name, {COUNT} AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
    def sets(s, d):
        load(s, d, "part").createOrReplaceTempView("trigraph_part")
        return s.sql("SELECT p_brand, p_size, count(*) AS parts FROM trigraph_part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
    r.add("q_grouping_sets_parts", sets, f"SELECT p_brand, p_size, {COUNT} AS parts FROM part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
    r.add("q_degree_percentiles", on(MAIN, lambda e: prep.degrees(e).agg(*[F.round(F.percentile("deg", x), 6).alias(f"p{int(x * 100)}") for x in (0.25, 0.5, 0.9)], F.round(F.stddev_samp("deg"), 6).alias("deviation"))), given(MAIN, DEGREES) + "SELECT round(quantile_cont(deg, 0.25), 6) AS p25, round(quantile_cont(deg, 0.5), 6) AS p50, round(quantile_cont(deg, 0.9), 6) AS p90, round(stddev_samp(deg), 6) AS deviation FROM d")
    r.add("q_degree_histogram", on("word_bigram", lambda e: prep.degrees(e).groupBy("deg").agg(F.count("*").alias("nodes"))), given("word_bigram", DEGREES) + f"SELECT deg, {COUNT} AS nodes FROM d GROUP BY deg")
    r.add("q_having_hubs", on("word_bigram", lambda e: prep.degrees(e).where("deg > 1000")), given("word_bigram", DEGREES) + "SELECT x, deg FROM d WHERE deg > 1000")
    r.add("q_pivot_types", on("event_next", lambda e: count.list_partitioned(e, partition.Mod(3)).groupBy(F.pmod("a", F.lit(3)).alias("p")).pivot("ttype", [1, 2, 3]).count().select("p", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"t{k}") for k in (1, 2, 3)])), given("event_next", TRIANGLES, typed(3)) + f"SELECT a % 3 AS p, {big('count(*) FILTER (ttype = 1)')} AS t1, {big('count(*) FILTER (ttype = 2)')} AS t2, {big('count(*) FILTER (ttype = 3)')} AS t3 FROM tt GROUP BY p")
    r.add("q_wedge_total_decimal", on("word_bigram", lambda e: prep.degrees(e).agg(F.sum(F.col("deg").cast("decimal(19,0)") * (F.col("deg").cast("decimal(19,0)") - 1) / 2).cast("decimal(38,0)").cast("string").alias("wedges"))), given("word_bigram", DEGREES) + "SELECT CAST(CAST(sum(deg * (deg - 1) // 2) AS DECIMAL(38,0)) AS VARCHAR) AS wedges FROM d")
    r.add("q_best_neighbour", lambda s, d: (lambda e: e.select("u", "v").union(e.select("v", "u")).toDF("x", "y").join(prep.degrees(e).select(F.col("x").alias("y"), "deg"), "y").groupBy("x").agg(F.max_by(F.struct("y"), F.struct("deg", -F.col("y")))["y"].alias("best")))(edges_of(s, d, MAIN)), given(MAIN, DEGREES) + "SELECT b.x, arg_max(b.y, (d.deg, -b.y)) AS best FROM (SELECT u AS x, v AS y FROM e UNION ALL SELECT v, u FROM e) b JOIN d ON d.x = b.y GROUP BY b.x")


def _windows(r) -> None:
    def ranked(s, d):
        n = load(s, d, "supplier", ["s_suppkey", "s_nationkey"]).join(prep.degrees(edges_of(s, d, "supp_basket")), F.col("s_suppkey") == F.col("x"))
        w = W.partitionBy("s_nationkey").orderBy(F.desc("deg"), "s_suppkey")
        return n.select("s_nationkey", "s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(W.partitionBy("s_nationkey").orderBy(F.desc("deg"))).alias("rk"), F.dense_rank().over(W.partitionBy("s_nationkey").orderBy(F.desc("deg"))).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(w).alias("nt"))
    r.add("q_rank_degree", ranked, given("supp_basket", DEGREES) + "SELECT s_nationkey, s_suppkey, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER v AS INT) AS rk, CAST(dense_rank() OVER v AS INT) AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, CAST(ntile(4) OVER w AS INT) AS nt FROM supplier JOIN d ON x = s_suppkey WINDOW w AS (PARTITION BY s_nationkey ORDER BY deg DESC, s_suppkey), v AS (PARTITION BY s_nationkey ORDER BY deg DESC)")
    r.add("q_event_next", lambda s, d: graphs.event_next(s, d), RAW["event_next"])
    def user():
        return W.partitionBy("user_id").orderBy("ts", "event_id")

    def gap():
        micros = F.unix_micros(F.col("ts").cast("timestamp"))
        return micros - F.lag(micros).over(user())

    r.add("q_event_gap", table("events", lambda e: e.select("event_id", gap().alias("gap_us"), F.first_value("event_type").over(user()).alias("first_type"), F.nth_value("event_type", 2).over(user().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second_type"))), "SELECT event_id, epoch_us(ts) - lag(epoch_us(ts)) OVER w AS gap_us, first_value(event_type) OVER w AS first_type, nth_value(event_type, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
    def running(s, d):
        lines = load(s, d, "lineitem", ["l_orderkey", "l_partkey"]).join(load(s, d, "orders", ["o_orderkey", "o_orderdate"]), F.col("l_orderkey") == F.col("o_orderkey"))
        raw = lines.alias("a").join(lines.alias("b"), (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_partkey") < F.col("b.l_partkey")))
        first = raw.groupBy(F.col("a.l_partkey").alias("u"), F.col("b.l_partkey").alias("v")).agg(F.min("a.o_orderdate").alias("at"))
        months = first.groupBy(F.date_format("at", "yyyy").alias("year"), F.date_format("at", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))
        return months.select("month", F.sum("n").over(W.partitionBy("year").orderBy("month").rowsBetween(W.unboundedPreceding, 0)).alias("edges"))
    r.add("q_running_edges", running, f"SELECT month, {big('sum(n) OVER (PARTITION BY year ORDER BY month ROWS UNBOUNDED PRECEDING)')} AS edges FROM (SELECT strftime(met, '%Y') AS year, strftime(met, '%Y-%m') AS month, count(*) AS n FROM (SELECT a.l_partkey, b.l_partkey AS v, min(o_orderdate) AS met FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey JOIN orders ON a.l_orderkey = o_orderkey GROUP BY ALL) GROUP BY ALL)")
    r.add("q_moving_value", table("events", lambda e: e.select("event_id", F.round(F.avg("value").over(user().rowsBetween(-4, 0)), 4).alias("mean5"))), "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 4) AS mean5 FROM events")
    r.add("q_range_frame", lambda s, d: prep.degrees(edges_of(s, d, MAIN)).select("x", F.count("*").over(W.partitionBy(F.pmod("x", F.lit(8))).orderBy("deg").rangeBetween(-5, 5)).alias("near")), given(MAIN, DEGREES) + f"SELECT x, {big('count(*) OVER (PARTITION BY x % 8 ORDER BY deg RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING)')} AS near FROM d")
    node = "nt AS (SELECT x, count(*) AS n FROM (SELECT unnest([a, b, c]) AS x FROM t) GROUP BY x)"
    r.add("q_share_of_triangles", lambda s, d: analytics.triangles_per_node(edges_of(s, d, MAIN)).join(load(s, d, "part", ["p_partkey", "p_brand"]), F.col("x") == F.col("p_partkey")).select("x", F.round(F.col("triangles") / F.sum("triangles").over(W.partitionBy("p_brand")), 9).alias("share")), given(MAIN, TRIANGLES, DEGREES, node) + "SELECT d.x, round(coalesce(n, 0) / sum(coalesce(n, 0)) OVER (PARTITION BY p_brand), 9) AS share FROM d LEFT JOIN nt USING (x) JOIN part ON p_partkey = d.x")
    def brand(s, d):
        c = analytics.local_clustering(edges_of(s, d, MAIN)).join(load(s, d, "part", ["p_partkey", "p_brand"]), F.col("x") == F.col("p_partkey"))
        return c.withColumn("place", F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("clustering"), "x"))).where("place <= 3").select("p_brand", "x", "place")
    r.add("q_topk_per_brand", brand, given(MAIN, TRIANGLES, DEGREES, node) + "SELECT p_brand, x, CAST(place AS INT) AS place FROM (SELECT p_brand, d.x, row_number() OVER (PARTITION BY p_brand ORDER BY round(2.0 * coalesce(n, 0) / nullif(deg * (deg - 1), 0), 9) DESC NULLS LAST, d.x) AS place FROM d LEFT JOIN nt USING (x) JOIN part ON p_partkey = d.x) WHERE place <= 3")


def _sorts_and_sets(r) -> None:
    r.add("q_sorted_edges", on("page_nav", lambda e: e.orderBy("u", "v")), given("page_nav") + "SELECT u, v FROM e ORDER BY u, v")
    r.add("q_topk_triangle_nodes", on(MAIN, lambda e: analytics.triangles_per_node(e).orderBy(F.desc("triangles"), "x").limit(20)), given(MAIN, TRIANGLES) + f"SELECT x, {COUNT} AS triangles FROM (SELECT unnest([a, b, c]) AS x FROM t) GROUP BY x ORDER BY triangles DESC, x LIMIT 20")
    r.add("q_page_of_edges", on(MAIN, lambda e: e.orderBy("u", "v").offset(50).limit(50)), given(MAIN) + "SELECT u, v FROM e ORDER BY u, v LIMIT 50 OFFSET 50")
    sql = half_sql()
    for name, spark, op in (("union_graphs", lambda x, y: x.unionByName(y).distinct(), "UNION"), ("union_all_edges", lambda x, y: x.unionByName(y), "UNION ALL"), ("intersect_graphs", lambda x, y: x.intersect(y), "INTERSECT"), ("intersect_all_edges", lambda x, y: x.union(y).intersectAll(x.union(x)), None), ("except_graphs", lambda x, y: x.subtract(y), "EXCEPT"), ("except_all_edges", lambda x, y: x.union(y).exceptAll(x), None)):
        body = {"intersect_all_edges": "(SELECT * FROM x UNION ALL SELECT * FROM y) INTERSECT ALL (SELECT * FROM x UNION ALL SELECT * FROM x)", "except_all_edges": "(SELECT * FROM x UNION ALL SELECT * FROM y) EXCEPT ALL SELECT * FROM x"}.get(name, f"SELECT * FROM x {op} SELECT * FROM y")
        r.add(f"q_{name}", lambda s, d, f=spark: f(*halves(s, d)).groupBy(F.pmod("u", F.lit(10)).alias("p")).agg(F.count("*").alias("edges"), F.sum("v").alias("sum_v")), sql + f"SELECT u % 10 AS p, {COUNT} AS edges, {big('sum(v)')} AS sum_v FROM ({body}) GROUP BY p")
    def lost(s, d):
        x, y = (checkpointed(h) for h in halves(s, d))
        return count.list_triangles(x, "wedge_join").join(count.list_triangles(y, "wedge_join"), ["a", "b", "c"], "left_anti").agg(F.count("*").alias("lost"))
    tri = "t{n} AS MATERIALIZED (SELECT e1.u AS a, e1.v AS b, e2.v AS c FROM {n} e1 JOIN {n} e2 ON e1.v = e2.u JOIN {n} e3 ON e3.u = e1.u AND e3.v = e2.v)"
    r.add("q_triangle_diff", lost, sql.rstrip() + ", " + tri.format(n="x") + ", " + tri.format(n="y") + f" SELECT {COUNT} AS lost FROM (SELECT * FROM tx EXCEPT SELECT * FROM ty)")
    r.add("q_edges_1998", lambda s, d: canonical.canonical_edges(graphs.together(load(s, d, "lineitem", ["l_orderkey", "l_partkey"], "l_shipdate >= timestamp_ntz'1998-01-01' AND l_shipdate < timestamp_ntz'1999-01-01'"), "l_orderkey", "l_partkey")), "SELECT DISTINCT a.l_partkey AS u, b.l_partkey AS v FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey WHERE year(a.l_shipdate) = 1998 AND year(b.l_shipdate) = 1998")
    for kind in ("parquet", "orc", "json", "csv"):
        def trip(s, d, kind=kind):
            path, e = scratch(s), edges_of(s, d, "page_nav")
            tables.write_edges(e, path, kind)
            back = tables.read_edge_list(s, path).toDF("u", "v") if kind == "csv" else s.read.format(kind).load(path)
            return back.select("u", "v")
        r.add(f"q_{kind}_roundtrip", trip, given("page_nav") + "SELECT u, v FROM e")
    def cells(s, d):
        from trigraph.plans import waves

        path = scratch(s)
        waves.write_cells(edges_of(s, d, MAIN), partition.Mod(5), path)
        return waves.read_cells(s, path, (0, 1, 3), outer_only=True)
    def bucketed(s, d):
        e = edges_of(s, d, MAIN)
        table = f"trigraph_edges_{uuid.uuid4().hex}"
        tables.write_bucketed(e, table, 8, ("u",), path=scratch(s))
        left, right = s.table(table), s.table(table).groupBy("u").agg(F.count("*").alias("ahead"))
        return left.join(right, "u").select("u", "v", "ahead")
    r.add("q_bucketed_join", bucketed, given(MAIN) + f"SELECT u, v, {big('count(*) OVER (PARTITION BY u)')} AS ahead FROM e")
    r.add("q_partitioned_roundtrip", cells, given(MAIN) + "SELECT u, v FROM e WHERE u % 5 IN (0, 1, 3) AND v % 5 IN (0, 1, 3) AND u % 5 <> v % 5")


def _functions(r) -> None:
    r.add("q_project_line_revenue", table("lineitem", lambda t: t.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))), "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS revenue FROM lineitem")
    r.add("q_filter_predicates", table("part", lambda t: t.where("p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#22', 'Brand#13') OR p_name LIKE '%a%' AND NOT p_brand <=> 'Brand#12'").select("p_partkey")), "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#22', 'Brand#13') OR p_name LIKE '%a%' AND p_brand IS DISTINCT FROM 'Brand#12'")
    r.add("q_case_edge_kind", on("page_nav", lambda e: e.select("u", "v", F.when(F.pmod("u", F.lit(4)) == F.pmod("v", F.lit(4)), "inner").otherwise("outer").alias("kind"))), given("page_nav") + "SELECT u, v, CASE WHEN u % 4 = v % 4 THEN 'inner' ELSE 'outer' END AS kind FROM e")
    r.add("q_benchmark_words", table("benchmark", lambda t: t.select("item_id", simple_upper(F.substring("text", 1, 5)).alias("head"), F.length("text").cast("long").alias("n"), F.size(F.split(F.trim("text"), " ")).cast("long").alias("words"))), "SELECT item_id, upper(substring(text, 1, 5)) AS head, length(text) AS n, CAST(len(string_split(trim(text), ' ')) AS BIGINT) AS words FROM benchmark")
    r.add("q_part_tokens", table("part", lambda t: t.select(F.explode(F.split(F.lower("p_name"), " ")).alias("token")).groupBy("token").agg(F.count("*").alias("n"))), f"SELECT token, {COUNT} AS n FROM (SELECT unnest(string_split(lower(p_name), ' ')) AS token FROM part) GROUP BY token")
    r.add("q_href_extract", table("pages", lambda t: t.select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"))), "SELECT page_id, CAST(len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS BIGINT) AS links FROM pages")
    r.add("q_url_host", table("pages", lambda t: t.groupBy(F.regexp_extract("url", "://([^/]+)", 1).alias("host")).agg(F.count("*").alias("pages"))), f"SELECT regexp_extract(url, '://([^/]+)', 1) AS host, {COUNT} AS pages FROM pages GROUP BY host")
    from trigraph.queries.oracle import WORDS
    r.add("q_word_pairs", lambda s, d: graphs.word_pairs(s, d).agg(F.count("*").alias("pairs"), F.count_distinct("src", "dst").alias("kinds")), f"SELECT {COUNT} AS pairs, {big('count(DISTINCT (src, dst))')} AS kinds FROM ({WORDS})")
    r.add("q_edges_by_month", lambda s, d: load(s, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("orders")), f"SELECT strftime(o_orderdate, '%Y-%m') AS month, {COUNT} AS orders FROM orders GROUP BY month")
    r.add("q_ship_delay", lambda s, d: load(s, d, "lineitem").join(load(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days")).agg(F.count("*").alias("lines")), f"SELECT CAST(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS BIGINT) AS days, {COUNT} AS lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY days")
    r.add("q_dot_product", table("embeddings", lambda t: t.select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, x: s + x), 4).alias("norm2"))), "SELECT vec_id, round(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])), 4) AS norm2 FROM embeddings")
    def as_map(e):
        t = count.count_triangles(e, rho=4, kernel="compact_forward")
        m = F.map_from_entries(F.array(*[F.struct(F.lit(f"t{k}").alias("key"), F.col(f"t{k}").alias("value")) for k in (1, 2, 3)]))
        return t.select(F.concat_ws(",", F.transform(F.array_sort(F.map_entries(m)), lambda x: F.concat_ws("=", x["key"], x["value"].cast("string")))).alias("types"))
    r.add("q_type_map", on("event_next", as_map), given("event_next", TRIANGLES, typed(4)) + "SELECT 't1=' || count(*) FILTER (ttype = 1) || ',t2=' || count(*) FILTER (ttype = 2) || ',t3=' || count(*) FILTER (ttype = 3) AS types FROM tt")
    r.add("q_event_props", table("events", lambda t: t.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("events"), F.round(F.avg("value"), 4).alias("mean"))), f"SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, {COUNT} AS events, round(avg(value), 4) AS mean FROM events GROUP BY k")
    r.add("q_turn_pairs", table("conversations", lambda t: t.select("role", F.lead("role").over(W.partitionBy("conv_id").orderBy("turn")).alias("next_role")).groupBy("role", "next_role").agg(F.count("*").alias("n"))), f"SELECT role, next_role, {COUNT} AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations) GROUP BY ALL")
    bits = lambda e: e.select("u", "v", F.col("u").bitwiseXOR(F.col("v")).alias("x"), F.col("u").bitwiseAND(F.col("v")).alias("both"), F.shiftleft("u", 3).alias("left"), F.shiftright("v", 2).alias("right"), F.bit_count("v").alias("ones"), F.substring(F.sha2(F.concat_ws("-", "u", "v"), 256), 1, 16).alias("digest"), F.md5(F.col("u").cast("string")).alias("md5"))
    r.add("q_hash_bits", on("page_nav", bits), given("page_nav") + "SELECT u, v, xor(u, v) AS x, u & v AS both, u << 3 AS left, v >> 2 AS right, CAST(bit_count(v) AS INT) AS ones, substring(sha256(u || '-' || v), 1, 16) AS digest, md5(CAST(u AS VARCHAR)) AS md5 FROM e")
    r.add("q_exact_weights", on("event_next", lambda e: count.type_counts(e, "type_split", partition.Mod(5)).agg((F.sum(F.when(F.col("ttype") == 1, F.col("seen")).otherwise(F.col("seen") * 4)).cast("decimal(38,0)")).cast("string").alias("quarters"))), given("event_next", TRIANGLES) + "SELECT CAST(count(*) * 4 AS VARCHAR) AS quarters FROM t")


def _surface(r) -> None:
    by_type = given("event_next", TRIANGLES, typed(4)) + f"SELECT CAST(ttype AS INT) AS ttype, {COUNT} AS triangles FROM tt GROUP BY ttype"
    def plain_udf_type(s, d):
        sqlapi.register_functions(s)
        t = count.list_triangles(edges_of(s, d, "event_next"), "wedge_join")
        return t.groupBy(sqlapi.triangle_type(*[F.pmod(x, F.lit(4)) for x in ("a", "b", "c")]).alias("ttype")).agg(F.count("*").alias("triangles"))
    r.add("q_type_expression", plain_udf_type, by_type)
    r.add("q_udf_type", lambda s, d: _typed_udf(s, d), by_type)
    def sql_functions(s, d):
        sqlapi.register_functions(s)
        edges_of(s, d, "event_next").createOrReplaceTempView("trigraph_edges")
        return s.sql("SELECT node_partition(edge_lo(v, u), 4) AS p, node_partition(edge_hi(v, u), 4) AS q, count(*) AS edges FROM trigraph_edges GROUP BY ALL")
    r.add("q_sql_functions", sql_functions, given("event_next") + f"SELECT u % 4 AS p, v % 4 AS q, {COUNT} AS edges FROM e GROUP BY ALL")
    r.add("q_sql_count", lambda s, d: sqlapi.sql_count(s, d), given("event_next", TRIANGLES) + f"SELECT {COUNT} AS total FROM t")
    def views(s, d):
        tables.register_views(s, d)
        return s.sql("SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
    r.add("q_sql_views", views, f"SELECT n_name, {COUNT} AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
    r.add("q_cogroup_close", on("event_next", sqlapi.closed_by_cogroup), given("event_next", TRIANGLES) + "SELECT a, b, c FROM t")
    r.add("q_udaf_kernel", on("event_next", lambda e: sqlapi.udaf_counts(e, partition.Mod(4)).agg(F.sum("seen").alias("seen"))), given("event_next", TRIANGLES, typed(4)) + f"SELECT {big('sum(CASE ttype WHEN 1 THEN 3 ELSE 1 END)')} AS seen FROM tt")
    def udtf(s, d):
        sqlapi.register_functions(s)
        partition.Mod(4).parts(edges_of(s, d, "event_next")).createOrReplaceTempView("trigraph_parts")
        return s.sql("SELECT k.kind, k.i, k.j, k.k, count(*) AS edges FROM trigraph_parts, LATERAL emit_keys(pu, pv, 4) k GROUP BY ALL")
    from trigraph.queries.graph import _keys
    r.add("q_udtf_emit", udtf, given("event_next") + _keys())


def _typed_udf(s, d):
    t = count.list_triangles(edges_of(s, d, "event_next"), "wedge_join")
    kind = sqlapi.triangle_type_udf()(*[F.pmod(x, F.lit(4)) for x in ("a", "b", "c")])
    return t.groupBy(kind.alias("ttype")).agg(F.count("*").alias("triangles"))


def _streams(r) -> None:
    stamp = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias("start")
    def zoned(s, d):
        return load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    r.add("q_event_window_edges", lambda s, d: incremental.window_pairs(zoned(s, d)).select(stamp("start"), "event_type", "src", "dst"), "SELECT strftime(make_timestamp(a.w * 600000000), '%Y-%m-%d %H:%M:%S') AS start, a.event_type, a.user_id AS src, b.user_id AS dst FROM (SELECT DISTINCT user_id, event_type, epoch_us(ts) // 600000000 AS w FROM events) a JOIN (SELECT DISTINCT user_id, event_type, epoch_us(ts) // 600000000 AS w FROM events) b ON a.event_type = b.event_type AND a.w = b.w AND a.user_id < b.user_id")
    r.add("q_event_sliding", lambda s, d: incremental.window_members(zoned(s, d), "20 minutes", "10 minutes").select(stamp("start"), "event_type", F.size("users").cast("long").alias("users")), f"SELECT strftime(make_timestamp((epoch_us(ts) // 600000000 - k) * 600000000), '%Y-%m-%d %H:%M:%S') AS start, event_type, {big('count(DISTINCT user_id)')} AS users FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
    r.add("q_event_sessions", lambda s, d: incremental.sessions(zoned(s, d)).select("user_id", stamp("start"), "events"), f"SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, {COUNT} AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, n")
    r.add("q_stream_join_twin", lambda s, d: sqlapi.followed_by(zoned(s, d), "click", "purchase", 300), "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 300000000")
    def grown(s, d):
        path = scratch(s)
        sink = incremental.GrowingCount(s, path)
        raw = edges_of(s, d, "event_next").toDF("src", "dst")
        for k in range(3):
            sink(raw.where(F.pmod(F.col("src") + F.col("dst"), F.lit(3)) == k), k)
        return s.read.parquet(f"{path}/counts").agg(F.sum("triangles").alias("total"))
    r.add("q_incremental_count", grown, given("event_next", TRIANGLES) + f"SELECT {COUNT} AS total FROM t")
