"""The methods on the worked graph, closed forms and small random graphs against a brute force over sets."""

from __future__ import annotations

import itertools
import random
from math import comb

import numpy as np
import pytest
from pyspark.sql import functions as F

from trigraph.functions import canonical, partition, prep
from trigraph.functions.components import connected_components
from trigraph.operators import analytics, count, emit, kernels, wedge
from trigraph.plans import cost, waves
from trigraph.sources import synthetic

#: The worked graph: twelve nodes in four blocks of three.
INNER = [(1, 2), (1, 3), (2, 3), (4, 5), (4, 6), (5, 6), (7, 8), (7, 9), (10, 12), (11, 12)]
OUTER = [(3, 4), (3, 6), (3, 7), (6, 7), (6, 10), (7, 10)]
BLOCKS = partition.Block(4, 3, 1)


def brute(edges):
    near = {}
    for u, v in edges:
        near.setdefault(u, set()).add(v)
        near.setdefault(v, set()).add(u)
    return sorted({tuple(sorted((u, v, w))) for u, v in edges for w in near[u] & near[v]})


@pytest.fixture(scope="module")
def frame(spark):
    def make(pairs):
        return canonical.canonical_edges(spark.createDataFrame([(u, v) for u, v in pairs], "src long, dst long"))

    return make


@pytest.fixture(scope="module")
def worked(frame):
    return frame(INNER + OUTER).cache()


def rows(df, *columns):
    return sorted(tuple(r[c] for c in columns or df.columns) for r in df.collect())


def test_worked_graph_subgraphs(worked):
    assert prep.partition_subgraph(worked, BLOCKS, [0]).count() == 3
    assert prep.partition_subgraph(worked, BLOCKS, [0, 1]).count() == 8
    assert prep.partition_subgraph(worked, BLOCKS, [0, 1, 2]).count() == 12
    assert rows(prep.partition_subgraph(worked, BLOCKS, [1, 2, 3], outer_only=True)) == [(6, 7), (6, 10), (7, 10)]


def test_worked_graph_emission(worked):
    split = emit.type_split_emit(worked, BLOCKS).cache()
    assert split.count() == 48 and emit.triple_emit(worked, BLOCKS).count() == 42
    name = emit.unpacked(F.col("key"), 4)
    keys = lambda u, v: sorted([tuple(x for x in (r.i, r.j, r.k) if x is not None) for r in split.where((F.col("u") == u) & (F.col("v") == v)).select(name.alias("k")).select("k.*").collect()])
    assert keys(1, 2) == [(0, 1), (0, 2), (0, 3)]
    assert keys(3, 4) == [(0, 1), (0, 1, 2), (0, 1, 3)]
    loads = {tuple(x for x in (r.i, r.j, r.k) if x is not None): r["count"] for r in split.groupBy("key").count().select(name.alias("k"), "count").select("k.*", "count").collect()}
    assert loads == {(0, 1): 8, (0, 2): 6, (0, 3): 5, (1, 2): 6, (1, 3): 6, (2, 3): 5, (0, 1, 2): 4, (0, 1, 3): 3, (0, 2, 3): 2, (1, 2, 3): 3}


def test_worked_graph_counts(worked):
    for kernel in ("join", "compact_forward", "node_iterator", "adjacency"):
        assert rows(count.count_triangles(worked, "type_split", partitioner=BLOCKS, kernel=kernel)) == [(2, 1, 2, 5)]
        assert rows(count.count_triangles(worked, "triple", partitioner=BLOCKS, kernel=kernel)) == [(2, 1, 2, 5)]
    assert rows(count.count_triangles(worked, "type_split", rho=4)) == [(0, 2, 3, 5)]
    assert emit.triple_emit(worked, partition.Mod(4)).count() == 34
    assert rows(wedge.wedge_volume(worked)) == [("degree", 5), ("id", rows(wedge.wedge_volume(worked).where("orientation = 'id'"))[0][1]), ("none", 40)]


def test_worked_graph_sightings(worked):
    seen = {(r.a, r.b, r.c): r.sightings for r in count.repeat_sightings(worked, "triple", BLOCKS).collect()}
    assert seen[1, 2, 3] == 3 and seen[4, 5, 6] == 3 and seen[3, 4, 6] == 2 and seen[3, 6, 7] == 1
    seen = {(r.a, r.b, r.c): r.sightings for r in count.repeat_sightings(worked, "type_split", BLOCKS).collect()}
    assert seen == {(1, 2, 3): 3, (4, 5, 6): 3, (3, 4, 6): 1, (3, 6, 7): 1, (6, 7, 10): 1}


@pytest.mark.parametrize("name, pairs, expected", [
    ("complete", list(itertools.combinations(range(12), 2)), 220),
    ("cycle", [(k, (k + 1) % 6) for k in range(6)], 0),
    ("star", [(0, k) for k in range(1, 10)], 0),
    ("wheel", [(k, (k + 1) % 7) for k in range(7)] + [(7, k) for k in range(7)], 7),
    ("cliques", [*itertools.combinations(range(4), 2), *itertools.combinations(range(10, 15), 2)], 14),
    ("bipartite", [(a, 10 + b) for a in range(3) for b in range(4)], 0),
    ("dirty", [(1, 1), (None, 2), (2, None), (1, 2), (2, 1), (2, 3), (3, 1), (1, 3)], 1),
    ("loops", [(1, 1), (2, 2)], 0),
    ("single", [(1, 2)], 0),
    ("far", [(-5, 0), (0, 1 << 62), (1 << 62, -5)], 1),
])
def test_closed_forms(frame, name, pairs, expected):
    edges = frame(pairs)
    for method, options in (("type_split", {"rho": 3}), ("triple", {"rho": 4, "kernel": "compact_forward"}), ("wedge_join", {}), ("adjacency", {}), ("brute", {})):
        assert count.count_triangles(edges, method, **options).first()["total"] == expected, method


def test_empty_graph(spark):
    edges = spark.createDataFrame([], "u long, v long")
    for method in count.METHODS:
        assert count.count_triangles(edges, method, rho=3).first()["total"] == 0


@pytest.mark.parametrize("seed", range(2))
def test_invariance(frame, seed):
    rng = random.Random(seed)
    pairs = [(rng.randrange(30), rng.randrange(30)) for _ in range(150)]
    edges = frame(pairs).cache()
    true = brute({tuple(sorted(p)) for p in pairs if p[0] != p[1]})
    for rho, part in ((2, None), (3, partition.Hashed(3, seed)), (7, partition.Mixed(7)), (5, partition.balanced(5, edges)), (4, partition.DegreeBalanced(4, edges, 5)), (40, None)):
        p = part or partition.Mod(rho)
        assert emit.type_split_emit(edges, p).count() == edges.count() * (rho - 1)
        found = count.count_triangles(edges, "type_split", rho, p, kernel="compact_forward").first()
        assert found["total"] == len(true)
        if rho >= 3:
            assert tuple(count.count_triangles(edges, "triple", rho, p, kernel="compact_forward").first()) == tuple(found)
        for type1 in ("solo", "owner"):
            assert tuple(count.count_triangles(edges, "type_split", rho, p, kernel="compact_forward", type1=type1).first()) == tuple(found)
        assert rows(count.list_partitioned(edges, p, "compact_forward"), "a", "b", "c") == true
        if rho >= 3:
            assert rows(count.list_triangles(edges, "triple", rho, p, "compact_forward")) == true
    assert waves.count_in_waves(edges, partition.Mod(4), 3)[3] == len(true)
    assert rows(count.list_triangles(edges, "triple", 4)) == true and rows(count.list_triangles(edges, "wedge_join")) == true
    assert count.count_triangles(edges, "wedge_join", orientation="none").first()["total"] == len(true)
    assert count.count_triangles(prep.two_core(edges, 2), "brute").first()["total"] == len(true)
    assert count.count_triangles(prep.ranked(edges), "type_split", 4, kernel="ranked_forward").first()["total"] == len(true)


def test_kernels_agree():
    rng = np.random.default_rng(3)
    pairs = sorted({(int(min(a, b)), int(max(a, b))) for a, b in rng.integers(0, 40, (300, 2)) if a != b})
    u, v = np.array(pairs).T
    true = brute(pairs)
    packed = lambda u, v: kernels.ranked_forward(np.zeros(len(u), np.int64), u << 32 | v)
    for find in (*kernels.KERNELS.values(), packed):
        got = [tuple(sorted({int(x) for e in one for x in (u[e], v[e])})) for edges in find(u, v) for one in zip(*edges, strict=True)]
        assert sorted(got) == true


def test_blocks_of_keys(spark, sf_dir):
    from trigraph.sources.graphs import edges_of

    edges = edges_of(spark, sf_dir, "event_next")
    emitted = emit.type_split_emit(edges, partition.Mod(5)).cache()
    true = rows(kernels.join_triangles(emitted))
    for block in (1, 7, 50, 1000):
        assert rows(kernels.kernel_triangles(emitted, block=block)) == true
        assert kernels.kernel_counts(emitted, block=block).agg(F.sum("n")).first()[0] == len(true)


def test_memory_overflow_stops_the_query(spark, sf_dir):
    from trigraph.sources.graphs import edges_of

    edges = edges_of(spark, sf_dir, "part_basket").cache()
    most = edges.count() // 4
    counts = lambda make, rho, kernel: kernels.kernel_counts(make(edges, partition.Mod(rho)), kernel, most=most).agg(F.sum("n")).first()[0]
    for kernel in ("compact_forward", "ranked_forward"):
        assert counts(emit.type_split_emit, 5, kernel) > 0  # 6 m / 25 edges fit, 9 m / 25 don't
        with pytest.raises(Exception, match="choose more partitions"):
            counts(emit.triple_emit, 5, kernel)


def test_type_one_must_divide(spark, frame):
    edges = frame(INNER + OUTER)
    lost = emit.type_split_emit(edges, BLOCKS).where("not (u = 1 and v = 2 and key = 1)")
    seen = kernels.kernel_counts(lost)
    t1 = seen.where("inner = 3").agg(F.sum("n")).first()[0]
    assert t1 % 3 != 0


def test_one_exchange_carries_the_copies(spark, sf_dir):
    from trigraph.sources.graphs import edges_of

    count.shared_exchange(spark)
    df = kernels.join_triangles(emit.type_split_emit(edges_of(spark, sf_dir, "event_next"), partition.Mod(4)))
    plan = df._jdf.queryExecution().executedPlan().toString()
    by_key = [x for x in plan.splitlines() if "Exchange hashpartitioning(key" in x]
    assert len(by_key) == 3 and all("REPARTITION_BY_COL" in x for x in by_key)  # the same exchange thrice, no other by the joins
    df.collect()
    final = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert sum("Exchange hashpartitioning(key" in x and "Reused" not in x for x in final.splitlines()) == 1 and "ReusedExchange" in final
    assert "Python" not in plan and "Arrow" not in plan


def test_kernels_sort_within_partitions(spark, sf_dir):
    from trigraph.sources.graphs import edges_of

    edges = edges_of(spark, sf_dir, "event_next")
    for kernel, fields in (("compact_forward", 4), ("ranked_forward", 2)):
        plan = kernels.kernel_counts(emit.type_split_emit(edges, partition.Mod(4)), kernel)._jdf.queryExecution().executedPlan().toString()
        lines = [x.strip(" +-*()0123456789:") for x in plan.splitlines()]
        assert sum(x.startswith("Sort [key") and "false" in x for x in lines) == 1 and not any("rangepartitioning" in x for x in lines)
        exchange = next(x for x in lines if x.startswith("Exchange hashpartitioning") and "REPARTITION_BY_COL" in x)
        assert exchange
        assert any(x.startswith("Generate explode(") and "sequence" not in x for x in lines), lines  # the copies of an edge come from a constant array
    spans = emit.type_split_emit(edges, partition.Mod(4)).repartition(3, "key").sortWithinPartitions("key").select(F.spark_partition_id().alias("p"), F.monotonically_increasing_id().alias("at"), "key").collect()
    by = {}
    for r in sorted(spans, key=lambda r: r["at"]):
        by.setdefault(r["p"], []).append(r["key"])
    assert all(x == sorted(x) for x in by.values())


def test_filter_reaches_the_scan(spark, sf_dir):
    from trigraph.sources.tables import load

    plan = load(spark, sf_dir, "lineitem", ["l_orderkey"], "l_orderkey >= 3")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(l_orderkey,3)" in plan and "ReadSchema: struct<l_orderkey:bigint>" in plan


def test_costs():
    assert [cost.emission_gap(100, r) for r in (3, 6)] == [-100.0, 0.0]
    assert cost.predict_emission(100, 40, "type_split") == 3900
    assert round(cost.predict_emission(10**6, 45, "triple") / cost.predict_emission(10**6, 40, "type_split"), 3) == 1.617
    for rho in (3, 8, 20):
        assert comb(rho, 2) * 4 / rho**2 + comb(rho, 3) * 6 / rho**2 == pytest.approx(rho - 1)
        assert comb(rho, 3) * 9 / rho**2 == pytest.approx(cost.predict_emission(1, rho, "triple"))
    assert cost.choose_rho(10**6, 16, 1 << 20) == 10 and cost.choose_rho(0, 16, 1 << 20) == 2
    # The baseline's largest subgraphs, 9 m / q ** 2, equal 6 m / rho ** 2 at q = sqrt(1.5) rho: it emits more from rho = 4 on.
    gap = lambda rho, q: 3 * (q - 1) * (q - 2) / (2 * q) - (rho - 1)
    for rho in (3, 4, 11, 40):
        q = cost.equal_memory_rho(rho)
        assert 9 / q**2 == pytest.approx(6 / rho**2) and cost.equal_memory_gap(1, rho) == pytest.approx(gap(rho, q))
    assert cost.equal_memory_gap(1, 4) > 0 > cost.equal_memory_gap(1, 3)
    assert cost.choose_method(1000, 100, 15) == "wedge_join" and cost.choose_method(1000, 10**6, 15) == "type_split"


def test_loads_follow_the_corrected_constants(spark, sf_dir):
    from trigraph.sources.graphs import edges_of

    edges = edges_of(spark, sf_dir, "part_basket").cache()
    m = edges.count()
    assert m == 8899
    found = {r.kind: r.mean for r in emit.reducer_load(emit.type_split_emit(edges, partition.Mod(8)), 8).collect()}
    for kind, expected in cost.predicted_load(m, 8, "type_split").items():
        assert found[kind] == pytest.approx(expected, rel=0.05)
    assert count.count_triangles(edges, "type_split", 4).first()["total"] == 125_968
    bound = cost.work_bound(edges, partition.Mod(8)).first()
    assert bound["work"] <= 8 * bound["bound"]


def test_pref_attach(spark):
    edges = canonical.canonical_edges(synthetic.pref_attach(spark, 1250, 16)).cache()
    assert edges.count() == 18_771 and prep.degrees(edges).agg(F.max("deg")).first()[0] == 735
    volume = {r.orientation: r.wedges for r in wedge.wedge_volume(edges).collect()}
    assert volume["none"] == 1_168_996 and volume["degree"] == 135_406
    assert count.count_triangles(edges, "wedge_join").first()["total"] == 24_319
    assert rows(synthetic.pref_attach(spark, 50, 3)) == sorted(synthetic.slot(k, 50, 3, 42) for k in range(150))


def test_pref_attach_beyond_one_hash(spark, monkeypatch):
    monkeypatch.setattr(synthetic, "WIDE", 100)
    assert rows(synthetic.pref_attach(spark, 60, 3, 7)) == sorted(synthetic.slot(k, 60, 3, 7) for k in range(180))
    assert synthetic.levels(20_000_000) > 80


def test_analytics(frame):
    edges = frame([(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (4, 6), (6, 7)]).cache()
    assert {r.x: r.triangles for r in analytics.triangles_per_node(edges).collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 1, 7: 0}
    assert {(r.u, r.v): r.support for r in analytics.edge_support(edges).collect()}[3, 4] == 0
    assert rows(analytics.k_truss(edges, 3)) == [(1, 2), (1, 3), (2, 3), (4, 5), (4, 6), (5, 6)]
    assert len({r.component for r in analytics.triangle_components(edges).collect()}) == 4
    local = {r.x: r.clustering for r in analytics.local_clustering(edges).collect()}
    assert local[1] == 1.0 and local[7] is None and local[3] == pytest.approx(1 / 3)
    assert tuple(analytics.transitivity(edges).first()) == (2, 12, 0.5)  # degrees 2, 2, 3, 3, 2, 3, 1: twelve paths of two edges


@pytest.mark.parametrize("each", [1 << 20, 7])
def test_components(spark, monkeypatch, each):
    monkeypatch.setattr("trigraph.functions.components.EACH", each)
    path = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 101), (None, 5), (7, 7)], "u long, v long")
    found = {r.node: r.component for r in connected_components(path).collect()}
    assert all(found[k] == 0 for k in range(41)) and found[101] == 100 and len(found) == 43


def test_components_of_a_hub(spark, monkeypatch):
    from trigraph.functions import components

    monkeypatch.setattr(components, "HOT", 10)
    monkeypatch.setattr(components, "EACH", 100)
    star = spark.createDataFrame([(k, 0) for k in range(1, 2001)] + [(k, k + 1) for k in range(5000, 5050)], "u long, v long").cache()
    assert components.hot_keys(star, "v") == [0] and components.hot_keys(star, "u") == []
    found = {r.node: r.component for r in connected_components(star).collect()}
    assert all(found[k] == 0 for k in range(2001)) and all(found[k] == 5000 for k in range(5000, 5051))
    table = spark.createDataFrame([(0, "hub"), (5001, "path")], "at long, name string")
    for how, n in (("inner", 2001), ("left", 2050)):
        met = components.look_up(star, "v", table, "at", [0], how)
        assert met.count() == n and met.where("name = 'hub'").count() == 2000


def test_measuring(spark, sf_dir):
    from trigraph.plans import measure
    from trigraph.sources.graphs import edges_of

    edges = edges_of(spark, sf_dir, "event_next").cache()
    m = edges.count()
    row, moved = measure.shuffled_by(spark, lambda: count.count_triangles(prep.ranked(edges), "type_split", 5, kernel="ranked_forward").first())
    assert row["total"] == 455 and moved.rows >= 4 * m and moved.bytes > 0
    assert measure.median_of(lambda: measure.drain(edges), 2) > 0
    assert prep.input_bytes(spark, [f"{sf_dir}/events.parquet"]) > 1000


def test_bucketed_tables_join_without_an_exchange(spark, sf_dir, tmp_path):
    from trigraph.sources import tables
    from trigraph.sources.graphs import edges_of

    tables.write_bucketed(edges_of(spark, sf_dir, "event_next"), "trigraph_bucketed", 4, path=str(tmp_path / "t"))
    left, right = spark.table("trigraph_bucketed"), spark.table("trigraph_bucketed").groupBy("u").count()
    plan = left.hint("merge").join(right, "u")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE trigraph_bucketed")


def test_components_of_negative_ids(frame):
    edges = frame([(-5, -4), (-4, 2**62), (-5, 2**62), (7, 8), (8, 9), (7, 9), (9, 10)])
    found = {(r.u, r.v): r.component for r in analytics.triangle_components(edges).collect()}
    assert len(set(found.values())) == 3 and found[-5, -4] == found[-4, 2**62] == "-0000000000000000005--0000000000000000004"


def test_dictionary(spark):
    raw = spark.createDataFrame([("b", "a"), ("a", "c"), (None, "d"), ("c", "b")], "src string, dst string")
    names, pairs = canonical.build_dictionary(raw)
    assert rows(names, "name", "id") == [("a", 0), ("b", 1), ("c", 2), ("d", 3)]
    assert rows(pairs) == [(0, 2), (1, 0), (2, 1)]
    assert count.count_triangles(canonical.canonical_edges(pairs), "brute").first()["total"] == 1


def test_gap_of_induced_subgraphs_follows_the_ids(spark, sf_dir):
    from trigraph.queries import workloads
    from trigraph.sources.graphs import edges_of

    found = {r.share: r.gap for r in workloads.gap_induced(spark, sf_dir).collect()}
    ends = [r.v for r in edges_of(spark, sf_dir, workloads.MAIN).collect()]
    assert found == {f: round(4.2 * sum(v < (max(ends) + 1) * f // 42 for v in ends), 4) for f in workloads.GAP_SHARES}
    assert found[42] == round(4.2 * len(ends), 4) > 4 * found[4]
