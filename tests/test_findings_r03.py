"""What the review of round 3 found."""

from __future__ import annotations

from pyspark.sql import functions as F

from trigraph.functions import partition
from trigraph.operators import blocks, count, dense, emit, kernels
from trigraph.queries import all_queries
from trigraph.sources.graphs import edges_of, event_slots


def test_blocks_have_every_sighting_of_the_type_split_method(spark, sf_dir):
    """They had each triangle once, so that weights, the owner rule and a partition's own subgraph had no effect: also with
    subgraphs that are cut into few or many keys, run in waves, ids of any size and uneven partitions."""
    edges = edges_of(spark, sf_dir, "part_basket").cache()
    far = edges.select(*[(F.col(c) * (1 << 40) - (1 << 50)).alias(c) for c in ("u", "v")])
    uneven = partition.Attribute(3, lambda x: F.when(x % 10 < 8, 0).otherwise(x % 2 + 1))
    for part, given, type1 in ((partition.Mod(4), edges, "pair"), (partition.Hashed(5), far, "solo"), (uneven, edges, "solo"), (partition.Mod(2), edges, "pair")):
        expected = sorted(map(tuple, kernels.kernel_counts(emit.type_split_emit(given, part, type1)).groupBy("solo", "inner", "owned").agg(F.sum("n")).collect()))
        for small in ({}, {"least": 3, "most": 1000, "wave_bytes": 1 << 20}):
            seen = blocks.split_sightings(given, part, type1, **small).groupBy("solo", "inner", "owned").agg(F.sum("n"))
            assert sorted(map(tuple, seen.collect())) == expected and expected


def test_fraction_by_blocks_uses_its_weights(spark, sf_dir, monkeypatch):
    """Each triangle was seen once and weighed 1: without the weights, those of type 1 must come out five times."""
    fraction = lambda: all_queries()["q_count_split_fraction"][0](spark, sf_dir).first()
    plain = count.count_triangles(edges_of(spark, sf_dir, "part_basket"), rho=6, kernel="compact_forward").first()
    assert plain["t1"] > 0 and tuple(fraction()) == tuple(plain)
    monkeypatch.setattr(count, "divisors", lambda method, rho: (1, 1, 1))
    assert fraction()["t1"] == 5 * plain["t1"]


def test_dense_graphs_are_counted_as_bits(spark, sf_dir, monkeypatch):
    """No row for an edge, in few and many groups of nodes and waves, odd ids and members that meet again; thin graphs by their edges."""
    slots = event_slots(spark, sf_dir.replace("sf0.001", "sf0.01"))
    edges = edges_of(spark, sf_dir.replace("sf0.001", "sf0.01"), "event_window")
    expected = count.count_triangles(edges, rho=4, kernel="compact_forward").first()
    members = dense.members_of(slots, "slot", "user_id")
    assert dense.is_dense(members) and expected["t1"] > 0
    monkeypatch.setattr(count, "partitioned_count", None)
    assert count.count_together(slots, "slot", "user_id", partition.Mod(4)).first() == expected
    monkeypatch.undo()
    monkeypatch.setattr(count, "run_bits", None)
    thin = spark.createDataFrame([(g, x) for g in range(300) for x in (g, g + 300, g + 600, None)] + [(None, 1)], "g long, x long")
    assert count.count_together(thin, "g", "x", partition.Mod(3)).first()["total"] == 300
    assert count.count_together(thin.where("g < 0"), "g", "x", partition.Mod(3)).first()["total"] == 0
    for name, low in (("WIDE", 9), ("PAIRS", 50), ("ROWS", 2), ("ROW_BYTES", 16)):
        monkeypatch.setattr(dense, name, low)
    far = members.select("g", (F.col("x") * (1 << 40) - (1 << 45)).alias("x"))
    for given, part in ((members, partition.Mod(4)), (far, partition.Hashed(4))):
        seen = dense.run_bits(given, part, wave_bytes=1 << 17, held=100).groupBy("inner").agg(F.sum("n").alias("n")).where("n > 0")
        types = {3 - (r["inner"] + 1) // 2: r["n"] for r in seen.collect()}
        right = expected if given is members else count.count_triangles(edges.select(*[(F.col(c) * (1 << 40) - (1 << 45)).alias(c) for c in ("u", "v")]), partitioner=part, kernel="compact_forward").first()
        assert types == {k: right[f"t{k}"] for k in (1, 2, 3)}


def test_solo_and_owner_by_blocks_use_their_rule(spark, sf_dir, monkeypatch):
    """Each triangle was seen once whatever the variant: without the keys of one partition, solo must find no triangle of type 1."""
    made = all_queries()
    plain = count.count_triangles(edges_of(spark, sf_dir, "part_basket"), rho=6, kernel="compact_forward").first()
    assert plain["t1"] > 0 and all(made[f"q_count_split_{v}"][0](spark, sf_dir).first() == plain for v in ("solo", "owner"))
    monkeypatch.setattr(count, "split_sightings", lambda e, part, type1: blocks.split_sightings(e, part))
    assert made["q_count_split_solo"][0](spark, sf_dir).first()["t1"] == 0
