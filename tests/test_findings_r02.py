"""What the review of round 2 found."""

from __future__ import annotations

import time
from collections.abc import Iterator

import duckdb
import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from trigraph.functions import partition
from trigraph.functions.components import checkpointed
from trigraph.operators import analytics, blocks, count, wedge, words
from trigraph.queries import all_queries, relational
from trigraph.sources.graphs import edges_of


def test_small_degrees_are_estimated_within_bounds(spark):
    """Of five neighbours two may share one of 4096 registers, which was a fifth too few."""
    pairs = spark.range(20_000).select(F.floor(F.col("id") / 5).alias("u"), (F.col("id") * 7919 + 100_000).alias("v")).cache()
    plain = pairs.groupBy("u").agg(F.approx_count_distinct("v", 0.02).alias("n"))
    assert plain.where("n <> 5").count()
    assert relational.about(pairs).first().asDict() == {"nodes": 4000, "ends": 20_000, "mean_within": True, "all_within": True}


def test_upper_case_is_that_of_sql(spark):
    """Latin letters and all that the full mapping makes several of; ß became SS, where SQL has one letter."""
    texts = ["", "Straße", "ŉﬁ", "a\U00010428b"] + [chr(k) + "x" for k in range(1, 0xD800) if k < 0x180 or len(chr(k).upper()) > 1]
    ours = [r[0] for r in spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "k int, t string").orderBy("k").select(relational.simple_upper(F.col("t"))).collect()]
    theirs = [r[0] for r in duckdb.connect().execute("SELECT upper(t) FROM (SELECT unnest(?) AS t)", [texts]).fetchall()]
    assert [x for x in zip(texts, ours, theirs, strict=True) if x[1] != x[2]] == []
    assert spark.range(1).select(relational.simple_upper(F.lit(None).cast("string"))).first()[0] is None


def test_checkpoints_leave_no_shuffles(spark, tmp_path):
    """What a checkpoint has shuffled goes at once, without waiting for a garbage collection in the driver."""
    def files():
        blocks = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {blocks.apply(k).getName() for k in range(blocks.size()) if blocks.apply(k).getName().endswith(".data")}

    before = files()
    kept = checkpointed(spark.range(10_000).groupBy((F.col("id") % 97).alias("k")).agg(F.count("*").alias("n")))
    for _ in range(50):
        if files() <= before:
            break
        time.sleep(0.1)
    assert files() <= before and kept.count() == 97


def test_blocks_find_what_the_methods_find(spark, sf_dir):
    """In few edges a key and many waves, where the partitions asked for are larger than a key's subgraph; ids of any size."""
    edges = edges_of(spark, sf_dir, "part_basket").cache()
    plain = wedge.wedge_triangles(edges).cache()
    small = {"least": 3, "most": 2000, "wave_bytes": 1 << 20}
    sizes = blocks.run_blocks(edges, "count", partition.Mod(4), **small).where("n > 0").select(count.ttype().alias("t"), "n").collect()
    expected = count.count_triangles(edges, rho=4, kernel="compact_forward").first()
    assert {r["t"]: r["n"] for r in sizes} == {k: expected[f"t{k}"] for k in (1, 2, 3)}
    assert expected == count.count_triangles(edges, rho=4, kernel="blocks").first()
    listed = blocks.run_blocks(edges, "list", partition.Mod(4), **small).select("a", "b", "c")
    assert listed.exceptAll(plain).isEmpty() and plain.exceptAll(listed).isEmpty()
    for answer, theirs in (("node", analytics.triangles_per_node(edges, plain)), ("edge", analytics.edge_support(edges, plain))):
        theirs = theirs.where(F.col(theirs.columns[-1]) > 0)
        ours = blocks.run_blocks(edges, answer, **small)
        assert ours.exceptAll(theirs).isEmpty() and theirs.exceptAll(ours).isEmpty()
    far = edges.select(*[(F.col(c) * (1 << 40) - (1 << 50)).alias(c) for c in ("u", "v")])
    assert blocks.run_blocks(far, "list", **small).count() == expected["total"]
    assert count.count_triangles(edges.where("u < 0"), rho=4, kernel="blocks").first()["total"] == 0


def test_keys_of_blocks_are_even(spark, sf_dir):
    """32 blocks in 15 groups gave some groups three blocks and most two: keys of half as many edges again as were planned."""
    for m in (1, 10**6, 72 * 10**6, 10**8, 10**10):
        for made in (blocks.BLOCKS, 32, 7):
            groups, each = blocks.grouped(m, made, blocks.EDGES)
            assert 6 * m * (min(each, made) / made) ** 2 <= blocks.EDGES * 1.001 or groups > made
            assert groups > made or (groups - 1) * each < made <= groups * each
    edges = edges_of(spark, sf_dir, "part_basket").cache()
    row = blocks.packed(edges, None, 2).selectExpr("sum(n) as n", "sum(length(x) + length(y) + length(mark)) as size", "max(n) as most").first()
    assert row["n"] == edges.count() and row["size"] == blocks.WIDTH * row["n"] and row["most"] <= blocks.ROW


def test_wedges_are_tried_where_their_closing_edge_is(spark, sf_dir):
    """No wedge is shuffled, and each is tried once: as many as the degrees say, in few and in many groups, ids of any size."""
    edges = edges_of(spark, sf_dir, "part_basket").cache()
    far = edges.select(*[(F.col(c) * (1 << 40) - (1 << 50)).alias(c) for c in ("u", "v")])
    total = wedge.wedge_triangles(edges).count()
    volume = {r["orientation"]: r["wedges"] for r in wedge.wedge_volume(edges).collect()}
    ends = edges.groupBy(F.col("v").alias("x")).agg(F.count("*").alias("k")).join(edges.groupBy(F.col("u").alias("x")).agg(F.count("*").alias("l")), "x")
    volume["middle"] = ends.agg(F.sum(F.col("k") * F.col("l"))).first()[0]
    for by in ("degree", "id", "middle"):
        for given in (edges, far):
            assert count.wedges_by_blocks(given, by).first().asDict() == {"wedges": volume[by], "total": total}
    for answer, by in (("wedge", "id"), ("middle", "middle")):
        seen = {r["closed"]: r["n"] for r in blocks.run_blocks(far, answer, least=3, most=2000, wave_bytes=1 << 20).collect()}
        assert seen == {0: volume[by] - total, 1: total}
    assert count.count_triangles(edges.where("u < 0"), "wedge_join", kernel="blocks").first()["total"] == 0
    assert count.count_triangles(edges, "brute", kernel="blocks").first()["total"] == total
    made = all_queries()
    for name in ("q_count_brute", "q_count_wedge_part_basket"):
        plan = made[name][0](spark, sf_dir)._jdf.queryExecution().toString()
        assert "Join" not in plan and made[name][0](spark, sf_dir).first()["total"] == total


def test_word_wedges_ship_no_word_pairs(spark, sf_dir, tmp_path, monkeypatch):
    """The query joined pairs of words, degrees and wedges; now by packed edges, in few and in many groups, for odd texts, with more
    words than are named by hashes, and where a seed's hashes fall together."""
    query = all_queries()["q_count_wedge_word_bigram"][0](spark, sf_dir)
    total = wedge.wedge_triangles(edges_of(spark, sf_dir, "word_bigram")).count()
    assert "Join" not in query._jdf.queryExecution().toString() and query.first()["total"] == total
    small = {"least": 3, "most": 9000, "wave_bytes": 1 << 20}
    assert words.count_word_wedges(spark, sf_dir, **small).first()["total"] == total
    assert words.count_word_wedges(spark, sf_dir, most_words=0).first()["total"] == total
    monkeypatch.setattr(blocks, "COUNTED", 100)
    texts = [None, "", "one", "a a a", "a-b C a", "c, a! B? ß ÉA Éa a", "7 8 9", "x y\nz x", "x z " * 500]
    odd = str(tmp_path / "odd")
    spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string").write.parquet(f"{odd}/documents.parquet")
    expected = wedge.wedge_triangles(edges_of(spark, odd, "word_bigram")).count()
    assert expected > 1 and words.count_word_wedges(spark, odd, least=2).first()["total"] == expected
    plain = words.hashed
    monkeypatch.setattr(words, "hashed", lambda w, seed: F.length(w).cast("long") if seed == 0 else plain(w, seed))
    assert words.word_hashes(words.distinct_words(spark, odd))[0] == 1
    assert words.count_word_wedges(spark, odd).first()["total"] == expected
    none = str(tmp_path / "none")
    spark.createDataFrame([(1, "word")], "doc_id long, text string").write.parquet(f"{none}/documents.parquet")
    assert words.count_word_wedges(spark, none).first()["total"] == 0


def test_wedges_between_hubs_are_told_by_a_table(monkeypatch):
    """As many as by the sorted codes alone, for keys of three, two and one group and fewer hubs than nodes."""
    monkeypatch.setattr(blocks, "HUBS", 16)
    rng = np.random.default_rng(7)
    group = lambda a: a % 3
    u, v = np.unique(np.sort((rng.random((4000, 2)) ** 3 * 200).astype(np.int64), axis=1), axis=0).T
    u, v = u[u != v], v[u != v]
    x, y = np.where(group(u) > group(v), v, u), np.where(group(u) > group(v), u, v)
    for i, j, k in ((0, 1, 2), (0, 0, 1), (0, 1, 1), (2, 2, 2)):
        cells = {}
        for c in ((i, j), (i, k), (j, k)):
            mine = (group(x) == c[0]) & (group(y) == c[1])
            cells[c] = blocks._sorted(blocks._coded(x[mine], y[mine], np.zeros(mine.sum(), np.int8), c[0] == c[1]))
        cells, slot, joined = blocks.by_local_degree(cells)
        plain = blocks.wedges_between(cells[i, j], cells[i, k], cells[j, k], (i, j, k), False)
        assert plain[1] and (slot >= 0).sum() == 16 and plain == blocks.wedges_between(cells[i, j], cells[i, k], cells[j, k], (i, j, k), False, slot, joined)


def test_formulas_and_grown_graphs_follow_a_given_table(spark, sf_dir):
    """They were the same whatever the tables held."""
    made = all_queries()
    for name in ("q_emission_formula", "q_equal_memory", "q_rho_table", "q_w9_degree_hist"):
        small, large = (sorted(map(tuple, made[name][0](spark, d).collect())) for d in (sf_dir, sf_dir.replace("sf0.001", "sf0.01")))
        assert small != large


def test_a_key_comes_in_small_batches(spark):
    """One batch held a whole key, in the JVM's memory beside its heap; the setting is as before afterwards."""
    def sizes(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.nbytes])], names=["n"])

    rows = spark.range(40).select(F.lit(1).alias("k"), F.expr("cast(repeat('a', 300000) as binary)").alias("x"))
    within = lambda: [r["n"] for r in rows.groupBy("k").applyInArrow(sizes, "n long").collect()]
    assert len(within()) == 1
    with blocks.small_batches(spark):
        small = within()
    assert len(small) > 4 and max(small) < 2 * blocks.BATCH_BYTES and len(within()) == 1
