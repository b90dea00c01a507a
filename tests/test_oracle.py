"""A choice of registered queries against DuckDB on the smallest tables; the driver runs all of them at sf0.01."""

from __future__ import annotations

from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from trigraph.queries import all_queries
from trigraph.sources.tables import TABLES

ROOT = Path(__file__).resolve().parent.parent
QUERIES = all_queries()
CHOSEN = ["q_canonical_edges", "q_edge_defects", "q_edges_page_nav", "q_edges_event_window", "q_edges_word_bigram", "q_node_dictionary", "q_two_core", "q_split_emit_counts", "q_triple_emit_counts", "q_sightings_split", "q_sightings_triple", "q_list_triangles", "q_method_agreement_event_next", "q_reducer_load_split", "q_wedge_volume", "q_local_clustering", "q_triangle_components", "q_interval_pairs", "q_asof_last_error", "q_event_sessions", "q_w1_shuffle_vs_rho", "q_w8_symmetrise", "q_full_graph_diff", "q_udtf_emit"]


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHOSEN)
def test_query(spark, sf_dir, duck, name):
    query, sql = QUERIES[name]
    df = query(spark, sf_dir)
    columns = sorted(df.columns)
    ours = sorted([tuple(r[c] for c in columns) for r in df.collect()], key=repr)
    found = duck.execute(sql)
    names = [x[0] for x in found.description]
    assert sorted(names) == columns
    theirs = sorted([tuple(r[names.index(c)] for c in columns) for r in found.fetchall()], key=repr)
    assert ours == theirs


def test_queries_need_no_session():
    import subprocess
    import sys

    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=str(ROOT), check=True)


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).first()["total"] == 125_968
