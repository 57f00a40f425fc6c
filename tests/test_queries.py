"""Registered queries against their SQL, on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

SOME = [
    "a7_natural_ids", "a8_bfs_levels", "b1_fingerprints", "b4_clusters", "b7_trie", "b12_planted_cliques", "h5_expand_cliques", "h5_expand_with_real_loops", "h10_partitioned", "k1_blocks_and_remainder", "k3_bitmap", "k4_select_bits",
    "k8_patterns", "q11_pattern_stats", "q1_q4_recovery", "c_k2_natural_bits", "f2_flow_expansion", "w2_clique_graphs", "r4_sealed_segments", "r27_interval", "r28_as_of", "r70_pagerank_on_hubs", "r92_sessions", "r94_fingerprints", "r98_micro_batch_mining",
]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6) + 0.0
    return v.isoformat() if hasattr(v, "isoformat") else v


@pytest.mark.parametrize("name", SOME)
def test_same_rows(spark, sf, con, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    cur = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in cur.description]
    assert sorted(names) == cols
    assert sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in cur.fetchall()), key=repr) == got


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["src", "dst"] and df.count() > 0


def test_every_sql_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_filters_reach_the_files(spark, sf):
    plan = spark.read.parquet(f"{sf}/orders.parquet").where("o_orderkey = 7").select("o_custkey")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(o_orderkey,7)" in plan and "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in plan
