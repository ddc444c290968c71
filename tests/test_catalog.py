"""Some queries of the catalogue on the smallest tables, against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["g_buys", "g_lattice", "g_web", "degree_stats", "pagerank_fixed_point", "msg_combined", "msg_mirrored", "combine_theory", "vertex_cut_grid", "dp_gain", "cc_star", "bmm_fcs", "gen_rmat", "join_interval_event", "report_cube", "fn_array", "stream_degree", "capability_matrix"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def _rows(columns, rows):
    at = [columns.index(c) for c in sorted(columns)]
    return sorted(str([r[i] for i in at]) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    got = entry.queries()[name](spark, SF)
    want = duck.sql(entry.oracle_sql()[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert _rows(got.columns, got.collect()) == _rows(want.columns, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).limit(1).count() == 1


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
