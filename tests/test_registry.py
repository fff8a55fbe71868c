"""Registered graph queries against DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pytest

from graphkw.queries import REGISTRY

SF = "/root/testdata/sf0.001"
NAMES = ["g1_edges", "g2_edges", "g3_edges", "g5_edges", "weights_check", "degree_stats", "m1_sample_queries", "c6_heldout", "m8_range_blocks", "m11_halo", "m17_overlap_tree", "m17_overlap_paths", "b1_disjoint", "b2_growth_tree", "c2_accuracy", "n3_succession", "j9_asof", "r3_windows"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, duck, name):
    f, sql = REGISTRY[name]
    df = f(spark, SF)
    r = duck.sql(sql)
    cols = sorted(r.columns)
    assert sorted(df.columns) == cols
    mine = sorted((tuple(x[c] for c in cols) for x in df.collect()), key=str)
    theirs = sorted((tuple(x[r.columns.index(c)] for c in cols) for x in r.fetchall()), key=str)
    assert mine == theirs


def test_scores_are_swept_over_all_query_sizes():
    from graphkw.queries import W2

    assert [len(set(W2[q].split())) for q in sorted(W2)] == list(range(2, 9))
    assert all(f"({q}, {m - 1}, '{W2[q].split()[-1]}')" in REGISTRY["w2_scores"][1] for q, m in zip(sorted(W2), range(2, 9)))
