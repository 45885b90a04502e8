"""Registered queries against their DuckDB twins, on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
NAMES = ["w1_heuristic", "w1_cardinality_filter", "w2_documents_60_value_filter", "w3_contained", "w5_limited_sides", "w7_selection_p4", "w8_conjunction", "w9_provenance", "w11_union_join", "w16_min_filter", "w20_avg_50_inverted", "w24_star_schema", "join_range_interval", "join_asof_events", "stream_topn", "sql_q3"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def same(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(round(v, 6) + 0.0)
    return str(v)


@pytest.mark.parametrize("name", NAMES)
def test_parity(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(same(r[c]) for c in cols) for r in df.collect())
    rel = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in rel.description]
    assert sorted(names) == cols
    assert got == sorted(tuple(same(r[names.index(c)]) for c in cols) for r in rel.fetchall())


def test_registry():
    q, s = entry.queries(), entry.oracle_sql()
    assert s.keys() <= q.keys() and len(q) > 150


def test_entry(spark):
    assert entry.entry(spark).count() == 5
