"""The driver's contract: queries run, and DuckDB agrees with a cross-section of them."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def norm(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else f"{v:.9g}"
    return str(v)


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return c


def test_names():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q)


def test_entry(spark):
    assert entry.entry(spark).limit(1).count() == 1


@pytest.mark.parametrize("name", ["join_hybrid_query_zipf14", "join_full_hybrid", "count_hybrid_query_zipf14", "ledger_hybrid_query_zipf1", "received_by_t_hybrid_duplication_zipf1_range", "join_asof", "join_range", "agg_cube", "win_ntile", "set_except_all", "scan_roundtrip_bucketed", "stream_tumbling"])
def test_oracle(spark, sf, con, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(tuple(norm(r[c]) for c in cols) for r in df.collect())
    r = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == cols
    assert got == sorted(tuple(norm(row[names.index(c)]) for c in cols) for row in r.fetchall())
