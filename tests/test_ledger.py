"""Costs: a worked example by hand, identities, and the behaviour over thresholds."""

import pytest

from pyspark.sql import functions as F
from skewjoin.functions import ledger as lg
from skewjoin.model import Cluster
from skewjoin.plans import skew
from skewjoin.plans import workloads as w


@pytest.fixture(scope="module")
def example(spark):
    s = [(0, k) for k in "aaabb"] + [(1, k) for k in "abbb"] + [(2, k) for k in "cd"]
    rows = [(n, ord(k) - ord("a"), i) for i, (n, k) in enumerate(s)]
    return spark.createDataFrame([(i, i) for i in range(3)], "k long, r_v long"), spark.createDataFrame(rows, "node int, k long, s_v long")


def total(method, r, s, n, t):
    return lg.received_summary(lg.received_ledger(method, r, s, n, t), n).first()["total_half"] / 2


def test_hand_example(example):
    r, s = example
    assert [total(m, r, s, 3, 2) for m in ("hash", "hybrid_query", "query", "hybrid_duplication", "duplication")] == [14, 10, 9, 9, 9]


@pytest.mark.parametrize("x", ("natural", "zipf14_range"))
def test_limits_of_thresholds(spark, sf, x):
    r, s = w.inputs(spark, sf, x)
    assert total("hybrid_query", r, s, w.N, 0) == total("query", r, s, w.N, 0)
    assert total("hybrid_query", r, s, w.N, 10**9) == total("hash", r, s, w.N, 0) == r.count() + s.count()
    assert total("hybrid_duplication", r, s, w.N, 10**9) == total("hash", r, s, w.N, 0)


def test_hybrid_never_falls_with_t(spark, sf):
    r, s = w.inputs(spark, sf, "zipf1_range")
    got = [x["total_half"] for x in lg.received_by_threshold("hybrid_query", r, s, w.N, [0, 1, 2, 4, 8, 16, 32, 64, 10**6]).orderBy("t").collect()]
    assert got == sorted(got)


def test_rival_falls_then_rises(spark, sf):
    r, s = w.inputs(spark, sf, "zipf1_random", 192)
    got = [x["total_half"] for x in lg.received_by_threshold("hybrid_duplication", r, s, 192, [0, 1, 2, 4, 8, 10**6]).orderBy("t").collect()]
    assert min(got[1:-1]) < min(got[0], got[-1])


def test_uniform_query_costs_as_hash(spark):
    s = spark.createDataFrame([(n, k, 0) for n in range(4) for k in range(20)], "node int, k long, s_v long")
    r = spark.createDataFrame([(k, 0) for k in range(20)], "k long, r_v long")
    assert total("query", r, s, 4, 0) == total("hash", r, s, 4, 0)


def test_redundant_receipts(spark, sf):
    r, s = w.inputs(spark, sf, "zipf1_range")
    assert lg.redundant_receipts("hybrid_query", r, s, w.N, 4).first()["redundant"] == 0
    assert lg.redundant_receipts("hybrid_duplication", r, s, w.N, 4).first()["redundant"] > 0


def test_staircase_is_hot_on_half_the_nodes(spark):
    c = lg.local_counts(w.staircase(spark, 10))
    assert sorted(x["node"] for x in skew.hot_keys(c, 5).collect()) == list(range(5))


def test_workload_sizes(spark, sf):
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    for x in ("zipf0", "zipf1", "zipf14"):
        s = w.inputs(spark, sf, x)[1]
        assert s.count() == n and s.select("s_v").distinct().count() == n
    assert w.inputs(spark, sf, "linear1")[1].count() <= n


@pytest.mark.parametrize("placement", w.PLACEMENTS)
def test_homes_of_large_row_numbers(spark, placement):
    """As in SQL, also where products exceed the whole numbers that a double holds."""
    import duckdb

    lo, hi, total = 36_000_000, 36_200_000, 40_000_000
    df = spark.range(lo, hi).select(F.col("id").alias("i"), F.lit(lo - 5).cast("long").alias("lo"), F.lit(7).cast("long").alias("key"), F.lit(9).cast("long").alias("pos"), F.lit(total).cast("long").alias("total"))
    got = df.groupBy(w.home(placement, 8).alias("node")).agg(F.count("*"), F.sum("i"), F.sum(F.col("i") % 10007 * (F.col("i") % 97))).collect()
    sql = f"select {w.home_sql(placement, 8)} as node, count(*), sum(i), sum(i % 10007 * (i % 97)) from (select range as i, {lo - 5} as lo, 7 as key, 9 as pos, {total} as total from range({lo}, {hi})) group by 1"
    assert sorted(map(tuple, got)) == sorted(duckdb.sql(sql).fetchall())


def test_sketch_bounds_counts(spark, sf):
    s = w.inputs(spark, sf, "zipf14")[1]
    exact = {(r["node"], r["k"]): r["c"] for r in lg.local_counts(s).collect()}
    got = {(r["node"], r["k"]): r["c"] for r in skew.local_hot_sketch(s, "k", Cluster(w.N), 0.01).collect()}
    heavy = {k: c for k, c in exact.items() if c > 0.05 * 6000 / w.N}
    assert heavy and all(got.get(k, 0) >= c for k, c in heavy.items())
