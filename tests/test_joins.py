"""Every method has the plain join's rows, for all kinds of joins, thresholds, nulls and repeated keys."""

import random
from collections import Counter

import pytest

import skewjoin as J
from pyspark.sql import functions as F
from skewjoin.operators import hybrid_count, native_join
from skewjoin.operators.classic import salted_by_place
from skewjoin.operators.hybrid import answers
from skewjoin.plans import skew
from skewjoin.plans.skew import hot_set
from skewjoin.sources import clear_scratch

HOWS = ("inner", "left", "right", "full", "left_semi", "left_anti", "right_semi", "right_anti")
CL = J.Cluster(3)


@pytest.fixture(scope="module")
def sides(spark):
    rnd = random.Random(3)
    r = [(k if k < 9 else None, f"r{i}" if i % 5 else None) for i, k in enumerate([0, 1, 2, 2, 3, 5, 6, 9, 7, 7])]
    s = [(rnd.randrange(3), rnd.choice([0, 0, 0, 0, 1, 1, 2, 2, 2, 3, 4, 7, 8, None]), i) for i in range(120)]
    return spark.createDataFrame(r, "a long, rv string").persist(), spark.createDataFrame(s, "node int, b long, sv long").persist()


def spec(how="inner", residual=None):
    return J.JoinSpec((("a", "b"),), ("a", "rv"), ("b", "sv"), how, residual)


def rows(df):
    return Counter(map(tuple, df.collect()))


@pytest.mark.parametrize("how", HOWS)
def test_hybrid_equals_plain(sides, how):
    want = rows(native_join(*sides, spec(how), CL))
    for t in (0, 2, 10**6):
        assert rows(J.hybrid_query_join(*sides, spec(how), CL, t)) == want
    assert rows(J.hybrid_retrieval_join(*sides, spec(how), CL, 3)) == want
    assert rows(J.duplication_join(*sides, spec(how), J.Cluster(3, broadcast_limit=0))) == want


@pytest.mark.parametrize("how", ("inner", "right_anti"))
def test_other_methods_equal_plain(sides, how):
    want = rows(native_join(*sides, spec(how), CL))
    for f in (J.hash_join, J.query_join, J.retrieval_join, J.adaptive_basic_join, J.salt_join, lambda *a: J.hybrid_adaptive_join(*a, 3), lambda *a: J.hybrid_duplication_join(*a, 3), lambda *a: J.rebalanced_hybrid_duplication_join(*a, 3)):
        assert rows(f(*sides, spec(how), CL)) == want


def test_rival_without_broadcast(sides):
    cl = J.Cluster(3, broadcast_limit=0)
    assert rows(J.hybrid_duplication_join(*sides, spec(), cl, 3)) == rows(native_join(*sides, spec(), CL))


def test_double_skew_and_residual_and_count(sides):
    want = rows(native_join(*sides, spec(), CL))
    assert rows(J.double_skew_join(*sides, spec(), CL, 0, 3)) == want
    assert rows(J.double_skew_join(*sides, spec(), CL, 1, 1)) == want
    assert rows(J.hybrid_query_join(*sides, spec(residual="sv > 50"), CL, 3)) == Counter({k: v for k, v in want.items() if k[3] > 50})
    assert hybrid_count(*sides, spec(), CL, 3).first()[0] == sum(want.values())
    assert rows(J.semijoin_reduction(*sides, spec(), CL)) == want


def test_double_skew_counts(spark, sides):
    """Matches by key are those of the rows, whichever keys are hot; rows of a key hot on both sides are never paired."""
    r, s = sides
    want = Counter(x["a"] for x in native_join(*sides, spec(), CL).collect())
    some = skew.local_counts_sampled(s, "b", CL, 0.3)
    for t_r, t_s, kw in ((0, 3, {}), (1, 1, {}), (0, 0, {}), (99, 99, {}), (0, 2, {"skew": some}), (0, 0, {"cl": J.Cluster(3, broadcast_limit=0)})):
        got = J.double_skew_counts(r, s, spec(), kw.pop("cl", CL), t_r, t_s, **kw).collect()
        assert {x["a"]: x["matches"] for x in got} == want and len(got) == len(want)
    wide = spark.range(300_000).select(F.pmod("id", F.lit(3)).cast("int").alias("node"), F.lit(7).cast("long").alias("b"), F.col("id").alias("sv"))
    many = wide.select(F.col("b").alias("a"), F.lit("x").alias("rv"))
    assert J.double_skew_counts(many, wide, spec(), CL, 1, 16).collect() == [(7, 90_000_000_000)]
    assert J.double_skew_counts(r.limit(0), s, spec(), CL, 1, 1).count() == 0
    with pytest.raises(ValueError):
        J.double_skew_counts(r, s, spec("left"), CL, 1, 1)


def test_double_skew_counts_reads_each_side_once(spark, sides):
    """No side is scanned again for its cool rows, and nothing is written on the way."""
    import os

    root = spark.sparkContext.getConf().get("spark.checkpoint.dir").removeprefix("file://")
    before = set(os.listdir(root))
    df = J.double_skew_counts(*sides, spec(), CL, 1, 1)
    assert df._jdf.queryExecution().optimizedPlan().toString().count("InMemoryRelation") == 2
    assert df.count() and set(os.listdir(root)) == before


def test_derived_facts_are_made_by_several_tasks(spark, sf):
    """The frequency plan lies in one partition, a fact made from it does not: its chunks are dealt by row number."""
    from skewjoin.plans import workloads as w

    for kind, placement in (("zipf:1", "even"), ("zipf:1.4", "range"), ("linear1", "even")):
        fact = w.skewed_fact(spark, sf, kind, placement, 7, 500)
        tasks = fact.groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("c"), F.sum("s_v").alias("v")).collect()
        n = sum(x["c"] for x in tasks)
        assert len(tasks) == 4 and max(x["c"] for x in tasks) < n / 2
        assert sum(x["v"] for x in tasks) == n * (n - 1) // 2 and fact.select("s_v").distinct().count() == n


def test_query_of_two_skewed_sides_counts(spark, monkeypatch):
    """The registered queries make no row for each pair: a key of a million rows meets its 15,625 others by counts."""
    from skewjoin.queries import joins

    one = spark.range(1_000_000).select(F.pmod("id", F.lit(8)).cast("int").alias("node"), F.lit(7).cast("long").alias("k"), F.col("id").alias("s_v"))
    monkeypatch.setattr(joins.w, "inputs", lambda *a: (None, one))
    df = joins.double_zipf(spark, "", "zipf14")
    assert df.collect() == [(7, 15_625_000_000)] and df.dtypes == [("k", "bigint"), ("n", "bigint")]


def test_empty_sides(spark, sides):
    r, s = sides
    for how in ("inner", "full", "right_anti"):
        assert rows(J.hybrid_query_join(r.limit(0), s, spec(how), CL, 3)) == rows(native_join(r.limit(0), s, spec(how), CL))
        assert rows(J.hybrid_query_join(r, s.limit(0), spec(how), CL, 3)) == rows(native_join(r, s.limit(0), spec(how), CL))


def test_bad_specs(spark):
    with pytest.raises(ValueError):
        spec("cross")
    with pytest.raises(ValueError):
        spec("left", residual="sv > 1")
    m = spark.sql("select map(1, 2) as a, 'x' as rv")
    with pytest.raises(TypeError):
        spec().r(m)


@pytest.mark.parametrize("place", (True, False))
def test_hot_rows_stay_home(sides, place):
    """Of s only cool rows are exchanged, by key, whatever the layout; hot rows meet their answers where they lie."""
    cl = J.Cluster(3, place=place)
    df = J.hybrid_query_join(*sides, spec(), cl, 3)
    df.collect()
    plan = df._jdf.queryExecution().toString().split("== Optimized Logical Plan ==")[1]
    logical, physical = plan.split("== Physical Plan ==")
    assert "RepartitionByExpression" not in logical
    moved = [x for x in physical.split("== Initial Plan ==")[0].split("\n") if "Exchange" in x and "Broadcast" not in x and "__node" in x]
    assert not moved
    assert J.hybrid_query_join(*sides, spec(), cl, 0)._jdf.queryExecution().optimizedPlan().toString().count("Anti") == 0


def test_large_hot_sets_travel_by_node(spark, sides):
    cl = J.Cluster(3, broadcast_limit=0)
    for how in HOWS:
        df = J.hybrid_query_join(*sides, spec(how), cl, 3)
        assert rows(df) == rows(native_join(*sides, spec(how), CL))
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = J.hybrid_query_join(*sides, spec(), cl, 3)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    assert not [x for x in plan.split("\n") if "hashpartitioning(__node" in x]  # placed by node, never dealt by (node, key)


@pytest.mark.parametrize("found", ("exact", "sampled", "sketch", "scan"))
def test_any_profile_gives_the_join(sides, found):
    r, s = sides
    make = {
        "exact": lambda: skew.local_counts(s, "b", CL), "sampled": lambda: skew.local_counts_sampled(s, "b", CL, 0.3), "sketch": lambda: skew.local_hot_sketch(s, "b", CL, 0.4),
        "scan": lambda: skew.local_counts_scan(s, "b", CL, 9, ["sv"]),
    }
    for how in HOWS:
        assert rows(J.hybrid_query_join(r, s, spec(how), CL, 2, skew=make[found]())) == rows(native_join(r, s, spec(how), CL))
    want = sum(rows(native_join(r, s, spec(), CL)).values())
    assert hybrid_count(r, s, spec(), CL, 2, skew=make[found]()).first()[0] == want
    hot = J.prepared(s, spec(), CL, 2, make[found]())
    assert hybrid_count(r, s, spec(), CL, 2, skew=hot).first()[0] == want
    assert rows(J.hybrid_duplication_join(r, s, spec("right"), CL, 2, skew=hot)) == rows(native_join(r, s, spec("right"), CL))


def test_equal_rows_use_all_salts(spark):
    """A hot key whose rows are all alike is split."""
    s = spark.range(100_000).select(F.lit(0).alias("node"), F.lit(7).cast("long").alias("b"), F.lit(1).cast("long").alias("sv"))
    by = salted_by_place(spec().s(s, CL), 8).groupBy("__salt").count().collect()
    assert len(by) == 8 and max(r["count"] for r in by) < 20_000
    r = spark.createDataFrame([(7, "x")], "a long, rv string")
    for f in (J.salt_join, lambda *a: J.rebalanced_hybrid_duplication_join(*a, 3), lambda *a: J.double_skew_join(*a, 0, 3)):
        assert f(r, s, spec(), CL).count() == 100_000


def test_copies_are_not_broadcast(sides):
    """Copies of r are taken for no more than r, so a broadcast of them may not fit: they are exchanged."""
    joins = (J.salt_join, lambda *a: J.double_skew_join(*a, 0, 3), lambda r, s, sp, cl: J.hybrid_duplication_join(r, s, sp, J.Cluster(3, broadcast_limit=0), 3))
    for f in joins:
        plan = f(*sides, spec(), CL)._jdf.queryExecution().optimizedPlan().toString()
        explodes = plan.count("Generate explode")
        assert explodes and plan.count("leftHint=(strategy=merge)") == explodes
    assert "Broadcast" not in J.salt_join(*sides, spec(), CL)._jdf.queryExecution().executedPlan().toString()


def test_no_match_answers_are_sent(sides):
    """The query form answers every request, the retrieval form only those with a match."""
    r, s = sides
    sp = spec()
    known = spec().s(s, CL).where("__k0 is not null")
    hot = hot_set(known, sp, CL, 0)
    a = sp.r(r).where("__k0 is not null")
    asked = hot.df.count()
    assert answers(hot, a, sp, CL, True).df.select("__node", "__k0").distinct().count() == asked > answers(hot, a, sp, CL, False).df.select("__node", "__k0").distinct().count()
    assert answers(hot, a, sp, CL, True).df.where("not __matched").count() > 0


def test_scratch_is_removed(spark, sides):
    import os

    J.hybrid_query_join(*sides, spec(), CL, 1).collect()
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir").removeprefix("file://")
    mine = [x for x in os.listdir(root) if x.startswith(("hot-", "answers-"))]
    assert mine and clear_scratch(spark) >= len(mine)
    assert not [x for x in os.listdir(root) if x in mine]


def test_adaptive_choice(spark):
    s = spark.createDataFrame([(i % 3, i % 20, i) for i in range(100)], "node int, b long, sv long")
    r = spark.createDataFrame([(i, "x") for i in range(20)], "a long, rv string")
    assert J.adaptive_choice(r, s, spec(), CL).first()["chosen"] == "query"
    assert J.adaptive_choice(r.where("a < 2"), s, spec(), CL).first()["chosen"] == "retrieval"
