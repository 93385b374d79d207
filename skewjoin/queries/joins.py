"""Every join method over every workload: the result must be the plain join's."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import operators as op
from ..model import Cluster, JoinSpec
from ..plans import skew
from ..plans import workloads as w
from ..sources import load, load_hot, save_profile, scratch

CL = Cluster(w.N, place=False)
PLACED = Cluster(w.N)
SPEC = JoinSpec((("k", "k_s"),), ("k", "r_v"), ("s_v",))
#: Hot from here: about twice the mean local count on each workload.
T = {"natural": 4, "lowsel": 4, "zipf0": 4, "linear0": 4}
METHODS: dict[str, Callable[..., DataFrame]] = {
    "hash": lambda r, s, sp, t: op.hash_join(r, s, sp, CL), "duplication": lambda r, s, sp, t: op.duplication_join(r, s, sp, CL),
    "retrieval": lambda r, s, sp, t: op.retrieval_join(r, s, sp, PLACED), "query": lambda r, s, sp, t: op.query_join(r, s, sp, PLACED),
    "adaptive": lambda r, s, sp, t: op.adaptive_basic_join(r, s, sp, PLACED), "hybrid_query": lambda r, s, sp, t: op.hybrid_query_join(r, s, sp, PLACED, t),
    "hybrid_retrieval": lambda r, s, sp, t: op.hybrid_retrieval_join(r, s, sp, PLACED, t), "hybrid_adaptive": lambda r, s, sp, t: op.hybrid_adaptive_join(r, s, sp, PLACED, t),
    "hybrid_duplication": lambda r, s, sp, t: op.hybrid_duplication_join(r, s, sp, PLACED, t), "rebalanced": lambda r, s, sp, t: op.rebalanced_hybrid_duplication_join(r, s, sp, PLACED, t),
    "double_skew": lambda r, s, sp, t: op.double_skew_join(r, s, sp, PLACED, 4, t),
}
WORKLOADS = ("natural", "zipf0", "zipf1", "zipf14", "linear0", "linear1", "zipf1_range", "zipf14_range", "lowsel")


def threshold(workload: str) -> int:
    return T.get(workload, 16)


def sides(spark: SparkSession, sf: str, workload: str) -> tuple[DataFrame, DataFrame]:
    r, s = w.inputs(spark, sf, workload)
    return r, s.withColumnRenamed("k", "k_s")


def _join(method: str, workload: str):
    return lambda spark, sf: METHODS[method](*sides(spark, sf, workload), SPEC, threshold(workload))


def _count(method: str, workload: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        r, s = sides(spark, sf, workload)
        if method == "hybrid_query":
            return op.hybrid_count(r, s, SPEC, PLACED, threshold(workload))
        return METHODS[method](r, s, SPEC, threshold(workload)).agg(F.count("*").alias("matches"))

    return run


def _orders(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """Customers of two segments and orders: both sides have rows without partners."""
    r = load(spark, sf, "customer").where("c_mktsegment in ('BUILDING', 'MACHINERY')").select(F.col("c_custkey").alias("k"), F.col("c_nationkey").cast("long").alias("r_v"))
    s = load(spark, sf, "orders")
    return r, s.select(F.expr("nullif(o_custkey, 5)").alias("k_s"), F.col("o_orderkey").alias("s_v"), F.pmod("o_orderkey", F.lit(w.N)).cast("int").alias("node"))


ORDERS_SQL = f"""WITH r AS (SELECT c_custkey AS k, CAST(c_nationkey AS BIGINT) AS r_v FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')),
s AS (SELECT nullif(o_custkey, 5) AS k_s, o_orderkey AS s_v, CAST(o_orderkey % {w.N} AS INTEGER) AS node FROM orders)"""
HOWS = {
    "inner": ("inner", "SELECT k, r_v, s_v FROM r JOIN s ON k = k_s"), "left": ("left", "SELECT k, r_v, s_v FROM r LEFT JOIN s ON k = k_s"),
    "right": ("right", "SELECT k, r_v, s_v FROM r RIGHT JOIN s ON k = k_s"), "full": ("full", "SELECT k, r_v, s_v FROM r FULL JOIN s ON k = k_s"),
    "semi": ("left_semi", "SELECT k, r_v FROM r WHERE EXISTS (SELECT 1 FROM s WHERE k = k_s)"), "anti": ("left_anti", "SELECT k, r_v FROM r WHERE NOT EXISTS (SELECT 1 FROM s WHERE k = k_s)"),
    "right_semi": ("right_semi", "SELECT s_v FROM s WHERE EXISTS (SELECT 1 FROM r WHERE k = k_s)"), "right_anti": ("right_anti", "SELECT s_v FROM s WHERE NOT EXISTS (SELECT 1 FROM r WHERE k = k_s)"),
}


def _how(how: str):
    return lambda spark, sf: op.hybrid_query_join(*_orders(spark, sf), JoinSpec((("k", "k_s"),), ("k", "r_v"), ("s_v",), how), PLACED, 1)


def composite(spark: SparkSession, sf: str) -> DataFrame:
    l = load(spark, sf, "lineitem")  # noqa: E741
    r = l.groupBy(F.col("l_partkey").alias("p"), F.col("l_suppkey").alias("q")).agg(F.count("*").alias("n"))
    s = l.select("l_partkey", "l_suppkey", "l_orderkey", F.pmod("l_suppkey", F.lit(w.N)).cast("int").alias("node"))
    return op.hybrid_query_join(r, s, JoinSpec((("p", "l_partkey"), ("q", "l_suppkey")), ("p", "q", "n"), ("l_orderkey",)), PLACED, 1)


def string_key(spark: SparkSession, sf: str) -> DataFrame:
    d = load(spark, sf, "documents")
    r = d.groupBy(F.col("lang").alias("code")).agg(F.count("*").alias("docs"))
    s = d.select("lang", "doc_id", F.pmod("doc_id", F.lit(w.N)).cast("int").alias("node"))
    return op.hybrid_query_join(r, s, JoinSpec((("code", "lang"),), ("code", "docs"), ("doc_id",)), PLACED, 10)


def residual(spark: SparkSession, sf: str) -> DataFrame:
    r = load(spark, sf, "orders").select("o_orderkey", "o_orderdate")
    s = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate", F.pmod("l_partkey", F.lit(w.N)).cast("int").alias("node"))
    sp = JoinSpec((("o_orderkey", "l_orderkey"),), ("o_orderkey", "o_orderdate"), ("l_partkey", "l_shipdate"), residual="l_shipdate > o_orderdate")
    return op.hybrid_query_join(r, s, sp, PLACED, 1).select("o_orderkey", "l_partkey")


def _native(spark: SparkSession, sf: str, kind: str) -> DataFrame:
    r, s = sides(spark, sf, "natural")
    if kind == "salted":
        return op.salt_join(r, s, SPEC, CL)
    if kind == "broadcast" and op.classic.size_of(r) > CL.broadcast_limit:
        kind = "merge"
    return op.native_join(r, s, SPEC, CL, {"broadcast": "broadcast", "shuffle_hash": "shuffle_hash", "merge": "merge", "aqe": None}[kind])


def staircase(spark: SparkSession, sf: str) -> DataFrame:
    """Nodes where the staircase key is hot at t = n / 2."""
    n = 16
    return w.staircase(spark, n).groupBy("node", "k").agg(F.count("*").alias("c")).where(F.col("c") > n // 2).select("node", "k", "c")


def double_skew(spark: SparkSession, sf: str) -> DataFrame:
    r = load(spark, sf, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("r_v"), F.pmod("o_orderkey", F.lit(w.N)).cast("int").alias("r_node"))
    s = load(spark, sf, "events").select(F.col("user_id").alias("k_s"), F.col("event_id").alias("s_v"), F.pmod("event_id", F.lit(w.N)).cast("int").alias("node"))
    return op.double_skew_join(r, s, SPEC, PLACED, 1, 8, r_node="r_node")


def double_zipf(spark: SparkSession, sf: str, x: str) -> DataFrame:
    """Both sides skewed alike: a part of the fact's rows is r, so that its hot keys are s's; matches by key. Each side is
    read once, so the fact isn't persisted: making its rows takes less than reading them back."""
    _, s = w.inputs(spark, sf, x, w.N, False)
    r = s.where("s_v % 64 = 0").select("k", F.col("s_v").alias("r_v"), F.col("node").alias("r_node"))
    return op.double_skew_counts(r, s.withColumnRenamed("k", "k_s"), SPEC, PLACED, 1, 16, r_node="r_node").withColumnRenamed("matches", "n")


def labelled(spark: SparkSession, sf: str, how: str) -> DataFrame:
    """Documents with their labels: many have none."""
    r = load(spark, sf, "labels").select(F.col("doc_id").alias("id"), "quality")
    s = load(spark, sf, "documents").select("doc_id", F.pmod("doc_id", F.lit(w.N)).cast("int").alias("node"))
    return op.hybrid_query_join(r, s, JoinSpec((("id", "doc_id"),), ("quality",), ("doc_id",), how), PLACED, 0)


def absent_customers(spark: SparkSession, sf: str) -> DataFrame:
    """Customers without events: few keys of this side have a partner."""
    r = load(spark, sf, "events").select("user_id")
    s = load(spark, sf, "customer").select("c_custkey", F.pmod("c_custkey", F.lit(w.N)).cast("int").alias("node"))
    return op.hybrid_query_join(r, s, JoinSpec((("user_id", "c_custkey"),), (), ("c_custkey",), "right_anti"), PLACED, 0)


def swapped(spark: SparkSession, sf: str) -> DataFrame:
    """The larger table named first: its rows play s all the same."""
    big, small = load(spark, sf, "lineitem").select("l_partkey", "l_orderkey"), load(spark, sf, "part").select("p_partkey")
    r, s = op.auto_roles(big, small)
    a, b = ("p_partkey", "l_partkey") if "p_partkey" in r.columns else ("l_partkey", "p_partkey")
    sp = JoinSpec(((a, b),), tuple(r.columns), tuple(s.columns))
    return op.hybrid_query_join(r, s, sp, Cluster(w.N, None), 4).select("p_partkey", "l_orderkey")


PROFILED = ("hybrid_query", "hybrid_retrieval", "hybrid_duplication", "double_skew")
PROFILES = ("exact", "profile", "sampled", "scan", "sketch")


def profile(spark: SparkSession, s: DataFrame, kind: str) -> DataFrame:
    """Local counts of s (node, k_s, s_v), found in one of the ways."""
    if kind == "sampled":
        return skew.local_counts_sampled(s, "k_s", CL, 0.2)
    if kind == "scan":
        return skew.local_counts_scan(s, "k_s", CL, 500, ["s_v"])
    if kind == "sketch":
        return skew.local_hot_sketch(s, "k_s", CL, 0.01)
    counts = skew.local_counts(s, "k_s", CL)
    if kind == "profile":
        path = scratch(spark, "profile")
        save_profile(counts, path)
        return load_hot(spark, path, 0)
    return counts


def _profiled(method: str, kind: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        r, s = sides(spark, sf, "zipf1_range")
        got = profile(spark, s, kind)
        if method == "double_skew":
            return op.double_skew_join(r, s, SPEC, PLACED, 4, 16, skew=got)
        return getattr(op, f"{method}_join")(r, s, SPEC, PLACED, 16, skew=got)

    return run


def star(spark: SparkSession, sf: str) -> DataFrame:
    """Line items a region: the dimension work makes r, the last join is the hybrid one."""
    customer, orders = load(spark, sf, "customer"), load(spark, sf, "orders")
    nation, region = load(spark, sf, "nation"), load(spark, sf, "region")
    dim = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    r = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(dim), F.col("c_nationkey") == F.col("n_nationkey")).select("o_orderkey", "r_name")
    s = load(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.pmod("l_partkey", F.lit(w.N)).cast("int").alias("node"))
    joined = op.hybrid_query_join(r, s, JoinSpec((("o_orderkey", "l_orderkey"),), ("o_orderkey", "r_name"), ("l_linenumber",)), PLACED, 2)
    return joined.groupBy("r_name").agg(F.count("*").alias("line_items"))


def queries() -> dict:
    out = {f"join_{m}_{x}": _join(m, x) for m in METHODS for x in WORKLOADS}
    out |= {f"count_{m}_{x}": _count(m, x) for m in METHODS for x in ("natural", "zipf14")}
    out |= {f"join_{h}_hybrid": _how(how) for h, (how, _) in HOWS.items()}
    out |= {f"join_{k}": (lambda spark, sf, k=k: _native(spark, sf, k)) for k in ("broadcast", "shuffle_hash", "merge", "salted", "aqe")}
    out |= {"join_composite_key": composite, "join_string_key": string_key, "join_residual": residual, "join_star": star, "staircase_hot_nodes": staircase, "join_double_skew_events": double_skew}
    out["join_merge_local"] = lambda spark, sf: op.hash_join(*sides(spark, sf, "zipf1"), SPEC, CL, local="merge")
    out["join_semijoin_reduction"] = lambda spark, sf: op.semijoin_reduction(*sides(spark, sf, "lowsel"), SPEC, CL)
    out |= {f"join_{m}_zipf1_range_{p}": _profiled(m, p) for m in PROFILED for p in PROFILES}
    out["join_hybrid_duplication_total"] = lambda spark, sf: op.hybrid_duplication_join(*sides(spark, sf, "zipf1_range"), SPEC, PLACED, 4, rule="total")
    out |= {f"join_double_skew_both_{x}": (lambda spark, sf, x=x: double_zipf(spark, sf, x)) for x in ("zipf1", "zipf14")}
    out |= {f"join_{how}_hybrid_labels": (lambda spark, sf, how=how: labelled(spark, sf, how)) for how in ("inner", "right", "right_anti")}
    out["join_right_anti_hybrid_events"] = lambda spark, sf: absent_customers(spark, sf)
    out["join_hybrid_large_hot_set"] = lambda spark, sf: op.hybrid_query_join(*sides(spark, sf, "zipf1"), SPEC, Cluster(w.N, broadcast_limit=0), 4)
    out["auto_roles_join"] = swapped
    out["adaptive_choice_natural"] = lambda spark, sf: op.adaptive_choice(*sides(spark, sf, "natural"), SPEC, PLACED)
    out["adaptive_choice_lowsel"] = lambda spark, sf: op.adaptive_choice(*sides(spark, sf, "lowsel"), SPEC, PLACED)
    return out


def oracle_sql() -> dict[str, str]:
    plain = "SELECT r.k, r_v, s_v FROM r JOIN s ON r.k = s.k"
    out = {f"join_{m}_{x}": f"{w.inputs_sql(x)} {plain}" for m in METHODS for x in WORKLOADS}
    out |= {f"count_{m}_{x}": f"{w.inputs_sql(x)} SELECT count(*) AS matches FROM r JOIN s ON r.k = s.k" for m in METHODS for x in ("natural", "zipf14")}
    out |= {f"join_{h}_hybrid": f"{ORDERS_SQL} {sql}" for h, (_, sql) in HOWS.items()}
    out |= {f"join_{k}": f"{w.inputs_sql('natural')} {plain}" for k in ("broadcast", "shuffle_hash", "merge", "salted", "aqe")}
    out["join_merge_local"] = f"{w.inputs_sql('zipf1')} {plain}"
    out["join_semijoin_reduction"] = f"{w.inputs_sql('lowsel')} {plain}"
    out |= {f"join_{m}_zipf1_range_{p}": f"{w.inputs_sql('zipf1_range')} {plain}" for m in PROFILED for p in PROFILES}
    out["join_hybrid_duplication_total"] = f"{w.inputs_sql('zipf1_range')} {plain}"
    out["join_hybrid_large_hot_set"] = f"{w.inputs_sql('zipf1')} {plain}"
    for x in ("zipf1", "zipf14"):
        out[f"join_double_skew_both_{x}"] = f"{w.inputs_sql(x)}, r2 AS (SELECT k, s_v AS r_v FROM s WHERE s_v % 64 = 0) SELECT k, count(*) AS n FROM r2 JOIN s USING (k) GROUP BY k"
    both = "FROM documents LEFT JOIN labels USING (doc_id)"
    out["join_inner_hybrid_labels"] = "SELECT quality, doc_id FROM documents JOIN labels USING (doc_id)"
    out["join_right_hybrid_labels"] = f"SELECT quality, doc_id {both}"
    out["join_right_anti_hybrid_labels"] = f"SELECT doc_id {both} WHERE quality IS NULL"
    out["join_right_anti_hybrid_events"] = "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT user_id FROM events)"
    out["auto_roles_join"] = "SELECT p_partkey, l_orderkey FROM part JOIN lineitem ON p_partkey = l_partkey"
    out["join_composite_key"] = "WITH r AS (SELECT l_partkey AS p, l_suppkey AS q, count(*) AS n FROM lineitem GROUP BY ALL) SELECT p, q, n, l_orderkey FROM r JOIN lineitem ON p = l_partkey AND q = l_suppkey"
    out["join_string_key"] = "WITH r AS (SELECT lang AS code, count(*) AS docs FROM documents GROUP BY ALL) SELECT code, docs, doc_id FROM r JOIN documents ON code = lang"
    out["join_residual"] = "SELECT o_orderkey, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE l_shipdate > o_orderdate"
    out["join_star"] = "SELECT r_name, count(*) AS line_items FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"
    out["staircase_hot_nodes"] = "SELECT CAST(i AS INTEGER) AS node, CAST(0 AS BIGINT) AS k, CAST(16 - i AS BIGINT) AS c FROM range(8) t(i)"
    out["join_double_skew_events"] = "SELECT o_custkey AS k, o_orderkey AS r_v, event_id AS s_v FROM orders JOIN events ON o_custkey = user_id"
    for x in ("natural", "lowsel"):
        out[f"adaptive_choice_{x}"] = f"""{w.inputs_sql(x)}, asked AS (SELECT DISTINCT node, k FROM s), a AS (SELECT count(*) AS requests, CAST(count(*) FILTER (WHERE k NOT IN (SELECT k FROM r)) AS BIGINT) AS no_match FROM asked)
        SELECT requests, no_match, CASE WHEN no_match <= 0.5 * requests THEN 'query' ELSE 'retrieval' END AS chosen FROM a"""
    return out
