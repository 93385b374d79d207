"""Ledgers and measures over the workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import ledger as lg
from ..functions import sweep as sw
from ..model import Cluster
from ..operators import hybrid_query_join
from ..plans import skew
from ..plans import workloads as w
from ..sources import load_hot, save_profile, scratch
from . import joins

N = w.N
WORKLOADS = ("natural", "zipf0", "zipf1", "zipf14", "linear0", "linear1", "zipf1_range", "zipf14_range", "zipf1_random")
BIG_N = 192
SWEPT = ("zipf1", "zipf14", "linear0", "linear1", "zipf1_range", "zipf14_range")
#: To beyond the greatest local count of any table below some 10^9 rows; larger ones double on (see received_by_threshold).
THRESHOLDS = [0, *(1 << i for i in range(31))]


def _ledger(method: str, x: str):
    return lambda spark, sf: lg.received_ledger(method, *w.inputs(spark, sf, x), N, joins.threshold(x))


def _summary(method: str, x: str, n: int):
    return lambda spark, sf: lg.received_summary(lg.received_ledger(method, *w.inputs(spark, sf, x, n), n, 4), n)


def _by_t(method: str, x: str, n: int = N):
    return lambda spark, sf: lg.received_by_threshold(method, *w.inputs(spark, sf, x, n), n, THRESHOLDS)


def balance(spark: SparkSession, sf: str, x: str) -> DataFrame:
    """Load balance of four methods at one workload."""
    r, s = w.inputs(spark, sf, x)
    out = None
    for m in ("hash", "hybrid_duplication", "hybrid_query", "query"):
        one = lg.load_balance(lg.received_summary(lg.received_ledger(m, r, s, N, joins.threshold(x)), N), N)
        out = one if out is None else out.unionByName(one)
    return out


def best_t(spark: SparkSession, sf: str, method: str, x: str) -> DataFrame:
    """The threshold with the least received tuples; of equal ones the least."""
    return _by_t(method, x)(spark, sf).groupBy("method").agg(F.min(F.struct("total_half", "t")).alias("b")).select("method", "b.t", "b.total_half")


def saving(spark: SparkSession, sf: str, x: str) -> DataFrame:
    """Totals of both hybrids, each at its own best threshold of those above 0."""
    parts = [_by_t(m, x)(spark, sf).where("t > 0").groupBy("method").agg(F.min("total_half").alias("total_half")) for m in ("hybrid_query", "hybrid_duplication")]
    return parts[0].unionByName(parts[1])


def size_scaling(spark: SparkSession, sf: str) -> DataFrame:
    """Both hybrids' least totals over thresholds above 0, on half of both sides, on all, and on both doubled (new keys)."""
    r, s = w.inputs(spark, sf, "zipf14_range")
    twice = lambda df: df.unionByName(df.withColumn("k", F.col("k") + 1_000_000_000_000))
    out = None
    for size, r_, s_ in (("half", r.where("k % 2 = 0"), s.where("k % 2 = 0")), ("full", r, s), ("double", twice(r), twice(s))):
        for m in ("hybrid_query", "hybrid_duplication"):
            one = lg.received_by_threshold(m, r_, s_, N, THRESHOLDS).where("t > 0").groupBy("method").agg(F.min("total_half").alias("total_half")).withColumn("size", F.lit(size))
            out = one if out is None else out.unionByName(one)
    return out


def profile_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    counts = lg.local_counts(w.natural_fact(spark, sf))
    path = scratch(spark, "profile")
    save_profile(counts, path)
    return load_hot(spark, path, 4)


def _sketch_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Keys with over 1 % of a node's rows: exact ones, and those the sketch has."""
    _, s = w.inputs(spark, sf, "zipf14")
    exact = skew.local_counts(s, "k", Cluster(N))
    size = s.groupBy("node").agg(F.count("*").alias("rows"))
    heavy = exact.join(size, "node").where(F.col("c") > 0.01 * F.col("rows")).select("node", "k", "c")
    got = skew.local_hot_sketch(s, "k", Cluster(N), 0.001).withColumnRenamed("c", "bound")
    return heavy.join(got, ["node", "k"], "left").select("node", "k", "c", (F.col("bound") >= F.col("c")).alias("bounded"))


def sweep(spark: SparkSession, sf: str, method: str, x: str) -> DataFrame:
    """A run at each of some thresholds: its matches, which never change, beside the ledger's columns; seconds are left to
    `timed_sweep`."""
    r, s = joins.sides(spark, sf, x)
    ts = [1, 16, 256]
    runs = None
    for t in ts:
        one = joins.METHODS[method](r, s, joins.SPEC, t).agg(F.count("*").alias("matches")).select(F.lit(t).cast("long").alias("t"), "matches")
        runs = one if runs is None else runs.unionByName(one)
    return _by_t(method, x)(spark, sf).where(F.col("t").isin(ts)).join(runs, "t")


def timed_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """Both hybrids over thresholds: seconds, each one's best, its sensitivity (greatest over least), and the speedup over the
    rival with both at their best. Seconds, so without an oracle."""
    r, s = joins.sides(spark, sf, "zipf14_range")
    best, rows = {}, []
    for m in ("hybrid_query", "hybrid_duplication"):
        got = sw.sweep_threshold(lambda t, m=m: joins.METHODS[m](r, s, joins.SPEC, t), _by_t(m, "zipf14_range")(spark, sf), [4, 32, 256])
        seconds = {x["t"]: x["seconds"] for x in got.collect()}
        best[m] = min(seconds.values())
        rows += [(m, t, x, sw.sensitivity(list(seconds.values()))[0]) for t, x in seconds.items()]
    gain = sw.speedup(best["hybrid_query"], best["hybrid_duplication"])[0]
    return spark.createDataFrame([(*x, gain) for x in rows], "method string, t long, seconds double, sensitivity double, speedup_over_rival double")


def phase_times(spark: SparkSession, sf: str) -> DataFrame:
    r, s = joins.sides(spark, sf, "zipf14")
    return sw.phase_times(r, s, joins.SPEC, joins.PLACED, 32)


def scalability(spark: SparkSession, sf: str) -> DataFrame:
    """Received tuples a node as the logical cluster grows, hash against hybrid."""
    out = None
    for n in (24, 48, 96, 192):
        r, s = w.inputs(spark, sf, "zipf14", n)
        for m in ("hash", "hybrid_query"):
            one = lg.received_summary(lg.received_ledger(m, r, s, n, 16), n).withColumn("n", F.lit(n))
            out = one if out is None else out.unionByName(one)
    return out


def midskew(spark: SparkSession, sf: str) -> DataFrame:
    """Keys hot at one node each: what both hybrids receive."""
    s = w.midskew(spark, 8, 20, 30)
    r = s.select("k").distinct().withColumn("r_v", F.lit(0).cast("long"))
    parts = [lg.received_ledger(m, r, s, 8, 10).groupBy("method", "kind").agg(F.sum("half_units").cast("long").alias("half_units")) for m in ("hybrid_query", "hybrid_duplication")]
    return parts[0].unionByName(parts[1]).where("half_units > 0")


def queries() -> dict:
    q = {f"ledger_{m}_{x}": _ledger(m, x) for m in lg.METHODS for x in WORKLOADS if (m, x) != ("rebalanced", "natural")}
    q |= {f"received_{m}_{x}_n192": _summary(m, x, BIG_N) for m in ("hash", "query", "hybrid_query", "hybrid_duplication") for x in ("zipf0", "zipf1", "zipf14")}
    q |= {f"received_by_t_{m}_{x}": _by_t(m, x) for m in ("hybrid_query", "hybrid_duplication") for x in ("zipf1", "zipf14", "zipf1_range", "zipf14_range", "linear0", "linear1", "linear0_range", "linear1_range")}
    q |= {f"best_threshold_{m}": (lambda spark, sf, m=m: best_t(spark, sf, m, "zipf1_range")) for m in ("hybrid_query", "hybrid_duplication")}
    q |= {f"balance_{x}": (lambda spark, sf, x=x: balance(spark, sf, x)) for x in ("zipf1", "zipf14")}
    q |= {f"saving_{x}": (lambda spark, sf, x=x: saving(spark, sf, x)) for x in ("zipf1_range", "zipf14_range")}
    q |= {f"redundant_{m}": (lambda spark, sf, m=m: lg.redundant_receipts(m, *w.inputs(spark, sf, "zipf1_range"), N, 16)) for m in ("hybrid_query", "hybrid_duplication")}
    q |= {
        "local_counts_natural": lambda spark, sf: skew.local_counts(w.natural_fact(spark, sf), "k", Cluster(N)),
        "local_counts_sampled": lambda spark, sf: skew.local_counts_sampled(w.natural_fact(spark, sf), "k", Cluster(N), 0.1),
        "local_counts_scan": lambda spark, sf: skew.local_counts_scan(w.inputs(spark, sf, "zipf1")[1], "k", Cluster(N), 1000, ["s_v"]),
        "hot_keys_t4": lambda spark, sf: skew.hot_keys(lg.local_counts(w.natural_fact(spark, sf)), 4),
        "hot_stats_zipf1": lambda spark, sf: skew.hot_stats(lg.local_counts(w.inputs(spark, sf, "zipf1")[1]), 16),
        "global_hot_any": lambda spark, sf: skew.global_hot_keys(lg.local_counts(w.inputs(spark, sf, "zipf1_range")[1]), 16, N),
        "global_hot_total": lambda spark, sf: skew.global_hot_keys(lg.local_counts(w.inputs(spark, sf, "zipf1_range")[1]), 16, N, "total"),
        "top_share_zipf1": lambda spark, sf: skew.top_share(w.inputs(spark, sf, "zipf1")[1], "k"),
        "top_share_zipf14": lambda spark, sf: skew.top_share(w.inputs(spark, sf, "zipf14")[1], "k"),
        "null_ratio_lowsel": lambda spark, sf: lg.null_ratio(*w.inputs(spark, sf, "lowsel")),
        "build_sizes_zipf1": lambda spark, sf: lg.build_sizes(*w.inputs(spark, sf, "zipf1"), N, 16),
        "held_rows_zipf1": lambda spark, sf: lg.held_rows(w.inputs(spark, sf, "zipf1")[1], 16),
        "count_control_zipf1": lambda spark, sf: lg.count_control(w.inputs(spark, sf, "zipf1")[1], N, 16),
        "suggest_threshold": lambda spark, sf: skew.suggest_threshold(lg.local_counts(w.inputs(spark, sf, "zipf1")[1])),
        "profile_roundtrip": profile_roundtrip, "local_hot_sketch": _sketch_recall, "phase_times_hybrid": phase_times, "speedup_over_hash": scalability, "midskew_receipts": midskew, "size_scaling": size_scaling,
        "timed_sweep": timed_sweep,
    }
    q |= {f"sweep_{m}_{x}": (lambda spark, sf, m=m, x=x: sweep(spark, sf, m, x)) for m in ("hybrid_query", "hybrid_duplication") for x in SWEPT}
    return q


# --- SQL ------------------------------------------------------------------------------------------------------------


def _with(x: str, n: int = N) -> str:
    return f"{w.inputs_sql(x, n)}, c AS (SELECT node, k, count(*) AS c FROM s WHERE k IS NOT NULL GROUP BY node, k)"


def ledger_ctes(method: str, t: int, n: int) -> str:
    """CTE `ledger` (method, node, kind, half_units) after r, s, c."""
    own = f"CAST(k % {n} AS INTEGER)"
    to_owner = f"SELECT {own} AS node, 'r_tuple' AS kind, CAST(2 * count(*) AS BIGINT) AS half_units FROM r GROUP BY 1"
    nodes = f"(SELECT CAST(i AS INTEGER) AS node FROM range({n}) q(i))"
    hot, cool = (f"c > {t}", f"c <= {t}") if method.startswith("hybrid") or method == "rebalanced" else ("TRUE", "FALSE")
    s_cool = f"SELECT {own}, 's_tuple', CAST(sum(2 * c) AS BIGINT) FROM c WHERE {cool} GROUP BY 1"
    req = f"SELECT {own}, 'request', CAST(count(*) AS BIGINT) FROM c WHERE {hot} GROUP BY 1"
    parts = {
        "hash": [to_owner, f"SELECT {own}, 's_tuple', CAST(sum(2 * c) AS BIGINT) FROM c GROUP BY 1"],
        "duplication": [f"SELECT node, 'r_copy' AS kind, CAST(2 * (SELECT count(*) FROM r) AS BIGINT) AS half_units FROM {nodes}"],
        "query": [to_owner, s_cool, req, f"SELECT node, 'answer', CAST(count(*) AS BIGINT) FROM c WHERE {hot} GROUP BY 1"],
        "retrieval": [to_owner, s_cool, req, f"SELECT node, 'answer', CAST(2 * count(*) AS BIGINT) FROM c JOIN r USING (k) WHERE {hot} GROUP BY 1"],
    }
    parts["hybrid_query"], parts["hybrid_retrieval"] = parts["query"], parts["retrieval"]
    in_hot = f"k IN (SELECT k FROM c WHERE c > {t})"
    parts["hybrid_duplication"] = [
        f"SELECT {own} AS node, 'r_tuple' AS kind, CAST(2 * count(*) AS BIGINT) AS half_units FROM r WHERE NOT {in_hot} GROUP BY 1",
        f"SELECT node, 'r_copy', CAST(2 * (SELECT count(*) FROM r WHERE {in_hot}) AS BIGINT) FROM {nodes}",
        f"SELECT {own}, 's_tuple', CAST(sum(2 * c) AS BIGINT) FROM c WHERE NOT {in_hot} GROUP BY 1",
    ]
    parts["rebalanced"] = [
        *parts["hybrid_duplication"],
        f"SELECT CAST((i + k) % {n} AS INTEGER), 's_respread', CAST(2 * count(*) AS BIGINT) FROM (SELECT k, row_number() OVER (PARTITION BY k ORDER BY node, s_v) - 1 AS i FROM s WHERE {in_hot}) GROUP BY 1",
    ]
    return f"ledger AS (SELECT '{method}' AS method, node, kind, half_units FROM ({' UNION ALL '.join(parts[method])}))"


SUMMARY = "SELECT method, CAST(sum(x) AS BIGINT) AS total_half, CAST(max(x) AS BIGINT) AS max_half FROM (SELECT method, node, sum(half_units) AS x FROM ledger GROUP BY 1, 2) GROUP BY 1"


def by_t_sql(method: str, x: str, n: int = N) -> str:
    """CTE-free select (method, t, hot_keys, hot_rows, total_half)."""
    ts = f"(SELECT unnest({THRESHOLDS})::BIGINT AS t) ts"
    r2 = "(SELECT 2 * count(*) FROM r)"
    if method == "hybrid_query":
        return f"SELECT '{method}' AS method, t, CAST(count(*) FILTER (WHERE c > t) AS BIGINT) AS hot_keys, CAST(coalesce(sum(c) FILTER (WHERE c > t), 0) AS BIGINT) AS hot_rows, CAST({r2} + sum(CASE WHEN c > t THEN 2 ELSE 2 * c END) AS BIGINT) AS total_half FROM c, {ts} GROUP BY t"
    key = "(SELECT k, max(c) AS c, sum(c) AS n FROM c GROUP BY k)"
    return f"SELECT '{method}' AS method, t, CAST(count(*) FILTER (WHERE c > t) AS BIGINT) AS hot_keys, CAST(coalesce(sum(n) FILTER (WHERE c > t), 0) AS BIGINT) AS hot_rows, CAST({r2} + sum(CASE WHEN c > t THEN {2 * (n - 1)} * coalesce(m, 0) ELSE 2 * n END) AS BIGINT) AS total_half FROM {key} LEFT JOIN (SELECT k, count(*) AS m FROM r GROUP BY k) USING (k), {ts} GROUP BY t"


def oracle_sql() -> dict[str, str]:
    out = {f"ledger_{m}_{x}": f"{_with(x)}, {ledger_ctes(m, joins.threshold(x), N)} SELECT * FROM ledger" for m in lg.METHODS for x in WORKLOADS if (m, x) != ("rebalanced", "natural")}
    out |= {f"received_{m}_{x}_n192": f"{_with(x, BIG_N)}, {ledger_ctes(m, 4, BIG_N)} {SUMMARY}" for m in ("hash", "query", "hybrid_query", "hybrid_duplication") for x in ("zipf0", "zipf1", "zipf14")}
    out |= {f"received_by_t_{m}_{x}": f"{_with(x)} {by_t_sql(m, x)}" for m in ("hybrid_query", "hybrid_duplication") for x in ("zipf1", "zipf14", "zipf1_range", "zipf14_range", "linear0", "linear1", "linear0_range", "linear1_range")}
    for m in ("hybrid_query", "hybrid_duplication"):
        out[f"best_threshold_{m}"] = f"{_with('zipf1_range')}, b AS ({by_t_sql(m, 'zipf1_range')}) SELECT method, t, total_half FROM b ORDER BY total_half, t LIMIT 1"
    for m in ("hybrid_query", "hybrid_duplication"):
        for x in SWEPT:
            out[f"sweep_{m}_{x}"] = f"{_with(x)}, b AS ({by_t_sql(m, x)}) SELECT *, (SELECT count(*) FROM r JOIN s ON r.k = s.k) AS matches FROM b WHERE t IN (1, 16, 256)"
    for x in ("zipf1_range", "zipf14_range"):
        both = " UNION ALL ".join(f"({by_t_sql(m, x)})" for m in ("hybrid_query", "hybrid_duplication"))
        out[f"saving_{x}"] = f"{_with(x)}, b AS ({both}) SELECT method, min(total_half) AS total_half FROM b WHERE t > 0 GROUP BY method"
    for x in ("zipf1", "zipf14"):
        avg = f"CAST(total_half AS DOUBLE) / {2 * N}"
        parts = " UNION ALL ".join(f"SELECT method, {avg} AS avg_received, CAST(max_half AS DOUBLE) / 2 AS max_received, CAST(max_half AS DOUBLE) / 2 / ({avg}) AS balance FROM (WITH {ledger_ctes(m, joins.threshold(x), N)} {SUMMARY})" for m in ("hash", "hybrid_duplication", "hybrid_query", "query"))
        out[f"balance_{x}"] = f"{_with(x)} {parts}"
    parts = []
    again = "SELECT k, {} FROM {} UNION ALL SELECT k + 1000000000000 AS k, {} FROM {}"
    for size, few in (("half", " WHERE k % 2 = 0"), ("full", ""), ("double", "")):
        r2, s2 = (again.format(c, t, c, t) for c, t in (("r_v", "r"), ("node", "s"))) if size == "double" else (f"SELECT * FROM r{few}", f"SELECT * FROM s{few}")
        head = f"{w.inputs_sql('zipf14_range')}, r2 AS ({r2}), c AS (SELECT node, k, count(*) AS c FROM ({s2}) GROUP BY node, k)"
        for m in ("hybrid_query", "hybrid_duplication"):
            parts.append(f"SELECT method, min(total_half) AS total_half, '{size}' AS size FROM ({head} {by_t_sql(m, 'zipf14_range').replace('FROM r)', 'FROM r2)').replace('FROM r GROUP', 'FROM r2 GROUP')}) WHERE t > 0 GROUP BY method")
    out["size_scaling"] = " UNION ALL ".join(parts)
    z = _with("zipf1")
    out["redundant_hybrid_query"] = "SELECT 'hybrid_query' AS method, CAST(0 AS BIGINT) AS redundant"
    out["redundant_hybrid_duplication"] = f"{_with('zipf1_range')}, h AS (SELECT DISTINCT k FROM c WHERE c > 16), sent AS (SELECT k, i AS node FROM h, range({N}) q(i)) SELECT 'hybrid_duplication' AS method, count(*) AS redundant FROM r JOIN sent USING (k) WHERE NOT EXISTS (SELECT 1 FROM c WHERE c.k = sent.k AND c.node = sent.node)"
    out["local_counts_natural"] = f"{_with('natural')} SELECT node, k, c FROM c"
    out["local_counts_scan"] = f"{w.inputs_sql('zipf1')} SELECT node, k, count(*) AS c FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY s_v) AS i FROM s) WHERE i <= 1000 GROUP BY node, k"
    out["hot_keys_t4"] = out["profile_roundtrip"] = f"{_with('natural')} SELECT node, k, c FROM c WHERE c > 4"
    out["hot_stats_zipf1"] = f"{z} SELECT node, CAST(count(*) FILTER (WHERE c > 16) AS BIGINT) AS hot_keys, CAST(coalesce(sum(c) FILTER (WHERE c > 16), 0) AS BIGINT) AS hot_rows FROM c GROUP BY node"
    out["global_hot_any"] = f"{_with('zipf1_range')} SELECT DISTINCT k FROM c WHERE c > 16"
    out["global_hot_total"] = f"{_with('zipf1_range')} SELECT k FROM c GROUP BY k HAVING sum(c) > {16 * N}"
    for x in ("zipf1", "zipf14"):
        out[f"top_share_{x}"] = f"{w.inputs_sql(x)}, b AS (SELECT k, count(*) AS c FROM s GROUP BY k) SELECT (SELECT CAST(sum(c) AS BIGINT) FROM (SELECT c FROM b ORDER BY c DESC, k LIMIT 10)) AS top_rows, (SELECT CAST(sum(c) AS BIGINT) FROM b) AS all_rows"
    out["null_ratio_lowsel"] = f"{_with('lowsel')} SELECT count(*) AS requests, CAST(count(*) FILTER (WHERE k NOT IN (SELECT k FROM r)) AS BIGINT) AS no_match FROM c"
    out["build_sizes_zipf1"] = f"{z}, a AS (SELECT (SELECT count(*) FROM r) AS a, (SELECT count(*) FROM r WHERE k IN (SELECT k FROM c WHERE c > 16)) AS h) SELECT 'hybrid_query' AS method, a AS rows FROM a UNION ALL SELECT 'hybrid_duplication', a + {N - 1} * h FROM a UNION ALL SELECT 'duplication', {N} * a FROM a"
    out["held_rows_zipf1"] = f"{z} SELECT node, count(*) AS keys, CAST(sum(c) AS BIGINT) AS rows FROM c WHERE c > 16 GROUP BY node"
    out["count_control_zipf1"] = f"{z} SELECT count(*) * {N - 1} AS control_keys FROM c WHERE c > 16"
    ts = f"(SELECT unnest({[0, *(1 << i for i in range(20))]})::BIGINT AS t)"
    out["suggest_threshold"] = f"{z} SELECT t, CAST(sum(CASE WHEN c > t THEN 2 ELSE c END) AS DOUBLE) AS cost FROM c, {ts} GROUP BY t"
    out["midskew_receipts"] = "SELECT * FROM (VALUES ('hybrid_query', 'r_tuple', 320::BIGINT), ('hybrid_query', 'request', 160::BIGINT), ('hybrid_query', 'answer', 160::BIGINT), ('hybrid_duplication', 'r_copy', 2560::BIGINT)) v(method, kind, half_units)"
    size = "size AS (SELECT node, count(*) AS rows FROM s GROUP BY node)"
    out["local_hot_sketch"] = f"{_with('zipf14')}, {size} SELECT node, k, c, TRUE AS bounded FROM c JOIN size USING (node) WHERE c > 0.01 * rows"
    parts = []
    for n in (24, 48, 96, 192):
        for m in ("hash", "hybrid_query"):
            parts.append(f"SELECT method, total_half, max_half, {n} AS n FROM ({_with('zipf14', n)}, {ledger_ctes(m, 16, n)} {SUMMARY})")
    out["speedup_over_hash"] = " UNION ALL ".join(parts)
    return out
