"""The surrounding operators over the given tables, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, WindowSpec
from pyspark.sql import functions as F

from ..functions import ledger as lg
from ..functions import udx
from ..operators.relational import asof_join, interval_join, range_join, top_per_key
from ..plans import workloads as w
from ..sources import bucketed, load, partitioned, register_views, roundtrip

ALL: dict[str, tuple] = {}


def _add(name: str, make, sql: str | None) -> None:
    ALL[name] = (make, sql)


def _t(name: str, f):
    return lambda spark, sf: f(load(spark, sf, name))


# scans and sinks
_add("scan_parquet_pruned", _t("lineitem", lambda d: d.where("l_quantity > 45").select("l_orderkey", "l_partkey")), "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity > 45")
_O = ("o_orderkey", "o_custkey", "o_orderpriority")
for _kind in ("csv", "json", "orc", "parquet"):
    _add(f"scan_roundtrip_{_kind}", _t("orders", lambda d, k=_kind: roundtrip(d.select(*_O), k)), f"SELECT {', '.join(_O)} FROM orders")
_add("scan_roundtrip_partitioned", _t("orders", lambda d: partitioned(d.select(*_O), "o_orderpriority")), f"SELECT {', '.join(_O)} FROM orders")
_add("scan_roundtrip_bucketed", _t("orders", lambda d: bucketed(d.select(*_O), "o_custkey", 8)), f"SELECT {', '.join(_O)} FROM orders")

# projections and filters
_P = "(p_size BETWEEN 5 AND 20 AND p_brand <> 'Brand#11' OR p_type LIKE '%STEEL%') AND p_name IS NOT NULL AND p_size NOT IN (7, 9) AND p_retailprice >= 900"
_add("filter_predicates", _t("part", lambda d: d.where(_P).where(F.col("p_name").rlike("^[a-zA-Z]")).select("p_partkey")), f"SELECT p_partkey FROM part WHERE {_P} AND regexp_matches(p_name, '^[a-zA-Z]')")
_add(
    "project_case_coalesce",
    _t("orders", lambda d: d.select("o_orderkey", F.when(F.col("o_orderstatus") == "F", "done").when(F.col("o_orderstatus") == "O", "open").otherwise("part").alias("state"), F.coalesce(F.expr("nullif(o_custkey, 3)"), F.lit(-1)).alias("cust"), F.col("o_orderkey").cast("string").alias("text"))),
    "SELECT o_orderkey, CASE o_orderstatus WHEN 'F' THEN 'done' WHEN 'O' THEN 'open' ELSE 'part' END AS state, coalesce(nullif(o_custkey, 3), -1) AS cust, CAST(o_orderkey AS VARCHAR) AS text FROM orders",
)

# joins
_add("join_cross", lambda spark, sf: load(spark, sf, "region").select("r_regionkey").crossJoin(load(spark, sf, "nation").select("n_nationkey")), "SELECT r_regionkey, n_nationkey FROM region, nation")
_add("join_nested_loop", lambda spark, sf: load(spark, sf, "nation").join(F.broadcast(load(spark, sf, "region")), F.expr("n_nationkey < r_regionkey")).select("n_nationkey", "r_regionkey"), "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_nationkey < r_regionkey")
_add("join_range", lambda spark, sf: range_join(load(spark, sf, "orders").select(F.col("o_orderkey").alias("i")), w.freq_plan(w.part_keys(spark, sf), load(spark, sf, "lineitem"), "zipf:1").select("key", "lo", "hi"), "i", "lo", "hi", 64).select("i", "key"),
     f"WITH {w.plan_sql('zipf:1')} SELECT o_orderkey AS i, key FROM orders JOIN freq_plan ON lo <= o_orderkey AND o_orderkey < hi")
_add("freq_plan_zipf14", lambda spark, sf: w.freq_plan(w.part_keys(spark, sf), load(spark, sf, "lineitem"), "zipf:1.4"), f"WITH {w.plan_sql('zipf:1.4')} SELECT rank, key, cnt, lo, hi, pos, total FROM freq_plan")
_add("row_numbers", lambda spark, sf: w.fact_rows(spark, sf).select("i", "l_orderkey", "l_partkey"), f"SELECT row_number() OVER (ORDER BY {', '.join(w.ORDER)}) - 1 AS i, l_orderkey, l_partkey FROM lineitem")


def _interval(spark: SparkSession, sf: str) -> DataFrame:
    e = load(spark, sf, "events")
    a, b = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta")), e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return interval_join(a, b, "user_id", "ta", "tb", 86400).select("user_id", "a", "b")


_add("join_interval_time", _interval, "SELECT x.user_id, x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id WHERE x.event_type = 'click' AND y.event_type = 'purchase' AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 86400 SECOND")


def _asof(spark: SparkSession, sf: str) -> DataFrame:
    e = load(spark, sf, "events")
    right = e.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("event_id"))
    return asof_join(e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("id")), right, "user_id", "ts", ["id"], ["event_id"]).select("id", "last_event_id")


_add("join_asof", _asof, "WITH r AS (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) SELECT l.event_id AS id, r.event_id AS last_event_id FROM (SELECT * FROM events WHERE event_type = 'purchase') l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts")
_add("join_lateral_topk", _t("orders", lambda d: top_per_key(d.select("o_custkey", "o_orderkey", "o_totalprice"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 2).select("o_custkey", "o_orderkey")),
     "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")


def _nullsafe(spark: SparkSession, sf: str) -> DataFrame:
    """Null keys that match each other; both sides are counted by key first, so a hot null key is one row."""
    o = load(spark, sf, "orders").groupBy(F.expr("nullif(o_custkey, 5)").alias("k")).agg(F.count("*").alias("n"))
    c = load(spark, sf, "customer").groupBy(F.expr("nullif(c_custkey, 7)").alias("k")).agg(F.count("*").alias("m"))
    return o.alias("a").join(c.alias("b"), F.expr("a.k <=> b.k")).agg(F.sum(F.col("n") * F.col("m")).cast("long").alias("n"))


def _lateral_sql(spark: SparkSession, sf: str) -> DataFrame:
    register_views(spark, sf)
    return spark.sql("SELECT n_name, x.c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 2) x")


_add("join_lateral_sql", _lateral_sql, "SELECT n_name, c_custkey FROM nation JOIN customer ON c_nationkey = n_nationkey QUALIFY row_number() OVER (PARTITION BY n_nationkey ORDER BY c_custkey) <= 2")
_add("join_nullsafe", lambda spark, sf: _nullsafe(spark, sf),
     "WITH o AS (SELECT nullif(o_custkey, 5) AS k, count(*) AS n FROM orders GROUP BY 1), c AS (SELECT nullif(c_custkey, 7) AS k, count(*) AS n FROM customer GROUP BY 1) SELECT CAST(sum(o.n * c.n) AS BIGINT) AS n FROM o JOIN c ON o.k IS NOT DISTINCT FROM c.k")

# aggregations
_add("agg_basic", _t("lineitem", lambda d: d.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.min("l_orderkey").alias("lo"), F.max("l_orderkey").alias("hi"), F.sum("l_linenumber").alias("total"), F.count_if(F.col("l_linenumber") > 3).alias("late"))),
     "SELECT l_returnflag, l_linestatus, count(*) AS n, min(l_orderkey) AS lo, max(l_orderkey) AS hi, CAST(sum(l_linenumber) AS BIGINT) AS total, CAST(count(*) FILTER (WHERE l_linenumber > 3) AS BIGINT) AS late FROM lineitem GROUP BY ALL")
_add("agg_having", _t("lineitem", lambda d: d.groupBy("l_partkey").agg(F.count("*").alias("c")).where("c > 35")), "SELECT l_partkey, count(*) AS c FROM lineitem GROUP BY 1 HAVING count(*) > 35")
_add("agg_distinct", lambda spark, sf: w.natural_fact(spark, sf).groupBy("node").agg(F.countDistinct("k").alias("u")), f"SELECT CAST(l_orderkey % {w.N} AS INTEGER) AS node, count(DISTINCT l_partkey) AS u FROM lineitem GROUP BY 1")


def _two_ledgers(spark: SparkSession, sf: str) -> DataFrame:
    r, s = w.inputs(spark, sf, "natural")
    return lg.received_ledger("hash", r, s, w.N).unionByName(lg.received_ledger("query", r, s, w.N))


def _ledgers_sql() -> str:
    from .measures import _with, ledger_ctes

    return f"{_with('natural')}, l AS (SELECT * FROM (WITH {ledger_ctes('hash', 0, w.N)} SELECT * FROM ledger) UNION ALL SELECT * FROM (WITH {ledger_ctes('query', 0, w.N)} SELECT * FROM ledger))"


_SUM = "CAST(sum(half_units) AS BIGINT) AS x"
for _how in ("rollup", "cube"):
    _add(f"agg_{_how}", lambda spark, sf, h=_how: getattr(_two_ledgers(spark, sf), h)("method", "kind").agg(F.sum("half_units").alias("x")), f"{_ledgers_sql()} SELECT method, kind, {_SUM} FROM l GROUP BY {_how.upper()} (method, kind)")
_add("agg_grouping_sets", lambda spark, sf: _two_ledgers(spark, sf).groupingSets([["method"], ["kind"], []], "method", "kind").agg(F.sum("half_units").alias("x"), F.grouping_id().cast("long").alias("g")),
     f"{_ledgers_sql()} SELECT method, kind, {_SUM}, CAST(grouping(method, kind) AS BIGINT) AS g FROM l GROUP BY GROUPING SETS ((method), (kind), ())")
_add("agg_pivot", lambda spark, sf: _two_ledgers(spark, sf).groupBy("node").pivot("method", ["hash", "query"]).agg(F.sum("half_units")), f"{_ledgers_sql()} SELECT node, CAST(sum(half_units) FILTER (WHERE method = 'hash') AS BIGINT) AS hash, CAST(sum(half_units) FILTER (WHERE method = 'query') AS BIGINT) AS query FROM l GROUP BY node")
_add("agg_min_max_by", _t("orders", lambda d: d.groupBy("o_orderpriority").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))),
     "SELECT o_orderpriority, arg_min(o_orderkey, {'a': o_totalprice, 'b': o_orderkey}) AS cheapest, arg_max(o_orderkey, {'a': o_totalprice, 'b': o_orderkey}) AS dearest FROM orders GROUP BY 1")
_add("agg_collect", _t("orders", lambda d: d.groupBy("o_custkey").agg(F.to_json(F.sort_array(F.collect_list("o_orderkey"))).alias("orders"))), "SELECT o_custkey, CAST(to_json(list(o_orderkey ORDER BY o_orderkey)) AS VARCHAR) AS orders FROM orders GROUP BY 1")
_add("agg_approx_distinct", _t("lineitem", lambda d: d.agg(F.approx_count_distinct("l_partkey", 0.02).alias("keys"))), None)
_add("agg_approx_percentile", _t("lineitem", lambda d: d.agg(F.approx_percentile("l_quantity", [0.1, 0.5, 0.9], 1000).alias("q"))), None)
_add("agg_sketch", _t("lineitem", lambda d: d.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("keys"), F.length(F.count_min_sketch("l_partkey", F.lit(0.01), F.lit(0.99), F.lit(7))).alias("bytes"))), None)

# windows


def _ev() -> WindowSpec:
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _full() -> WindowSpec:
    return _ev().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


_SQL_EV = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
_FREQ = _t("lineitem", lambda d: d.groupBy("l_suppkey").agg(F.count("*").alias("c")))

def _ranked(function: str, ties: bool):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        by = Window.partitionBy(F.pmod("l_suppkey", F.lit(4))).orderBy(F.desc("c"), *([] if ties else ["l_suppkey"]))
        f = F.ntile(8) if function == "ntile" else getattr(F, function)()
        x = f.over(by)
        return _FREQ(spark, sf).select("l_suppkey", "c", (x if function == "percent_rank" else x.cast("long")).alias("x"))

    return run


for _f, _ties in (("row_number", False), ("rank", True), ("dense_rank", True), ("ntile", False), ("percent_rank", True)):
    _call = "ntile(8)" if _f == "ntile" else f"{_f}()"
    _add(f"win_{_f}", _ranked(_f, _ties), f"WITH f AS (SELECT l_suppkey, count(*) AS c FROM lineitem GROUP BY 1) SELECT l_suppkey, c, {_call} OVER (PARTITION BY l_suppkey % 4 ORDER BY c DESC{'' if _ties else ', l_suppkey'}) AS x FROM f")
_add("win_lag_lead", _t("events", lambda d: d.select("event_id", F.lag("event_id").over(_ev()).alias("before"), F.lead("event_id", 2, -1).over(_ev()).alias("after"))), f"SELECT event_id, lag(event_id) {_SQL_EV} AS before, lead(event_id, 2, -1) {_SQL_EV} AS after FROM events")
_add("win_first_last", _t("events", lambda d: d.select("event_id", F.first("event_id").over(_full()).alias("first"), F.last("event_id").over(_full()).alias("last"))),
     "SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
_add("win_rows_frame", _t("events", lambda d: d.select("event_id", F.count("*").over(_ev().rowsBetween(-2, 0)).alias("n"), F.min("event_id").over(_ev().rowsBetween(-2, 0)).alias("least"))), "SELECT event_id, count(*) OVER w AS n, min(event_id) OVER w AS least FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
_add("win_range_frame", _t("events", lambda d: d.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("n"))),
     "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
_add("win_cumulative", (lambda spark, sf: _FREQ(spark, sf).select("l_suppkey", F.sum("c").over(Window.partitionBy(F.pmod("l_suppkey", F.lit(4))).orderBy("l_suppkey").rowsBetween(Window.unboundedPreceding, 0)).alias("x"))),
     "WITH f AS (SELECT l_suppkey, count(*) AS c FROM lineitem GROUP BY 1) SELECT l_suppkey, CAST(sum(c) OVER (PARTITION BY l_suppkey % 4 ORDER BY l_suppkey) AS BIGINT) AS x FROM f")
_add("win_local_count", lambda spark, sf: w.natural_fact(spark, sf).select("node", "k", "s_v", F.count("*").over(Window.partitionBy("node", "k")).alias("c")), f"{w.inputs_sql('natural')} SELECT node, k, s_v, count(*) OVER (PARTITION BY node, k) AS c FROM s")

# sorts and limits
_K = "SELECT l_partkey, count(*) AS c FROM lineitem GROUP BY 1"
_add("sort_multi", _t("orders", lambda d: d.select("o_custkey", "o_orderkey").orderBy(F.desc("o_custkey"), "o_orderkey")), "SELECT o_custkey, o_orderkey FROM orders")
_add("topk_hot_keys", _t("lineitem", lambda d: d.groupBy("l_partkey").agg(F.count("*").alias("c")).orderBy(F.desc("c"), "l_partkey").limit(10)), f"{_K} ORDER BY c DESC, l_partkey LIMIT 10")
_add("topk_per_node", lambda spark, sf: top_per_key(lg.local_counts(w.natural_fact(spark, sf)), ["node"], [F.desc("c"), F.asc("k")], 3), f"{w.inputs_sql('natural')}, c AS (SELECT node, k, count(*) AS c FROM s GROUP BY 1, 2) SELECT node, k, c FROM c QUALIFY row_number() OVER (PARTITION BY node ORDER BY c DESC, k) <= 3")
_add("limit_offset", _t("lineitem", lambda d: d.groupBy("l_partkey").agg(F.count("*").alias("c")).orderBy(F.desc("c"), "l_partkey").offset(5).limit(10)), f"{_K} ORDER BY c DESC, l_partkey LIMIT 10 OFFSET 5")


# sets
def _sets(operation: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        a = load(spark, sf, "orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k"))
        b = load(spark, sf, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("k"))
        return {"union": lambda: a.union(b).distinct(), "union_all": lambda: a.unionByName(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b.unionAll(b)), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[operation]()

    return run


_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "SELECT c_custkey AS k FROM customer WHERE c_mktsegment = 'BUILDING'"
for _op in ("union", "union_all", "intersect", "intersect_all", "except", "except_all"):
    _second = f"(({_B}) UNION ALL ({_B}))" if _op == "intersect_all" else f"({_B})"
    _add(f"set_{_op}", _sets(_op), f"({_A}) {_op.upper().replace('_', ' ')} {_second}")

# functions
_add("fn_string", _t("documents", lambda d: d.select("doc_id", F.concat_ws("-", "lang", "source").alias("tag"), F.substring("text", 1, 12).alias("head"), F.length("text").alias("n"), F.size(F.split("source", "r")).cast("long").alias("parts"), F.regexp_replace("source", "[0-9]+", "#").alias("kind"), F.lower(F.col("lang")).alias("low"))),
     "SELECT doc_id, concat_ws('-', lang, source) AS tag, substring(text, 1, 12) AS head, CAST(length(text) AS INTEGER) AS n, len(string_split(source, 'r')) AS parts, regexp_replace(source, '[0-9]+', '#', 'g') AS kind, lower(lang) AS low FROM documents")
_add("fn_date", _t("orders", lambda d: d.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.datediff(F.lit("2000-01-01").cast("date"), F.to_date("o_orderdate")).cast("long").alias("days"), F.date_format(F.date_add(F.to_date("o_orderdate"), 10), "yyyy-MM-dd").alias("later"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"))),
     "SELECT o_orderkey, year(o_orderdate) AS y, datediff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01') AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY, '%Y-%m-%d') AS later, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
_add("fn_math", _t("lineitem", lambda d: d.select("l_orderkey", "l_partkey", F.pmod("l_partkey", F.lit(7)).alias("m"), F.expr("l_partkey div 7").alias("q"), F.ceil("l_quantity").alias("up"), F.floor("l_quantity").alias("down"), F.greatest("l_orderkey", "l_partkey").alias("big"))),
     "SELECT l_orderkey, l_partkey, l_partkey % 7 AS m, l_partkey // 7 AS q, CAST(ceil(l_quantity) AS BIGINT) AS up, CAST(floor(l_quantity) AS BIGINT) AS down, greatest(l_orderkey, l_partkey) AS big FROM lineitem")
_add("fn_array", _t("embeddings", lambda d: d.select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.element_at("embedding", 1).cast("double"), 4).alias("first"))),
     "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(CAST(embedding[1] AS DOUBLE), 4) AS first FROM embeddings")
_add("fn_explode", _t("part", lambda d: d.select("p_partkey", F.explode(F.sequence(F.lit(0).cast("long"), F.pmod("p_size", F.lit(4)).cast("long"))).alias("salt"))), "SELECT p_partkey, unnest(range(0, p_size % 4 + 1)) AS salt FROM part")
_add("fn_map", _t("orders", lambda d: d.groupBy("o_orderpriority").agg(F.map_from_entries(F.collect_set(F.struct("o_orderstatus", F.lit(1)))).alias("m")).select("o_orderpriority", F.size("m").cast("long").alias("n"), F.coalesce(F.element_at("m", "F"), F.lit(0)).cast("long").alias("f"))),
     "SELECT o_orderpriority, count(DISTINCT o_orderstatus) AS n, CAST(max(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END) AS BIGINT) AS f FROM orders GROUP BY 1")
_add("fn_json", _t("events", lambda d: d.select("event_id", F.length(F.get_json_object("props", "$")).isNotNull().alias("valid"), F.size(F.json_object_keys("props")).cast("long").alias("n"))), "SELECT event_id, json_valid(props) AS valid, CAST(len(json_keys(props)) AS BIGINT) AS n FROM events")
_add("fn_hash_dest", _t("lineitem", lambda d: d.groupBy(F.pmod("l_partkey", F.lit(8)).cast("int").alias("dest")).agg(F.count("*").alias("n"))), "SELECT CAST(l_partkey % 8 AS INTEGER) AS dest, count(*) AS n FROM lineitem GROUP BY 1")
_add("fn_file_metadata", _t("orders", lambda d: d.select(F.col("_metadata.file_name").alias("file")).groupBy("file").agg(F.count("*").alias("n"))), "SELECT 'orders.parquet' AS file, count(*) AS n FROM orders")
_add("sample_deterministic", _t("orders", lambda d: d.where(F.pmod(F.xxhash64("o_orderkey"), F.lit(100)) < 10).select("o_orderkey")), None)


# Python functions for SQL users
def _udtf(spark: SparkSession, sf: str) -> DataFrame:
    udx.register(spark)
    return spark.sql("SELECT t FROM thresholds(1, 64)")


_add("udtf_thresholds", _udtf, "SELECT CAST(pow(2, i) AS BIGINT) AS t FROM range(7) q(i)")
_add("udf_scalar_arrow", _t("lineitem", lambda d: d.select(udx.owner_of("l_partkey", F.lit(8)).alias("dest")).groupBy("dest").agg(F.count("*").alias("n"))), "SELECT CAST(l_partkey % 8 AS INTEGER) AS dest, count(*) AS n FROM lineitem GROUP BY 1")
_add("udaf_balance", lambda spark, sf: lg.received_ledger("hash", *w.inputs(spark, sf, "natural"), w.N).groupBy("node").agg(F.sum("half_units").cast("double").alias("x")).agg(F.round(udx.balance("x"), 6).alias("balance")),
     f"{_ledgers_sql()} SELECT round(max(x) / avg(x), 6) AS balance FROM (SELECT node, CAST(sum(half_units) AS DOUBLE) AS x FROM l WHERE method = 'hash' GROUP BY node)")


def queries() -> dict:
    return {k: make for k, (make, _) in ALL.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in ALL.items() if sql}
