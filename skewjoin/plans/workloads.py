"""Deterministic skewed inputs derived from the given tables, and where their rows lie.

Facts are lineitem's rows in a total order, re-keyed over part's keys by a frequency plan; each has a DuckDB twin for the
oracles. Row numbers come from a distributed sort, ranks meet rows by an equi-join, so nothing runs in one task but the plan
over part's keys.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import load

ORDER = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")
STEP, N = 7919, 8
PLACEMENTS = ("even", "range", "random")
#: workload: (frequencies, placement)
DERIVED = {
    "zipf0": ("zipf:0", "even"), "zipf1": ("zipf:1", "even"), "zipf14": ("zipf:1.4", "even"), "linear0": ("linear0", "even"), "linear1": ("linear1", "even"),
    "zipf1_range": ("zipf:1", "range"), "zipf14_range": ("zipf:1.4", "range"), "zipf1_random": ("zipf:1", "random"), "linear0_range": ("linear0", "range"), "linear1_range": ("linear1", "range"),
}
WORKLOADS = ("natural", *DERIVED, "lowsel")

_KEPT: dict[tuple, DataFrame] = {}


def kept(spark: SparkSession, key: tuple, make) -> DataFrame:
    """A derived input, persisted once for each session."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _KEPT:
        _KEPT[key] = make().persist()
    return _KEPT[key]


def numbered(df: DataFrame, order: tuple[str, ...], name: str = "i") -> DataFrame:
    """Adds the place of each row in a total order, from 0: a range-partitioned sort, then the partitions' sizes."""
    at = df.orderBy(*order).withColumn("__m", F.monotonically_increasing_id()).persist()
    part, place = F.shiftright("__m", 33), F.col("__m").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = at.groupBy(part.alias("__p")).agg(F.count("*").alias("__n"))
    before = sizes.select("__p", (F.sum("__n").over(Window.orderBy("__p")) - F.col("__n")).alias("__before"))  # a row a partition
    return at.withColumn("__p", part).join(F.broadcast(before), "__p").withColumn(name, F.col("__before") + place).drop("__m", "__p", "__before")


def freq_plan(keys: DataFrame, rows: DataFrame | int, kind: str) -> DataFrame:
    """(rank, key, cnt, lo, hi, pos): how often each key occurs and which row numbers it takes; pos is where its rows begin in
    the order by falling frequency. `keys` has one column k, unique; the plan has a row a key. `rows` may be their number."""
    k = keys.select(F.row_number().over(Window.orderBy("k")).cast("long").alias("rank"))
    sizes = keys.agg(F.count("*").alias("K"))
    sizes = sizes.withColumn("N", F.lit(rows).cast("long")) if isinstance(rows, int) else sizes.crossJoin(rows.agg(F.count("*").alias("N")))
    p = k.crossJoin(F.broadcast(sizes))
    everything = Window.partitionBy()
    if kind.startswith("zipf:"):
        w = F.pow(F.col("rank").cast("double"), F.lit(-float(kind[5:])))
        p = p.withColumn("w", w).withColumn("base", F.floor(F.col("N") * F.col("w") / F.sum("w").over(everything) + F.lit(1e-6)).cast("long"))
        p = p.withColumn("left", F.col("N") - F.sum("base").over(everything))
        # one leftover row each to the last ranks, around and around
        extra = F.expr("left div K") + F.when(F.col("K") - F.col("rank") < F.col("left") % F.col("K"), 1).otherwise(0)
        p = p.withColumn("cnt", F.col("base") + extra)
    else:
        u = F.least(F.col("K"), F.floor((F.sqrt(F.lit(8.0) * F.col("N") + 1) - 1) / 2).cast("long"))
        p = p.withColumn("U", u).where(F.col("rank") <= F.col("U"))
        flat = F.when(F.col("U") % 2 == 1, F.expr("(U + 1) div 2")).otherwise(F.expr("U div 2"))
        p = p.withColumn("cnt", flat if kind == "linear0" else F.col("U") - F.col("rank") + 1)
    p = p.withColumn("key", (F.col("rank") - 1) * STEP % F.col("K"))
    p = p.withColumn("hi", F.sum("cnt").over(Window.orderBy("rank"))).withColumn("lo", F.col("hi") - F.col("cnt"))
    p = p.withColumn("pos", F.sum("cnt").over(Window.orderBy(F.desc("cnt"), "key")) - F.col("cnt"))
    return p.withColumn("total", F.sum("cnt").over(everything)).select("rank", "key", "cnt", "lo", "hi", "pos", "total")


def home(placement: str, n: int) -> F.Column:
    within = F.col("i") - F.col("lo")
    if placement == "even":  # a key's rows go round robin
        return F.pmod(within + F.col("key"), F.lit(n)).cast("int")
    if placement == "range":  # equal chunks by falling frequency
        return F.floor((F.col("pos") + within) / F.ceil(F.col("total") / n)).cast("int")
    return F.pmod(F.expr("i * 2654435761 div 65536"), F.lit(n)).cast("int")  # whole numbers: a quotient of doubles rounds up from some 3.4 million rows on


def part_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"))


def fact_parts(rows: int, cores: int, chunk: int) -> int:
    """Partitions of a derived fact: one for each core and ten chunks, but none for less than a chunk."""
    return max(1, min(-(-rows // chunk), max(cores, -(-rows // (10 * chunk)))))


def fact_chunks(spark: SparkSession, sf_dir: str, kind: str, placement: str, chunk: int) -> DataFrame:
    """The frequency plan with a row for each chunk of row numbers from c on, so that no task builds a hot key's whole range. Chunks
    are dealt by row number, since the plan lies in one partition, whose task would make every row."""
    count = load(spark, sf_dir, "lineitem").count()
    plan = freq_plan(part_keys(spark, sf_dir), count, kind).where("cnt > 0")
    placed_by = ("pos", "total") if placement == "range" else ()
    chunks = plan.select("key", "lo", "hi", *placed_by, F.explode(F.sequence(F.col("lo"), F.col("hi") - 1, F.lit(chunk))).alias("c"))
    n_parts = fact_parts(count, spark.sparkContext.defaultParallelism, chunk)
    return chunks.repartitionById(n_parts, F.expr(f"cast(c div {chunk} % {n_parts} as int)"))


def skewed_fact(spark: SparkSession, sf_dir: str, kind: str, placement: str, n: int = N, chunk: int = 100_000, keep: bool = True) -> DataFrame:
    """(node, k, s_v): lineitem's row numbers under new keys. Rows are persisted if `keep`; else only their chunks are, and rows
    are made anew wherever they are read."""

    def chunks() -> DataFrame:
        return fact_chunks(spark, sf_dir, kind, placement, chunk)

    def rows(parts: DataFrame) -> DataFrame:
        ids = parts.withColumn("i", F.explode(F.sequence(F.col("c"), F.least(F.col("c") + chunk - 1, F.col("hi") - 1))))
        return ids.select(home(placement, n).alias("node"), F.col("key").alias("k"), F.col("i").alias("s_v"))

    if keep:
        return kept(spark, (sf_dir, kind, placement, n, chunk), lambda: rows(chunks()))
    return rows(kept(spark, ("chunks", sf_dir, kind, placement, chunk), chunks))


def fact_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with row numbers, for facts that need its columns beside a derived key."""
    return numbered(load(spark, sf_dir, "lineitem"), ORDER)


def natural_fact(spark: SparkSession, sf_dir: str, n: int = N) -> DataFrame:
    l = load(spark, sf_dir, "lineitem")  # noqa: E741
    return l.select(F.pmod("l_orderkey", F.lit(n)).cast("int").alias("node"), F.col("l_partkey").alias("k"), F.col("l_orderkey").alias("s_v"))


def dimension(spark: SparkSession, sf_dir: str, workload: str = "natural") -> DataFrame:
    """(k, r_v) of part; few of its keys for the low-selectivity workload."""
    r = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.col("p_size").cast("long").alias("r_v"))
    return r.where("r_v <= 10") if workload == "lowsel" else r


def inputs(spark: SparkSession, sf_dir: str, workload: str, n: int = N, keep: bool = True) -> tuple[DataFrame, DataFrame]:
    """(r, s) of a workload: r (k, r_v), s (node, k, s_v), derived facts persisted if `keep`."""
    r = dimension(spark, sf_dir, workload)
    if workload in ("natural", "lowsel"):
        return r, natural_fact(spark, sf_dir, n)
    return r, skewed_fact(spark, sf_dir, *DERIVED[workload], n, keep=keep)


def staircase(spark: SparkSession, n: int) -> DataFrame:
    """One key that occurs n, n - 1, ..., 1 times on nodes 0 to n - 1."""
    nodes = spark.range(n).select(F.col("id").cast("int").alias("node"))
    return nodes.select("node", F.lit(0).cast("long").alias("k"), F.explode(F.sequence(F.lit(1).cast("long"), (F.lit(n) - F.col("node")).cast("long"))).alias("s_v"))


def midskew(spark: SparkSession, n: int, keys: int, reps: int) -> DataFrame:
    """Each node holds keys of its own, every one `reps` times."""
    k = spark.range(n * keys).select(F.expr(f"cast(id div {keys} as int)").alias("node"), F.col("id").alias("k"))
    return k.select("node", "k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(reps).cast("long"))).alias("s_v"))


# --- the same inputs for DuckDB -------------------------------------------------------------------------------------


def plan_sql(kind: str) -> str:
    """CTEs up to freq_plan."""
    head = "ranks AS (SELECT row_number() OVER (ORDER BY p_partkey) AS rank FROM part), sizes AS (SELECT (SELECT count(*) FROM part) AS K, (SELECT count(*) FROM lineitem) AS N)"
    if kind.startswith("zipf:"):
        mid = f"""weights AS (SELECT rank, K, N, pow(rank::DOUBLE, -{float(kind[5:])}) AS w FROM ranks, sizes),
        bases AS (SELECT *, CAST(floor(N * w / (SELECT sum(w) FROM weights) + CAST(1e-6 AS DOUBLE)) AS BIGINT) AS base FROM weights),
        spare AS (SELECT *, N - CAST((SELECT sum(base) FROM bases) AS BIGINT) AS rest FROM bases),
        counted AS (SELECT rank, K, base + rest // K + CASE WHEN K - rank < rest % K THEN 1 ELSE 0 END AS cnt FROM spare)"""
    else:
        cnt = "CASE WHEN U % 2 = 1 THEN (U + 1) // 2 ELSE U // 2 END" if kind == "linear0" else "U - rank + 1"
        mid = f"""tops AS (SELECT K, least(K, CAST(floor((sqrt(CAST(8.0 AS DOUBLE) * N + 1) - 1) / 2) AS BIGINT)) AS U FROM sizes),
        counted AS (SELECT rank, K, {cnt} AS cnt FROM ranks, tops WHERE rank <= U)"""
    tail = f"""keyed AS (SELECT rank, (rank - 1) * {STEP} % K AS key, CAST(cnt AS BIGINT) AS cnt FROM counted),
    freq_plan AS (SELECT rank, key, cnt, CAST(sum(cnt) OVER (ORDER BY rank) - cnt AS BIGINT) AS lo, CAST(sum(cnt) OVER (ORDER BY rank) AS BIGINT) AS hi,
        CAST(sum(cnt) OVER (ORDER BY cnt DESC, key) - cnt AS BIGINT) AS pos, CAST(sum(cnt) OVER () AS BIGINT) AS total FROM keyed)"""
    return f"{head}, {mid}, {tail}"


def home_sql(placement: str, n: int) -> str:
    if placement == "even":
        return f"CAST((i - lo + key) % {n} AS INTEGER)"
    if placement == "range":
        return f"CAST((pos + i - lo) // CAST(ceil(total / {n}.0) AS BIGINT) AS INTEGER)"
    return f"CAST(((i * 2654435761) // 65536) % {n} AS INTEGER)"


def inputs_sql(workload: str, n: int = N) -> str:
    """WITH clause that defines r (k, r_v) and s (node, k, s_v)."""
    few = " WHERE p_size <= 10" if workload == "lowsel" else ""
    r = f"r AS (SELECT p_partkey AS k, CAST(p_size AS BIGINT) AS r_v FROM part{few})"
    if workload in ("natural", "lowsel"):
        return f"WITH {r}, s AS (SELECT CAST(l_orderkey % {n} AS INTEGER) AS node, l_partkey AS k, l_orderkey AS s_v FROM lineitem)"
    kind, placement = DERIVED[workload]
    return f"""WITH {r}, {plan_sql(kind)},
    s AS (SELECT {home_sql(placement, n)} AS node, key AS k, i AS s_v FROM (SELECT key, lo, pos, total, unnest(range(lo, hi)) AS i FROM freq_plan WHERE cnt > 0))"""
