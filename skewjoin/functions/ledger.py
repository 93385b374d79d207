"""Received tuples: what each method sends to each node, counted from the data.

A tuple counts 2 half units, a key or a value alone 1; rows that stay on their node but are dealt by hash count too.
Owners are key modulo n. Every ledger has the columns method, node, kind, half_units.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

METHODS = ("hash", "duplication", "retrieval", "query", "hybrid_query", "hybrid_retrieval", "hybrid_duplication", "rebalanced")


def _by(df: DataFrame, node: Column, kind: str, units: Column) -> DataFrame:
    return df.groupBy(node.cast("int").alias("node"), F.lit(kind).alias("kind")).agg(F.sum(units).cast("long").alias("half_units"))


def local_counts(s: DataFrame) -> DataFrame:
    return s.groupBy("node", "k").agg(F.count("*").alias("c"))


def received_ledger(method: str, r: DataFrame, s: DataFrame, n: int, t: int = 0) -> DataFrame:
    """r (k, ...) and s (node, k, ...) -> what every node receives. A ledger of control traffic (hot keys of the rival) is apart."""
    spark = r.sparkSession
    owner = F.pmod("k", F.lit(n))
    c = local_counts(s).where("k is not null")
    copies = r.groupBy("k").agg(F.count("*").alias("m"))
    nodes = spark.range(n).select(F.col("id").cast("int").alias("node"))
    to_owner = _by(r, owner, "r_tuple", F.lit(2))
    hot, cool = c.where(F.col("c") > t), c.where(F.col("c") <= t)
    if method == "hash":
        parts = [to_owner, _by(c, owner, "s_tuple", 2 * F.col("c"))]
    elif method == "duplication":
        parts = [nodes.crossJoin(r.agg((2 * F.count("*")).alias("half_units"))).select("node", F.lit("r_copy").alias("kind"), "half_units")]
    elif method in ("query", "hybrid_query"):
        hot, cool = (c, c.limit(0)) if method == "query" else (hot, cool)
        parts = [to_owner, _by(cool, owner, "s_tuple", 2 * F.col("c")), _by(hot, owner, "request", F.lit(1)), _by(hot, F.col("node"), "answer", F.lit(1))]
    elif method in ("retrieval", "hybrid_retrieval"):
        hot, cool = (c, c.limit(0)) if method == "retrieval" else (hot, cool)
        parts = [to_owner, _by(cool, owner, "s_tuple", 2 * F.col("c")), _by(hot, owner, "request", F.lit(1)), _by(hot.join(copies, "k"), F.col("node"), "answer", 2 * F.col("m"))]
    elif method in ("hybrid_duplication", "rebalanced"):
        keys = hot.select("k").distinct()
        r_hot = r.join(keys, "k", "left_semi").agg((2 * F.count("*")).alias("half_units"))
        parts = [
            _by(r.join(keys, "k", "left_anti"), owner, "r_tuple", F.lit(2)), nodes.crossJoin(r_hot).select("node", F.lit("r_copy").alias("kind"), "half_units"),
            _by(c.join(keys, "k", "left_anti"), owner, "s_tuple", 2 * F.col("c")),
        ]
        if method == "rebalanced":  # hot rows of s are dealt round robin by key and node
            at = s.join(keys, "k", "left_semi").withColumn("i", F.row_number().over(Window.partitionBy("k").orderBy("node", "s_v")) - 1)
            parts.append(_by(at, F.pmod(F.col("i") + F.col("k"), F.lit(n)), "s_respread", F.lit(2)))
    else:
        raise ValueError(f"method must be one of {METHODS}")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select(F.lit(method).alias("method"), "node", "kind", "half_units")


def received_summary(ledger: DataFrame, n: int) -> DataFrame:
    """(method, total_half, max_half): nodes that receive nothing count as 0 in the average over n."""
    by = ledger.groupBy("method", "node").agg(F.sum("half_units").alias("x"))
    return by.groupBy("method").agg(F.sum("x").cast("long").alias("total_half"), F.max("x").cast("long").alias("max_half"))


def load_balance(summary: DataFrame, n: int) -> DataFrame:
    """(method, avg_received, max_received, balance): balance is max over average."""
    avg = F.col("total_half") / (2 * n)
    return summary.select("method", avg.alias("avg_received"), (F.col("max_half") / 2).alias("max_received"), (F.col("max_half") / 2 / avg).alias("balance"))


def network_saving(ours: DataFrame, rival: DataFrame) -> DataFrame:
    """(saving): 1 - our total over the rival's."""
    a = ours.agg(F.sum("total_half").alias("a"))
    return a.crossJoin(rival.agg(F.sum("total_half").alias("b"))).select((1 - F.col("a") / F.col("b")).alias("saving"))


def received_by_threshold(method: str, r: DataFrame, s: DataFrame, n: int, thresholds: list[int]) -> DataFrame:
    """(method, t, hot_keys, hot_rows, total_half) for all thresholds from one set of local counts."""
    spark = r.sparkSession
    ts = spark.createDataFrame([(t,) for t in thresholds], "t long")
    c = local_counts(s).where("k is not null")
    r_rows = r.agg((2 * F.count("*")).alias("r2"))
    hot = F.col("c") > F.col("t")
    if method == "hybrid_query":
        cost = F.when(hot, F.lit(2)).otherwise(2 * F.col("c"))
        per = c.crossJoin(F.broadcast(ts)).groupBy("t").agg(F.count_if(hot).alias("hot_keys"), F.coalesce(F.sum(F.when(hot, F.col("c"))), F.lit(0)).alias("hot_rows"), F.sum(cost).alias("x"))
        out = per.crossJoin(r_rows).select("t", "hot_keys", "hot_rows", (F.col("r2") + F.col("x")).alias("total_half"))
    elif method == "hybrid_duplication":
        key = c.groupBy("k").agg(F.max("c").alias("c"), F.sum("c").alias("rows"))
        m = r.groupBy("k").agg(F.count("*").alias("m"))
        both = key.join(m, "k", "left").crossJoin(F.broadcast(ts))
        copies = F.when(hot, 2 * (n - 1) * F.coalesce("m", F.lit(0))).otherwise(2 * F.col("rows"))
        per = both.groupBy("t").agg(F.count_if(hot).alias("hot_keys"), F.coalesce(F.sum(F.when(hot, F.col("rows"))), F.lit(0)).alias("hot_rows"), F.sum(copies).alias("x"))
        out = per.crossJoin(r_rows).select("t", "hot_keys", "hot_rows", (F.col("r2") + F.col("x")).alias("total_half"))
    else:
        raise ValueError("thresholds matter to hybrid_query and hybrid_duplication")
    return out.select(F.lit(method).alias("method"), "t", F.col("hot_keys").cast("long"), F.col("hot_rows").cast("long"), F.col("total_half").cast("long"))


def redundant_receipts(method: str, r: DataFrame, s: DataFrame, n: int, t: int) -> DataFrame:
    """(method, redundant): copies of r rows at nodes without a row of s for them; the hybrid query join has none by design."""
    c = local_counts(s).where("k is not null")
    hot = c.where(F.col("c") > t)
    nodes = r.sparkSession.range(n).select(F.col("id").cast("int").alias("node"))
    sent = hot.select("node", "k") if method == "hybrid_query" else hot.select("k").distinct().crossJoin(nodes)
    got = r.select("k").join(sent, "k")
    return got.join(c.select("node", "k"), ["node", "k"], "left_anti").agg(F.count("*").alias("redundant")).select(F.lit(method).alias("method"), "redundant")


def build_sizes(r: DataFrame, s: DataFrame, n: int, t: int) -> DataFrame:
    """(method, rows): rows of r in all nodes' tables together."""
    hot = local_counts(s).where(F.col("c") > t).select("k").distinct()
    all_, of_hot = r.agg(F.count("*").alias("a")), r.join(hot, "k", "left_semi").agg(F.count("*").alias("h"))
    one = all_.crossJoin(of_hot)
    rows = F.array(F.struct(F.lit("hybrid_query").alias("method"), F.col("a").alias("rows")), F.struct(F.lit("hybrid_duplication").alias("method"), (F.col("a") + (n - 1) * F.col("h")).alias("rows")), F.struct(F.lit("duplication").alias("method"), (n * F.col("a")).alias("rows")))
    return one.select(F.explode(rows).alias("x")).select("x.*")


def held_rows(s: DataFrame, t: int) -> DataFrame:
    """(node, keys, rows): what a node holds until answers come."""
    return local_counts(s).where(F.col("c") > t).groupBy("node").agg(F.count("*").alias("keys"), F.sum("c").cast("long").alias("rows"))


def null_ratio(r: DataFrame, s: DataFrame) -> DataFrame:
    """(requests, no_match) of the basic query join."""
    asked = local_counts(s).where("k is not null").select("k")
    met = r.select("k").distinct().withColumn("met", F.lit(True))
    return asked.join(met, "k", "left").agg(F.count("*").alias("requests"), F.count_if(F.col("met").isNull()).alias("no_match"))


def count_control(s: DataFrame, n: int, t: int) -> DataFrame:
    """(control_keys): local hot keys that the rival's nodes exchange to agree on a global set."""
    return local_counts(s).where(F.col("c") > t).agg((F.count("*") * (n - 1)).alias("control_keys"))
