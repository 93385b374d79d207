"""Local skew: how often a key occurs at a node, and which keys are hot there (more than t times)."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..sources import settled

COUNT = "__c"


@dataclass(frozen=True)
class HotSet:
    """The keys hot at each node, (node, key columns, count), and what is known of them: their number, whether they fit a
    broadcast, whether the counts are exact, whether every known key of s is among them (t = 0)."""

    df: DataFrame
    rows: int
    small: bool
    exact: bool
    complete: bool


def counts_of(b: DataFrame, spec: JoinSpec, skew: DataFrame | None) -> DataFrame:
    """(node, key columns, count): a given profile's, or else s's own, summed in part at home and then by node and key."""
    if skew is None:
        return b.groupBy(NODE, *spec.keys).agg(F.count(F.lit(1)).alias(COUNT))
    names = [y for _, y in spec.on]
    names = ["k"] if len(names) == 1 and names[0] not in skew.columns else names
    known = skew.select(F.col("node").cast("int").alias(NODE), *[F.col(x).alias(k) for x, k in zip(names, spec.keys, strict=True)], F.col("c").cast("long").alias(COUNT))
    return known.dropna(subset=spec.keys).groupBy(NODE, *spec.keys).agg(F.sum(COUNT).alias(COUNT))


def hot_set(b: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> HotSet:
    """Keys whose local count is above t (strictly), of rows b (node, known keys, ...) or of a profile. One job writes and
    measures them."""
    if isinstance(skew, HotSet):
        return skew
    hot = settled(counts_of(b, spec, skew).where(F.col(COUNT) > t), "hot")
    return HotSet(hot.df, hot.rows, hot.size <= cl.broadcast_limit, skew is None, skew is None and t <= 0)


def local_counts(s: DataFrame, key: str, cl: Cluster) -> DataFrame:
    """(node, k, c) of all local keys: partial sums at home, no rows of s moved."""
    rows = s.select(cl.node(s).alias("node"), F.col(key).alias("k")).where("k is not null")
    return rows.groupBy("node", "k").agg(F.count("*").alias("c"))


def local_counts_sampled(s: DataFrame, key: str, cl: Cluster, fraction: float, seed: int = 42) -> DataFrame:
    """Counts from a Bernoulli sample chosen by a hash of the row, scaled up; results of joins don't depend on them."""
    share = F.pmod(F.xxhash64(*s.columns, F.lit(seed)), F.lit(1_000_000))
    c = local_counts(s.where(share < int(fraction * 1_000_000)), key, cl)
    return c.withColumn("c", F.round(F.col("c") / fraction).cast("long"))


def local_counts_scan(s: DataFrame, key: str, cl: Cluster, rows: int, order: list[str]) -> DataFrame:
    """Counts over the first `rows` rows of each node in a stable order."""
    w = Window.partitionBy("node").orderBy(*order)
    first = s.withColumn("node", cl.node(s)).withColumn("__row", F.row_number().over(w)).where(F.col("__row") <= rows)
    return first.where(F.col(key).isNotNull()).groupBy("node", F.col(key).alias("k")).agg(F.count("*").alias("c"))


def space_saving(keys: Iterator, size: int) -> dict:
    """Frequent keys with upper bounds of their counts, in `size` counters."""
    import heapq

    held: dict = {}
    queue: list = []
    for k in keys:
        if k in held:
            held[k] += 1
        elif len(held) < size:
            held[k] = 1
            heapq.heappush(queue, (1, len(queue), k))
        else:
            while True:
                c, i, old = heapq.heappop(queue)
                if held.get(old) == c:
                    break
                if old in held:
                    heapq.heappush(queue, (held[old], i, old))
            del held[old]
            held[k] = c + 1
            heapq.heappush(queue, (c + 1, i, k))
    return held


def local_hot_sketch(s: DataFrame, key: str, cl: Cluster, eps: float = 0.001) -> DataFrame:
    """(node, k, c): keys that may occur in over eps of a node's rows, with upper bounds of their counts, in 1/eps counters a
    node and task. Where summaries are added, a key that a full one lacks may have had its smallest counter there."""
    size = max(1, round(1 / eps))
    kind = s.schema[key].dataType.simpleString()
    from pyspark.sql.pandas.types import to_arrow_type

    arrow = to_arrow_type(s.schema[key].dataType)

    def floor(held: dict) -> int:
        return min(held.values()) if len(held) >= size else 0

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_node: dict[int, dict] = {}
        lost: dict[int, int] = {}  # what a key that isn't held may have had
        for b in batches:
            rows = zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)
            parts: dict[int, list] = {}
            for node, k in rows:
                parts.setdefault(node, []).append(k)
            for node, ks in parts.items():
                had, got, before = by_node.get(node, {}), space_saving(iter(ks), size), lost.get(node, 0)
                least = floor(got)
                both = sorted(((k, had.get(k, before) + got.get(k, least)) for k in {*had, *got}), key=lambda x: -x[1])
                by_node[node] = dict(both[:size])
                lost[node] = max(before + least, both[size][1] if len(both) > size else 0)
        # counts above what any key may have had, and that floor itself under a null key
        out = [(n, k, c - lost[n]) for n, d in by_node.items() for k, c in d.items()] + [(n, None, c) for n, c in lost.items()]
        cols = list(zip(*out, strict=True)) or [(), (), ()]
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), pa.array(cols[1], arrow), pa.array(cols[2], pa.int64())], names=["node", "k", "c"])

    rows = s.select(cl.node(s).alias("node"), F.col(key).alias("k")).where("k is not null")
    sums = rows.mapInArrow(run, f"node int, k {kind}, c long").groupBy("node", "k").agg(F.sum("c").alias("c"))
    base = sums.where("k is null").select("node", F.col("c").alias("__base"))  # a row a node
    return sums.where("k is not null").join(base, "node").select("node", "k", (F.col("c") + F.col("__base")).alias("c"))


def hot_keys(counts: DataFrame, t: int) -> DataFrame:
    return counts.where(F.col("c") > t)


def global_hot_keys(counts: DataFrame, t: int, n: int, rule: str = "any") -> DataFrame:
    """Keys hot at any node, or (rule "total") with over t rows a node on average."""
    if rule == "any":
        return hot_keys(counts, t).select("k").distinct()
    if rule == "total":
        return counts.groupBy("k").agg(F.sum("c").alias("total")).where(F.col("total") > t * n).select("k")
    raise ValueError('rule must be "any" or "total"')


def hot_stats(counts: DataFrame, t: int) -> DataFrame:
    """(node, hot_keys, hot_rows)."""
    hot = F.col("c") > t
    return counts.groupBy("node").agg(F.count_if(hot).alias("hot_keys"), F.coalesce(F.sum(F.when(hot, F.col("c"))), F.lit(0)).alias("hot_rows"))


def top_share(s: DataFrame, key: str, top: int = 10) -> DataFrame:
    """Rows of the most frequent keys, and all rows."""
    by = s.groupBy(F.col(key).alias("k")).agg(F.count("*").alias("c"))
    most = by.orderBy(F.desc("c"), "k").limit(top).agg(F.sum("c").alias("top_rows"))
    return most.crossJoin(by.agg(F.sum("c").alias("all_rows")))


def suggest_threshold(counts: DataFrame, request_cost: float = 2.0, thresholds: list[int] | None = None) -> DataFrame:
    """(t, cost) from counts alone, cheapest first: a cool row costs 1, a hot key request_cost at each node. One aggregate."""
    ts = thresholds or [0, *(1 << i for i in range(20))]
    total = [F.sum(F.when(F.col("c") > t, F.lit(request_cost)).otherwise(F.col("c").cast("double"))).alias(f"c{t}") for t in ts]
    one = counts.agg(*total)
    pairs = F.explode(F.array(*[F.struct(F.lit(t).cast("long").alias("t"), F.coalesce(F.col(f"c{t}"), F.lit(0.0)).alias("cost")) for t in ts]))
    return one.select(pairs.alias("x")).select("x.t", "x.cost").orderBy("cost", "t")
