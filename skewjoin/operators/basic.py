"""The basic methods: every local key asks once (t = 0), no row of s ever leaves home."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..plans.skew import HotSet
from .hybrid import answer_stats, prefers_queries, prepared, run


def query_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, skew: HotSet | None = None) -> DataFrame:
    """Values come back for all keys, "no match" included."""
    return run(r, s, spec, cl, 0, empty=True, skew=skew)


def retrieval_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, skew: HotSet | None = None) -> DataFrame:
    """Matching rows come back."""
    return run(r, s, spec, cl, 0, empty=False, skew=skew)


def adaptive_choice(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, null_ratio_max: float = 0.5, skew: HotSet | None = None) -> DataFrame:
    """(requests, no_match, chosen): few requests without a match choose queries, many choose retrieval."""
    few = F.col("no_match") <= null_ratio_max * F.col("requests")
    return answer_stats(r, s, spec, cl, 0, skew).withColumn("chosen", F.when(few, F.lit("query")).otherwise(F.lit("retrieval")))


def adaptive_basic_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, null_ratio_max: float = 0.5) -> DataFrame:
    """The local keys are found once, for the choice and for the join."""
    asked = prepared(s, spec, cl, 0)
    return run(r, s, spec, cl, 0, empty=prefers_queries(answer_stats(r, s, spec, cl, 0, asked), null_ratio_max), skew=asked)


def semijoin_reduction(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster) -> DataFrame:
    """The conventional reduction: s without partners is dropped before the redistribution (inner joins)."""
    if spec.how != "inner":
        raise ValueError("a semijoin reduction goes with inner joins")
    a, b = spec.r(r), spec.s(s, cl).drop(NODE)
    b = b.join(a.select(*spec.keys).distinct(), spec.keys, "left_semi")
    return spec.finish(a.join(b, spec.keys))
