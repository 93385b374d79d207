"""The hybrid methods: cool rows go to their key's owner, hot rows stay where they are and only ask.

A node sends one request for each of its hot keys; the owner answers with the matching r rows (or that there are none),
and the answer is looked up by the rows that stayed. Which keys are hot is each node's own matter, and any choice of hot
keys gives the same result, so a profile may be exact, sampled, a prefix or a sketch.

Two small jobs run when a join is built: the hot set's (none if it was made before) and the answers'. Both are counted, so
what is broadcast has a known size; s itself is then only scanned, and of it nothing but cool rows is exchanged, whatever
its layout. A hot set or answers beyond the limit travel by node instead.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..plans.skew import COUNT, HotSet, hot_set
from ..sources import settled
from .classic import join_sides

MATCHED = "__matched"


def all_known(keys: list[str]) -> Column:
    """No key column is null; rows with a null key match nothing and are never exchanged."""
    known = F.lit(True)
    for k in keys:
        known = known & F.col(k).isNotNull()
    return known


def at_home(rows: DataFrame, other: DataFrame, keys: list[str], how: str, small: bool, cl: Cluster) -> DataFrame:
    """rows joined with a table of (node, key): a broadcast of it if that is small; else both lie at their nodes, where no
    further exchange by key is needed. Semi and anti joins go with tables of unique (node, key): they are written as inner and
    outer joins there, since the optimizer would move them below the placement."""
    home = [NODE, *keys]
    if small:
        return rows.join(F.broadcast(other), home, how)
    placed, there = rows.repartitionById(cl.n, F.col(NODE)), other.withColumn("__there", F.lit(True)).repartitionById(cl.n, F.col(NODE))
    joined = placed.join(there.hint("shuffle_hash"), home, "left" if how == "left_anti" else "inner")
    return (joined.where("__there is null") if how == "left_anti" else joined).drop("__there")


def cool_rows(b: DataFrame, keys: list[str], hot: HotSet, cl: Cluster) -> DataFrame:
    return at_home(b, hot.df.select(NODE, *keys), keys, "left_anti", hot.small, cl) if hot.rows else b


def hot_rows(b: DataFrame, keys: list[str], hot: HotSet, cl: Cluster) -> DataFrame:
    return at_home(b, hot.df.select(NODE, *keys), keys, "left_semi", hot.small, cl)


@dataclass(frozen=True)
class Answers:
    """r's rows for each request under the asking node, or MATCHED false; written and measured."""

    df: DataFrame
    small: bool


def answers(hot: HotSet, r: DataFrame, spec: JoinSpec, cl: Cluster, empty: bool) -> Answers:
    """The owners' answers; `empty` answers too where r has none. A small hot set goes past r, which then isn't exchanged."""
    asked = hot.df.select(NODE, *spec.keys)
    found = r.join(F.broadcast(asked) if hot.small else asked, spec.keys).withColumn(MATCHED, F.lit(True))
    if empty:
        found = asked.join(found, [NODE, *spec.keys], "left").withColumn(MATCHED, F.coalesce(MATCHED, F.lit(False)))
    back = settled(found.select(NODE, *spec.keys, *spec.r_cols, MATCHED), "answers")
    return Answers(back.df, back.size <= cl.broadcast_limit)


def kept_keys(cool: DataFrame | None, hot: HotSet, keys: list[str]) -> DataFrame:
    """All keys that reach an owner: those of cool rows and of requests."""
    asked = hot.df.select(*keys)
    return (cool.select(*keys).unionByName(asked) if cool is not None else asked).distinct()


def run(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, empty: bool, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """The hybrid join; `skew` is a profile (node, key, c), a hot set made before, or None: then s is counted."""
    keys, known = spec.keys, all_known(spec.keys)
    a, b = spec.r(r), spec.s(s, cl)
    a_ok, b_ok = a.where(known), b.where(known)
    hot = hot_set(b_ok, spec, cl, t, skew)
    cool = None if hot.complete else cool_rows(b_ok, keys, hot, cl)
    if spec.how in ("left_semi", "left_anti"):
        out = a_ok.join(kept_keys(cool, hot, keys), keys, spec.how)
        return spec.finish(out.unionByName(a.where(~known)) if spec.how == "left_anti" else out)
    keeps_s = spec.how in ("right", "full", "right_anti")
    parts = []
    if spec.how in ("right_semi", "right_anti"):
        if cool is not None:
            parts.append(join_sides(a_ok, cool, keys, spec.how))
        if hot.rows:
            back = answers(hot, a_ok.select(*keys).distinct(), JoinSpec(spec.on, (), spec.s_cols, spec.how), cl, empty=keeps_s)
            wanted = back.df.where(~F.col(MATCHED) if keeps_s else F.col(MATCHED)).select(NODE, *keys)
            parts.append(at_home(b_ok, wanted, keys, "left_semi", back.small, cl))
    else:
        if cool is not None:
            parts.append(join_sides(a_ok, cool, keys, "right" if keeps_s else "inner"))
        if hot.rows:
            back = answers(hot, a_ok, spec, cl, empty or keeps_s)
            there = back.df if keeps_s else back.df.where(MATCHED)
            parts.append(at_home(b_ok, there, keys, "inner", back.small, cl))
    if keeps_s:
        parts.append(b.where(~known))
    if spec.how in ("left", "full"):
        parts += [a_ok.join(kept_keys(cool, hot, keys), keys, "left_anti"), a.where(~known)]
    if not parts:  # a complete hot set without rows: s has no known key
        parts = [join_sides(a_ok, b_ok, keys, spec.how)]
    cols = [c for c in spec.out]
    parts = [p.select(*[c for c in cols if c in p.columns]) for p in parts]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return spec.finish(out)


def hybrid_query_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """Every request is answered, "no match" included: those answers are written with the others."""
    return run(r, s, spec, cl, t, empty=True, skew=skew)


def hybrid_retrieval_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """Only requests with matches are answered."""
    return run(r, s, spec, cl, t, empty=False, skew=skew)


def prepared(s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> HotSet:
    """The hot set of s at a threshold, to be given to joins as `skew`: hot keys that are read before the join."""
    b = spec.s(s, cl)
    return hot_set(b.where(all_known(spec.keys)), spec, cl, t, skew)


def answer_stats(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """(requests, no_match): one row."""
    hot = prepared(s, spec, cl, t, skew)
    some = spec.r(r).select(*spec.keys).distinct().withColumn(MATCHED, F.lit(True))
    return hot.df.join(some, spec.keys, "left").agg(F.count(F.lit(1)).alias("requests"), F.count_if(F.col(MATCHED).isNull()).alias("no_match"))


def prefers_queries(stats: DataFrame, null_ratio_max: float) -> bool:
    """A query pays as long as few requests go without a match; one row comes to the driver."""
    got = stats.first()
    return got["no_match"] <= null_ratio_max * got["requests"]


def hybrid_adaptive_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, null_ratio_max: float = 0.5, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """The query form where few hot requests lack a match, else the retrieval form; the hot set is made once for both steps."""
    hot = prepared(s, spec, cl, t, skew)
    return run(r, s, spec, cl, t, empty=prefers_queries(answer_stats(r, s, spec, cl, t, hot), null_ratio_max), skew=hot)


def hybrid_count(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> DataFrame:
    """(matches) of the inner join without making hot rows: each answered key counts its local rows, which an exact hot set
    already holds; for another one they are counted at home."""
    keys, known = spec.keys, all_known(spec.keys)
    a, b = spec.r(r).select(*spec.keys).where(known), spec.s(s, cl).select(NODE, *spec.keys).where(known)
    hot = hot_set(b, spec, cl, t, skew)
    by_key = hot.df if hot.exact else hot_rows(b, keys, hot, cl).groupBy(NODE, *keys).agg(F.count(F.lit(1)).alias(COUNT))
    asked = F.broadcast(by_key) if hot.small else by_key
    out = a.join(asked, keys).agg(F.coalesce(F.sum(COUNT), F.lit(0)).cast("long").alias("m"))
    if not hot.complete:
        out = out.unionByName(cool_rows(b, keys, hot, cl).select(*keys).join(a, keys).agg(F.count(F.lit(1)).alias("m")))
    return out.agg(F.sum("m").cast("long").alias("matches"))
