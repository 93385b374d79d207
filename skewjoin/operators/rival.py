"""The rival: r's rows of globally hot keys go to every node, hot rows of s stay, the rest is redistributed.

Described only through its costs in the reference; this is a reconstruction from them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..plans.skew import COUNT, HotSet, counts_of
from ..sources import settled
from .classic import join_sides
from .hybrid import all_known


def global_keys(b: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None, rule: str) -> DataFrame:
    """Keys hot at any node, or (rule "total") with over t rows a node on average: the global step of the method."""
    if isinstance(skew, HotSet):
        if rule == "total":
            raise ValueError("a hot set holds no cool counts: give the profile for the total rule")
        return skew.df.select(*spec.keys).distinct()
    counts = counts_of(b, spec, skew)
    if rule == "any":
        return counts.where(F.col(COUNT) > t).select(*spec.keys).distinct()
    if rule == "total":
        return counts.groupBy(*spec.keys).agg(F.sum(COUNT).alias(COUNT)).where(F.col(COUNT) > t * cl.n).select(*spec.keys)
    raise ValueError('rule must be "any" or "total"')


def hybrid_duplication_join(
    r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, respread: bool = False, skew: DataFrame | HotSet | None = None, rule: str = "any"
) -> DataFrame:
    """Inner, right, right_semi and right_anti joins; a hot key's rows of s are then hot at all nodes. The hot keys and r's
    rows of them are written and measured: each is broadcast within the limit, and travels by an exchange beyond it."""
    if spec.how not in ("inner", "right", "right_semi", "right_anti"):
        raise ValueError("the rival's r rows lie on many nodes: it keeps s, not r")
    on, known = spec.keys, all_known(spec.keys)
    a, b = spec.r(r).where(known), spec.s(s, cl)
    b_ok = b.where(known)
    found = settled(global_keys(b_ok, spec, cl, t, skew, rule), "global-keys")
    keys = F.broadcast(found.df) if found.size <= cl.broadcast_limit else found.df
    a_hot, a_cool = settled(a.join(keys, on, "left_semi"), "r-copies"), a.join(keys, on, "left_anti")
    b_hot, b_cool = b_ok.join(keys, on, "left_semi"), b_ok.join(keys, on, "left_anti")
    cool = join_sides(a_cool, b_cool.drop(NODE), on, spec.how).select(*spec.out)
    if respread:  # rows of hot keys go evenly to all nodes first, by their place and not by what they hold
        b_hot = b_hot.withColumn(NODE, F.pmod(F.monotonically_increasing_id(), F.lit(cl.n)).cast("int")).repartitionById(cl.n, F.col(NODE))
    if a_hot.size <= cl.broadcast_limit:
        hot = join_sides(F.broadcast(a_hot.df), b_hot, on, spec.how)
    else:
        copies = a_hot.df.withColumn(NODE, F.explode(F.sequence(F.lit(0), F.lit(cl.n - 1)))).repartitionById(cl.n, F.col(NODE))
        hot = join_sides(copies.hint("merge"), b_hot if respread else cl.placed(b_hot), [NODE, *on], spec.how)
    out = cool.unionByName(hot.select(*spec.out))
    if spec.how in ("right", "right_anti"):
        out = out.unionByName(b.where(~known).select(*[c for c in spec.out if c in b.columns]), allowMissingColumns=True)
    return spec.finish(out)


def rebalanced_hybrid_duplication_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int, skew: DataFrame | HotSet | None = None) -> DataFrame:
    return hybrid_duplication_join(r, s, spec, cl, t, respread=True, skew=skew)
