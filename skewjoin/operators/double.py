"""Both sides skewed: hot rows of either side stay at home and ask for the other side's cool rows; keys hot on both sides
are joined on a grid of salts."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..plans.skew import COUNT, HotSet, counts_of, hot_set
from ..sources import settled
from .classic import SALT, salted_by_place
from .hybrid import all_known, at_home, cool_rows, hot_rows


def double_skew_join(
    r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t_r: int, t_s: int, salts: int = 4, r_node: str | None = None,
    r_skew: DataFrame | HotSet | None = None, skew: DataFrame | HotSet | None = None,
) -> DataFrame:
    """Inner join in four disjoint parts. Nodes of r are `r_node`, or else a hash of its rows. `r_skew` and `skew` are profiles or
    hot sets of r and s."""
    if spec.how != "inner":
        raise ValueError("double-skew joins are inner joins")
    keys, known = spec.keys, all_known(spec.keys)
    r_cl = replace(cl, node_col=r_node)
    a, b = spec.r(r.withColumn(NODE, r_cl.node(r)), NODE).where(known), spec.s(s, cl).where(known)
    turned = JoinSpec(tuple((y, x) for x, y in spec.on), spec.s_cols, spec.r_cols)
    a_set, b_set = hot_set(a, turned, cl, t_r, r_skew), hot_set(b, spec, cl, t_s, skew)
    a_cool, b_cool = cool_rows(a, keys, a_set, cl), cool_rows(b, keys, b_set, cl)
    out = [*spec.r_cols, *spec.s_cols]
    parts = [a_cool.select(*keys, *spec.r_cols).join(b_cool.select(*keys, *spec.s_cols), keys).select(*out)]

    def looked_up(rows: DataFrame, asks: HotSet, cool: DataFrame, cols: tuple[str, ...]) -> DataFrame:
        """Hot rows with the cool rows of the other side that their node asked for."""
        asked = asks.df.select(NODE, *keys)
        back = settled(cool.select(*keys, *cols).join(F.broadcast(asked) if asks.small else asked, keys), "answers")
        return at_home(rows, back.df, keys, "inner", back.size <= cl.broadcast_limit, cl).select(*out)

    if a_set.rows:
        parts.append(looked_up(a, a_set, b_cool, spec.s_cols))
    if b_set.rows:
        parts.append(looked_up(b, b_set, a_cool, spec.r_cols))
    if a_set.rows and b_set.rows:
        both = settled(a_set.df.select(*keys).intersect(b_set.df.select(*keys)), "both-hot")
        if both.rows:
            both = F.broadcast(both.df) if both.size <= cl.broadcast_limit else both.df
            grid_s = salted_by_place(hot_rows(b, keys, b_set, cl).join(both, keys, "left_semi"), salts).select(*keys, *spec.s_cols, SALT)
            grid_r = hot_rows(a, keys, a_set, cl).join(both, keys, "left_semi").select(*keys, *spec.r_cols)
            grid_r = grid_r.withColumn(SALT, F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
            parts.append(grid_r.hint("merge").join(grid_s, [*keys, SALT]).select(*out))
    joined = parts[0]
    for p in parts[1:]:
        joined = joined.unionByName(p)
    return spec.finish(joined)


def double_skew_counts(
    r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t_r: int, t_s: int, r_node: str | None = None,
    r_skew: DataFrame | HotSet | None = None, skew: DataFrame | HotSet | None = None,
) -> DataFrame:
    """(r's key columns, matches) for each key of the inner join, from the same four parts without making their rows: rows are
    counted at home before they meet, hot and cool ones apart, and a key's owner multiplies the counts. So a key that is
    frequent on both sides costs no more than its rows, not their product. Without a profile each side is read once, and which
    keys are hot is told by the counts themselves."""
    if spec.how != "inner" or spec.residual:
        raise ValueError("matches are counted of inner joins without a residual condition")
    keys, known = spec.keys, all_known(spec.keys)
    r_cl = replace(cl, node_col=r_node)
    a = replace(spec, r_cols=()).r(r.withColumn(NODE, r_cl.node(r)), NODE).where(known)
    b = replace(spec, s_cols=()).s(s, cl).where(known)
    turned = JoinSpec(tuple((y, x) for x, y in spec.on), (), ())

    def counted(rows: DataFrame, sp: JoinSpec, t: int, given: DataFrame | HotSet | None, cool: str, hot: str) -> DataFrame:
        """(key, count of cool rows, sum of the counts that nodes ask with) at the key's owner."""
        if given is None:
            local = counts_of(rows, sp, None)
            parts = local.select(*keys, *[F.when(x, F.col(COUNT)).otherwise(0).alias(c) for c, x in ((cool, F.col(COUNT) <= t), (hot, F.col(COUNT) > t))])
        else:
            found = hot_set(rows, sp, cl, t, given)
            asked = found.df if found.exact else hot_rows(rows, keys, found, cl).select(*keys, F.lit(1).alias(COUNT))
            none = F.lit(0).cast("long")
            parts = cool_rows(rows, keys, found, cl).select(*keys, F.lit(1).cast("long").alias(cool), none.alias(hot))
            parts = parts.unionByName(asked.select(*keys, none.alias(cool), F.col(COUNT).cast("long").alias(hot)))
        return parts.groupBy(*keys).agg(F.sum(cool).alias(cool), F.sum(hot).alias(hot))

    r_counts, s_counts = counted(a, turned, t_r, r_skew, "__cool_r", "__hot_r"), counted(b, spec, t_s, skew, "__cool_s", "__hot_s")
    owned = r_counts.hint("merge").join(s_counts, keys)  # both lie at the owner by now; never a broadcast by the size of what was counted
    matches = F.expr("__cool_r * __cool_s + __hot_r * __cool_s + __cool_r * __hot_s + __hot_r * __hot_s")
    return owned.select(*[F.col(k).alias(x) for (x, _), k in zip(spec.on, keys, strict=True)], matches.alias("matches"))
