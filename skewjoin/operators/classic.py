"""Joins without local skew handling: redistribution, duplication, salting, and Spark's own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec

#: Join types as Spark names them for a join of r (left) with s (right).
SPARK = {"inner": "inner", "left": "left", "right": "right", "full": "full", "left_semi": "left_semi", "left_anti": "left_anti"}


def join_sides(r: DataFrame, s: DataFrame, keys: list[str], how: str) -> DataFrame:
    if how in ("right_semi", "right_anti"):
        return s.join(r, keys, "left" + how[5:])
    return r.join(s, keys, SPARK[how])


def hash_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, local: str = "hash") -> DataFrame:
    """Both sides go to their keys' owners and are joined there, by hash or by merge. A merge join spills; take it where an
    owner's share of r doesn't fit in memory."""
    hint = {"hash": "shuffle_hash", "merge": "merge"}[local]
    a, b = spec.r(r), spec.s(s, cl).drop(NODE)
    a, b = a.repartition(cl.n, *spec.keys), b.repartition(cl.n, *spec.keys)
    return spec.finish(join_sides(a.hint(hint), b, spec.keys, spec.how))


def size_of(df: DataFrame) -> int:
    """Bytes the optimizer expects of df's rows."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def duplication_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster) -> DataFrame:
    """r goes to every node, s stays. r is broadcast up to cl.broadcast_limit bytes; a larger r is copied to each node
    by an exchange instead, which needs no driver memory."""
    a, b = spec.r(r), spec.s(s, cl)
    if spec.how in ("left", "full", "left_semi", "left_anti"):  # decided by all of s: only its keys travel, once each
        met = b.select(*spec.keys).distinct()
        alone = a.join(met, spec.keys, "left_anti")
        if spec.how == "left_semi":
            return spec.finish(a.join(met, spec.keys, "left_semi"))
        if spec.how == "left_anti":
            return spec.finish(alone)
        inner = duplication_join(r, s, JoinSpec(spec.on, spec.r_cols, spec.s_cols, "inner" if spec.how == "left" else "right"), cl)
        return inner.unionByName(alone.select(*spec.r_cols), allowMissingColumns=True).select(*spec.out)
    if size_of(a) <= cl.broadcast_limit:
        return spec.finish(join_sides(F.broadcast(a), b, spec.keys, spec.how))
    copies = a.withColumn(NODE, F.explode(F.sequence(F.lit(0), F.lit(cl.n - 1)))).repartitionById(cl.n, F.col(NODE))
    return spec.finish(join_sides(copies.hint("shuffle_hash"), cl.placed(b), [NODE, *spec.keys], spec.how))


SALT = "__salt"


def salted_by_place(df: DataFrame, salts: int) -> DataFrame:
    """Rows dealt to salts by their place in a partition, so that equal rows are split too. Any dealing gives the same join;
    places are the same again when a task is repeated over the same input."""
    return df.withColumn(SALT, F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))


def salt_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, salts: int = 8) -> DataFrame:
    """Rows of s are salted, rows of r are copied for each salt (inner, right, and right's semi and anti joins). The copies are
    exchanged and merged: the optimizer takes them for no more than r and might broadcast them."""
    if spec.how not in ("inner", "right", "right_semi", "right_anti"):
        raise ValueError("salted joins keep s, not r")
    a = spec.r(r).withColumn(SALT, F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return spec.finish(join_sides(a.hint("merge"), salted_by_place(spec.s(s, cl), salts), [*spec.keys, SALT], spec.how))


def native_join(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, hint: str | None = None) -> DataFrame:
    """Spark's own join of the two sides, with a hint for r or as the optimizer likes."""
    a, b = spec.r(r), spec.s(s, cl).drop(NODE)
    return spec.finish(join_sides(a.hint(hint) if hint else a, b, spec.keys, spec.how))


def auto_roles(a: DataFrame, b: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(r, s): the side that the optimizer expects to be smaller, then the other."""
    return (a, b) if size_of(a) <= size_of(b) else (b, a)
