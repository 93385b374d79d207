"""What is joined, and where its rows lie."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

HOWS = ("inner", "left", "right", "full", "left_semi", "left_anti", "right_semi", "right_anti")
NODE = "__node"


@dataclass(frozen=True)
class JoinSpec:
    """r joined with s on pairs of columns (r's, s's). The result has r_cols, then s_cols; left means r, right means s.
    `residual` is a further SQL condition on the result's columns, for inner joins."""

    on: tuple[tuple[str, str], ...]
    r_cols: tuple[str, ...]
    s_cols: tuple[str, ...]
    how: str = "inner"
    residual: str | None = None

    def __post_init__(self) -> None:
        if self.how not in HOWS:
            raise ValueError(f"how must be one of {HOWS}")
        if self.residual and self.how != "inner":
            raise ValueError("a residual condition goes with inner joins only")
        if not self.on:
            raise ValueError("an equi-join needs a pair of columns")
        if set(self.r_cols) & set(self.s_cols):
            raise ValueError("r_cols and s_cols must have different names")

    @property
    def keys(self) -> list[str]:
        return [f"__k{i}" for i in range(len(self.on))]

    @property
    def out(self) -> list[str]:
        left, right = list(self.r_cols), list(self.s_cols)
        return left if self.how in ("left_semi", "left_anti") else right if self.how in ("right_semi", "right_anti") else left + right

    def r(self, df: DataFrame, *more: str) -> DataFrame:
        """Keys and needed columns of r only: what an exchange carries."""
        return df.select(*[_key(df, a).alias(k) for (a, _), k in zip(self.on, self.keys, strict=True)], *self.r_cols, *more)

    def s(self, df: DataFrame, cl: Cluster) -> DataFrame:
        return df.select(cl.node(df).alias(NODE), *[_key(df, b).alias(k) for (_, b), k in zip(self.on, self.keys, strict=True)], *self.s_cols)

    def finish(self, df: DataFrame) -> DataFrame:
        df = df.select(*self.out)
        return df.where(self.residual) if self.residual else df


def _key(df: DataFrame, name: str) -> Column:
    if isinstance(df.schema[name].dataType, T.MapType):
        raise TypeError(f"a map can't be a join key: {name}")
    return df[name]


@dataclass(frozen=True)
class Cluster:
    """n nodes. A row's home is its `node_col` (an adopted layout: bucket, directory, file), or else a hash of its columns.
    `place` moves rows to their homes where a step needs them there (answers or copies over `broadcast_limit` bytes); without it
    they are taken to lie there already."""

    n: int = 8
    node_col: str | None = "node"
    place: bool = True
    persist: bool = False
    broadcast_limit: int = field(default=64 << 20)

    def node(self, df: DataFrame) -> Column:
        if self.node_col and self.node_col in df.columns:
            return F.col(self.node_col).cast("int")
        return F.pmod(F.xxhash64(*df.columns), F.lit(self.n)).cast("int")

    def placed(self, df: DataFrame) -> DataFrame:
        """Rows at their homes: partition i holds node i's rows, and no later step moves them unasked."""
        df = df.repartitionById(self.n, F.col(NODE)) if self.place else df
        return df.persist() if self.persist else df
