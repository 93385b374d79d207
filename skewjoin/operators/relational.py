"""Joins that users of the skew methods need beside them: as-of, interval, lateral top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, on: str, time: str, order: list[str], cols: list[str]) -> DataFrame:
    """Each left row with the latest right row of its key at the same time or before: one sort of both sides together, a
    window that carries the last right row on. `order` breaks ties among left rows."""
    l = left.select(on, time, *order, F.lit(1).alias("__side"), *[F.lit(None).cast(right.schema[c].dataType).alias(f"__{c}") for c in cols])  # noqa: E741
    r = right.select(on, time, *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in order], F.lit(0).alias("__side"), *[F.col(c).alias(f"__{c}") for c in cols])
    w = Window.partitionBy(on).orderBy(time, "__side", *order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    row = F.last(F.when(F.col("__side") == 0, F.struct(*[F.col(f"__{c}").alias(c) for c in cols])), ignorenulls=True).over(w)
    both = l.unionByName(r).withColumn("__row", row).where("__side = 1")
    return both.select(on, time, *order, *[F.col("__row")[c].alias(f"last_{c}") for c in cols])


def range_join(points: DataFrame, intervals: DataFrame, point: str, low: str, high: str, width: int) -> DataFrame:
    """Rows with low <= point < high: both sides are put in bins of `width`, so the join is an equi-join on the bin."""
    bins = F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))
    i = intervals.where(F.col(high) > F.col(low)).withColumn("__bin", F.explode(bins))
    p = points.withColumn("__bin", F.floor(F.col(point) / width))
    return p.join(i, "__bin").where((F.col(low) <= F.col(point)) & (F.col(point) < F.col(high))).drop("__bin")


def interval_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of one key with right's time from left's on, at most `seconds` later; bins of that width make it an equi-join."""
    sec = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))
    l = left.withColumn("__bin", F.explode(F.array(*[F.floor(sec(left_time) / seconds) + i for i in (0, 1)])))  # noqa: E741
    r = right.withColumn("__bin", F.floor(sec(right_time) / seconds))
    gap: Column = F.unix_micros(F.col(right_time).cast("timestamp")) - F.unix_micros(F.col(left_time).cast("timestamp"))
    return l.join(r, [on, "__bin"]).where((gap >= 0) & (gap <= seconds * 1_000_000)).drop("__bin")


def top_per_key(df: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each key; Spark limits the groups before the exchange too."""
    return df.withColumn("__n", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("__n") <= k).drop("__n")
