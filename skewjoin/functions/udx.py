"""Python functions for SQL users: owners, balance, thresholds and salts."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.IntegerType())
def owner_of(k: pd.Series, n: pd.Series) -> pd.Series:
    """The node that owns a key."""
    return (k % n).astype("int32")


@F.pandas_udf(T.DoubleType())
def balance(x: pd.Series) -> float:
    """Largest over mean."""
    return float(x.max() / x.mean())


@F.udtf(returnType=T.StructType([T.StructField("t", T.LongType())]))
class Thresholds:
    """Powers of two from lo to hi."""

    def eval(self, lo: int, hi: int) -> Iterator[tuple[int]]:
        t = max(1, lo)
        while t <= hi:
            yield (t,)
            t *= 2


@F.udtf(returnType=T.StructType([T.StructField("salt", T.IntegerType())]))
class Salts:
    def eval(self, n: int) -> Iterator[tuple[int]]:
        for i in range(n):
            yield (i,)


def register(spark: SparkSession) -> None:
    spark.udf.register("owner_of", owner_of)
    spark.udf.register("balance", balance)
    spark.udtf.register("thresholds", Thresholds)
    spark.udtf.register("salts", Salts)
