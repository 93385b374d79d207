"""Run times: medians of repeats, phases, threshold sweeps, speedups."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median, pstdev

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODE, Cluster, JoinSpec
from ..operators.hybrid import MATCHED, all_known, answers, at_home, cool_rows
from ..plans.skew import hot_set


def time_join(make: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds to count all matches."""
    seconds = []
    for _ in range(repeats):
        began = time.perf_counter()
        make().agg(F.count(F.lit(1))).collect()
        seconds.append(time.perf_counter() - began)
    return median(seconds)


def sweep_threshold(make: Callable[[int], DataFrame], ledger: DataFrame, thresholds: list[int], repeats: int = 1) -> DataFrame:
    """The ledger's rows (t, hot_keys, hot_rows, total_half) with the seconds of a run at each threshold."""
    rows = [(t, time_join(lambda t=t: make(t), repeats)) for t in thresholds]
    return ledger.join(F.broadcast(ledger.sparkSession.createDataFrame(rows, "t long, seconds double")), "t").orderBy("t")


def best_threshold(sweep: DataFrame, cost: str = "seconds") -> DataFrame:
    return sweep.agg(F.min_by("t", F.struct(cost, "t")).alias("t"), F.min(cost).alias(cost))


def sensitivity(seconds: list[float]) -> tuple[float, float]:
    """(max over min, standard deviation) of run times over thresholds."""
    return max(seconds) / min(seconds), pstdev(seconds)


def speedup(ours: float, other: float) -> tuple[float, float]:
    """(speedup, improvement in percent)."""
    return other / ours, (other / ours - 1) * 100


def phase_times(r: DataFrame, s: DataFrame, spec: JoinSpec, cl: Cluster, t: int) -> DataFrame:
    """(phase, seconds) of the hybrid query join, each phase by itself: distribute r; push cool rows and requests; build,
    probe and answer; look up at home. The profile isn't timed."""
    spark, seconds = r.sparkSession, []

    def timed(df: DataFrame) -> None:
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - began)

    keys, known = spec.keys, all_known(spec.keys)
    a, b = spec.r(r).where(known), spec.s(s, cl).where(known)
    hot = hot_set(b, spec, cl, t)
    timed(a.repartition(cl.n, *keys))
    cool = cool_rows(b, keys, hot, cl)
    asked = hot.df.select(NODE, *keys)
    timed(cool.select(*keys, *spec.s_cols).unionByName(asked.select(*keys), allowMissingColumns=True).repartition(cl.n, *keys))
    began = time.perf_counter()
    back = answers(hot, a, spec, cl, empty=True)
    a.join(cool, keys).write.format("noop").mode("overwrite").save()
    seconds.append(max(0.0, time.perf_counter() - began - sum(seconds)))  # without the transfers timed before
    timed(at_home(b, back.df.where(MATCHED), keys, "inner", back.small, cl))
    return spark.createDataFrame([(i + 1, x) for i, x in enumerate(seconds)], "phase int, seconds double")
