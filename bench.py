"""Headline queries: run times of the join methods over skews, placements and a larger input; one JSON line.

BENCH_SF_DIR names the tables (default /root/testdata/sf0.1), BENCH_CPUS the local cores, BENCH_ROWS the rows of the
larger derived fact. Facts are derived and cached before timing, as hot-key profiles are in the reference.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.model import Cluster
from skewjoin.operators import hybrid_count, hybrid_duplication_join, hybrid_query_join, prepared
from skewjoin.queries import joins, measures

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
ROWS = int(os.environ.get("BENCH_ROWS", str(16 << 20)))
METHODS = ("hash", "query", "hybrid_query", "hybrid_retrieval", "hybrid_duplication", "double_skew")


def session() -> SparkSession:
    conf = {
        "spark.master": f"local[{CPUS}]", "spark.sql.shuffle.partitions": str(CPUS), "spark.driver.memory": "12g", "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true",
    }
    spark = SparkSession.builder.config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(make, repeats: int = 2) -> float:
    """The least seconds of some runs; the first also compiles."""
    best = []
    for _ in range(repeats):
        began = time.perf_counter()
        make().agg(F.count(F.lit(1))).collect()
        best.append(time.perf_counter() - began)
    return round(min(best), 3)


def large(spark: SparkSession, exponent: float, keys: int) -> tuple[DataFrame, DataFrame]:
    """r (one row a key) and s: ROWS rows with keys by a power law, cached at their nodes."""
    u = (F.pmod(F.xxhash64("id"), F.lit(1 << 40)) + 1) / F.lit(float(1 << 40))
    e = 1 - exponent
    rank = F.floor(F.pow(1 - u * (1 - F.pow(F.lit(float(keys)), F.lit(e))), F.lit(1 / e))) if e else F.floor(F.pow(F.lit(float(keys)), u))
    s = spark.range(ROWS).select(F.pmod("id", F.lit(CPUS)).cast("int").alias("node"), F.pmod(rank.cast("long") * 7919, F.lit(keys)).alias("k_s"), F.col("id").alias("s_v"))
    s = s.repartitionById(CPUS, F.col("node")).persist()
    s.count()
    r = spark.range(keys).select(F.col("id").alias("k"), F.lit(1).cast("long").alias("r_v")).persist()
    r.count()
    return r, s


def main() -> None:
    spark = session()
    seconds: dict[str, float] = {}
    for x in ("zipf0", "zipf1", "zipf14", "zipf14_range"):
        joins.sides(spark, SF_DIR, x)[1].count()
        for m in METHODS:
            seconds[f"join_{m}_{x}"] = timed(lambda m=m, x=x: joins.METHODS[m](*joins.sides(spark, SF_DIR, x), joins.SPEC, joins.threshold(x)))
    q = measures.queries()
    for name in ("received_by_t_hybrid_query_zipf14_range", "ledger_hybrid_query_zipf14", "ledger_hybrid_duplication_zipf14"):
        seconds[name] = timed(lambda name=name: q[name](spark, SF_DIR))
    for exponent, label in ((1.0, "zipf1"), (1.4, "zipf14")):
        r, s = large(spark, exponent, ROWS // 16)
        cl = Cluster(CPUS, place=False)
        hot = prepared(s, joins.SPEC, cl, 32)  # hot keys are read before the join, as in the reference
        seconds[f"large_hybrid_{label}"] = timed(lambda r=r, s=s, cl=cl, hot=hot: hybrid_count(r, s, joins.SPEC, cl, 32, hot))
        seconds[f"large_hybrid_rows_{label}"] = timed(lambda r=r, s=s, cl=cl, hot=hot: hybrid_query_join(r, s, joins.SPEC, cl, 32, hot))
        seconds[f"large_rival_{label}"] = timed(lambda r=r, s=s, cl=cl, hot=hot: hybrid_duplication_join(r, s, joins.SPEC, cl, 32, skew=hot))
        seconds[f"large_hash_{label}"] = timed(lambda r=r, s=s: joins.METHODS["hash"](r, s, joins.SPEC, 0))
        s.unpersist()
        r.unpersist()
    total = round(sum(seconds.values()), 3)
    rate = (ROWS + ROWS // 16) / seconds["large_hybrid_zipf14"]
    extra = {"tuples_per_second": round(rate), "tuples_per_second_and_core": round(rate / CPUS)}
    print(json.dumps({"metric": "total seconds of headline queries", "value": total, "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR.rstrip("/")), **extra}))


if __name__ == "__main__":
    main()
