"""Streaming queries over events; their SQL is the batch twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import streaming as st
from ..model import Cluster, JoinSpec
from ..sources import load

N = 8


def _events(spark: SparkSession, sf: str) -> DataFrame:
    return load(spark, sf, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))


def _windows(width: str, slide: str | None):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        got = st.finish(st.tumbling(st.source(spark, _events(spark, sf)), "ts", width, slide), "complete")
        return got.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "n")

    return run


def sessions(spark: SparkSession, sf: str) -> DataFrame:
    got = st.finish(st.sessions(st.source(spark, _events(spark, sf)), "ts", "user_id", "6 hours"), "complete")
    return got.select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def dedup(spark: SparkSession, sf: str) -> DataFrame:
    e = _events(spark, sf)
    return st.finish(st.source(spark, e.unionAll(e)).dropDuplicates(["event_id"]), "append").select("event_id", "user_id")


def hybrid(spark: SparkSession, sf: str) -> DataFrame:
    r = load(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("nation"))
    s = st.source(spark, _events(spark, sf).withColumn("node", F.pmod("event_id", F.lit(N)).cast("int")))
    return st.stream_hybrid_join(r, s, JoinSpec((("c_custkey", "user_id"),), ("c_custkey", "nation"), ("event_id",)), Cluster(N), 2)


def interval(spark: SparkSession, sf: str) -> DataFrame:
    e = _events(spark, sf)
    a = st.source(spark, e.where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("ta"))).withWatermark("ta", "30 days")
    b = st.source(spark, e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("tb"))).withWatermark("tb", "30 days")
    return st.finish(a.join(b, F.expr("u = v AND tb >= ta AND tb <= ta + INTERVAL 1 DAY")), "append").select("a", "b")


def hot_tracker(spark: SparkSession, sf: str) -> DataFrame:
    s = _events(spark, sf).select(F.pmod("event_id", F.lit(N)).cast("int").alias("node"), F.col("user_id").alias("k"))
    got = st.finish(st.track_hot_keys(st.source(spark, s)), "update")
    return got.groupBy("node", "k").agg(F.max("c").cast("long").alias("c"))


def late_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Windows closed by the watermark; what comes later than that is dropped by the state."""
    s = st.source(spark, _events(spark, sf).repartitionByRange(4, "ts"), 4, 1)
    return st.finish(st.tumbling(s, "ts", "1 day"), "append").select(F.date_format("window.start", "yyyy-MM-dd").alias("start"), "n")


def queries() -> dict:
    return {
        "stream_tumbling": _windows("1 day", None), "stream_sliding": _windows("12 hours", "6 hours"), "stream_session": sessions, "stream_dedup": dedup,
        "stream_hybrid_join": hybrid, "stream_interval_join": interval, "stream_hot_tracker": hot_tracker, "stream_late_rows": late_rows,
    }


def oracle_sql() -> dict[str, str]:
    sliding = "SELECT strftime(to_timestamp(b * 21600) AT TIME ZONE 'UTC', '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM (SELECT unnest([epoch_us(ts) // 21600000000 - 1, epoch_us(ts) // 21600000000]) AS b FROM events) GROUP BY 1"
    return {
        "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM events GROUP BY 1",
        "stream_sliding": sliding,
        "stream_session": """WITH m AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM events),
            g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM m) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM g GROUP BY user_id, s""",
        "stream_dedup": "SELECT event_id, user_id FROM events",
        "stream_hybrid_join": "SELECT c_custkey, c_nationkey AS nation, event_id FROM customer JOIN events ON c_custkey = user_id",
        "stream_interval_join": "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id WHERE x.event_type = 'click' AND y.event_type = 'purchase' AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 1 DAY",
        "stream_hot_tracker": f"SELECT CAST(event_id % {N} AS INTEGER) AS node, user_id AS k, count(*) AS c FROM events GROUP BY 1, 2",
    }
