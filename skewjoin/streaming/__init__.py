"""Streams: the hybrid join batch by batch, windows, deduplication, interval joins, a tracker of hot keys.

Every run here reads what is there and stops (availableNow), with its state and its sink in the shared folder; with another
trigger the same queries go on for ever.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..model import Cluster, JoinSpec
from ..operators import hybrid_query_join
from ..sources import scratch


def source(spark: SparkSession, table: DataFrame, files: int = 4, per_trigger: int = 2) -> DataFrame:
    """A file stream over a copy of a table in `files` files."""
    path = scratch(spark, "stream")
    table.repartition(files).write.parquet(path)
    return spark.readStream.schema(table.schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def finish(stream: DataFrame, mode: str, sink: Callable[[DataFrame, str], None] | None = None) -> DataFrame:
    """Runs the stream over all that is there and reads its sink: appended rows, or the last complete result. A batch that is
    run again after a failure writes its own folder anew, so every row counts once."""
    spark = stream.sparkSession
    out, state = scratch(spark, "sink"), scratch(spark, "state")

    def write(batch: DataFrame, number: int) -> None:
        path = out if mode == "complete" else f"{out}/batch={number}"
        (sink or (lambda df, p: df.write.mode("overwrite").parquet(p)))(batch, path)

    writer = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", state)
    writer.trigger(availableNow=True).start().awaitTermination()
    got = spark.read.parquet(out)
    return got if mode == "complete" else got.drop("batch")


def stream_hybrid_join(r: DataFrame, stream: DataFrame, spec: JoinSpec, cl: Cluster, t: int) -> DataFrame:
    """Each micro-batch is placed and split by its own local counts; r is read from its table each time."""

    def sink(batch: DataFrame, path: str) -> None:
        batch.persist()
        hybrid_query_join(r, batch, spec, cl, t).write.mode("overwrite").parquet(path)
        batch.unpersist()

    return finish(stream, "append", sink)


def tumbling(stream: DataFrame, time: str, width: str, slide: str | None = None) -> DataFrame:
    return stream.withWatermark(time, "10 minutes").groupBy(F.window(time, width, slide)).agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, time: str, key: str, gap: str) -> DataFrame:
    return stream.withWatermark(time, "10 minutes").groupBy(F.session_window(time, gap), key).agg(F.count("*").alias("n"))


def track_hot_keys(stream: DataFrame, half: float = 1.0) -> DataFrame:
    """(node, k, c) counts of a stream of (node, k), each batch's added to `half` times the count so far."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        had = state.get[0] if state.exists else 0.0
        now = had * half + sum(len(f) for f in frames)
        state.update((now,))
        yield pd.DataFrame({"node": [key[0]], "k": [key[1]], "c": [now]})

    return stream.groupBy("node", "k").applyInPandasWithState(step, "node int, k long, c double", "c double", "update", GroupStateTimeout.NoTimeout)
