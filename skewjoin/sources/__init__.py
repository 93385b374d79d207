"""Tables in and out: the given Parquet tables, other formats, skew profiles, node-placed tables."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder all executors share; a temporary one where the session names none and runs on this machine
    alone. `clear_scratch` removes what was made, at the latest when the process ends."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not hasattr(spark.sparkContext, "_scratch"):
            spark.sparkContext._scratch = tempfile.mkdtemp(prefix="scratch-")
            atexit.register(shutil.rmtree, spark.sparkContext._scratch, ignore_errors=True)
        root = spark.sparkContext._scratch
    path = f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    _MADE.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


_MADE: dict[str, list[str]] = {}


def clear_scratch(spark: SparkSession) -> int:
    """Removes the scratch folders of this application; joins built on them must be done. Returns their number."""
    paths = _MADE.pop(spark.sparkContext.applicationId, [])
    jvm = spark._jvm
    for p in paths:
        path = jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return len(paths)


@dataclass(frozen=True)
class Settled:
    """A small table that several steps use, written to a scratch folder: kept through lost executors, its rows and bytes known."""

    df: DataFrame
    rows: int
    size: int


def settled(df: DataFrame, name: str) -> Settled:
    """Writes df and reads it again. Rows and bytes (fixed widths, and what strings, binaries and nested values hold) are
    observed while writing; a task that runs twice can only make them larger."""
    size = F.lit(16 + 8 * len(df.columns)).cast("long")
    for f in df.schema.fields:
        if isinstance(f.dataType, (T.StringType, T.BinaryType)):
            size = size + F.coalesce(F.octet_length(f.name), F.lit(0))
        elif isinstance(f.dataType, (T.StructType, T.ArrayType, T.MapType)):
            size = size + F.coalesce(F.octet_length(F.to_json(F.struct(F.col(f.name)))), F.lit(0))
    seen, path = Observation(), scratch(df.sparkSession, name)
    df.observe(seen, F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(size), F.lit(0)).alias("size")).write.parquet(path)
    got = seen.get
    return Settled(df.sparkSession.read.schema(df.schema).parquet(path), got["rows"], got["size"])


def roundtrip(df: DataFrame, kind: str) -> DataFrame:
    """Writes df in a format and reads it again with its schema."""
    path = scratch(df.sparkSession, kind)
    options = {"header": "true", "timestampFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS"} if kind == "csv" else {}
    df.write.format(kind).options(**options).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).options(**options).load(path)


def partitioned(df: DataFrame, column: str) -> DataFrame:
    """Written in a directory for each value of a column; reads prune directories."""
    path = scratch(df.sparkSession, "partitioned")
    df.repartition(column).write.partitionBy(column).parquet(path)
    fields = [f for f in df.schema.fields if f.name != column] + [df.schema[column]]
    return df.sparkSession.read.schema(T.StructType(fields)).parquet(path)


def bucketed(df: DataFrame, column: str, buckets: int) -> DataFrame:
    """Written as a table bucketed by a column: joins and placements on it need no exchange later."""
    name = f"bucketed_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, column).sortBy(column).format("parquet").option("path", scratch(df.sparkSession, "bucketed")).saveAsTable(name)
    return df.sparkSession.table(name)


def save_profile(counts: DataFrame, path: str) -> None:
    """Local counts, a directory for each node, the most frequent key first; a later threshold prunes by statistics."""
    counts.repartition("node").sortWithinPartitions("node", F.desc("c"), "k").write.mode("overwrite").partitionBy("node").parquet(path)


def load_hot(spark: SparkSession, path: str, t: int) -> DataFrame:
    """(node, k, c) of keys hot at a threshold, from a saved profile."""
    return spark.read.parquet(path).where(F.col("c") > t).select(F.col("node").cast("int").alias("node"), "k", "c")
