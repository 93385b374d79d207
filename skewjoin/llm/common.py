"""Helpers shared by the text operators: shared storage, ids, batches and connected components."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: ASCII lower-casing, as the contracts ask (A-Z only; other letters stay).
LOWER = {c: c + 32 for c in range(65, 91)}
LOWER_BYTES = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or a temporary one where none is set and all runs on this machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not hasattr(spark.sparkContext, "_llm_shared"):
            spark.sparkContext._llm_shared = tempfile.mkdtemp(prefix="shared-")
            atexit.register(shutil.rmtree, spark.sparkContext._llm_shared, ignore_errors=True)
        root = spark.sparkContext._llm_shared
    return root.rstrip("/")


#: Spark's run-time setting that removes a query's exchanged files when the query has ended.
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it again: cuts lineage and survives lost executors.

    What df exchanged to get there is never read again, so its files go as soon as it is written."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEAN)
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_CLEAN, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Removes the files of materialised tables that nothing reads any more."""
    for df in tables:
        sc = df.sparkSession.sparkContext
        path = sc._jvm.org.apache.hadoop.fs.Path(df._written_at)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


#: Spark's run-time setting of the bytes of rows that travel to a Python worker at once.
_AT_ONCE = "spark.sql.execution.arrow.maxBytesPerBatch"


@contextlib.contextmanager
def small_batches(spark: SparkSession, size: int = 4 << 20) -> Iterator[None]:
    """What is run inside sends rows to Python workers in batches of about `size` bytes (a larger row goes alone): a batch
    lies several times in memory, in the executor's buffers and in the worker."""
    before = spark.conf.get(_AT_ONCE)
    spark.conf.set(_AT_ONCE, str(size))
    try:
        yield
    finally:
        spark.conf.set(_AT_ONCE, before)


def size_of(df: DataFrame) -> int:
    """Bytes the optimizer expects of df's rows."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lean_memory() -> None:
    """Large arrays of this process go back to the system as soon as they are freed (glibc; elsewhere nothing happens)."""
    try:
        libc = ctypes.CDLL(None)
        libc.mallopt(-3, 1 << 20)  # M_MMAP_THRESHOLD
        libc.malloc_trim(0)
    except (OSError, AttributeError):
        pass


def remainder(column: str, modulus: int) -> F.Column:
    """crc32 of the value as text, modulo; null stays null."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def held_out(column: str, modulus: int, fold: int = 2) -> F.Column:
    """True where the row's crc32 remainder is the fold; a null id is never held out."""
    return F.coalesce(remainder(column, modulus) == fold, F.lit(False))


def blocks(texts: list, limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive texts of about `limit` characters together (a longer text stands alone)."""
    lo = total = 0
    for i, t in enumerate(texts):
        n = len(t) if t is not None else 0
        if i > lo and total + n > limit:
            yield lo, i
            lo, total = i, 0
        total += n
    if lo < len(texts):
        yield lo, len(texts)


def map_arrow(df: DataFrame, rows: Callable[[dict[str, list]], Iterator[dict]], schema: T.StructType | str) -> DataFrame:
    """mapInArrow over plain Python lists: `rows` turns a batch's columns into dicts of output columns."""
    schema = T.StructType.fromDDL(schema) if isinstance(schema, str) else schema
    from pyspark.sql.pandas.types import to_arrow_schema

    out = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                part = b.slice(lo, 2000)
                for cols in rows({n: part.column(i).to_pylist() for i, n in enumerate(part.schema.names)}):
                    yield pa.RecordBatch.from_arrays([pa.array(cols[f.name], f.type) for f in out], schema=out)

    return df.mapInArrow(run, schema)


def components(edges: DataFrame, max_rounds: int = 40) -> DataFrame:
    """Connected components of edges (u, v): returns (node, component) for every node that isn't
    itself the smallest of its component.

    Alternates the two star contractions on (larger, smaller) edges until nothing changes; each round is
    written to the shared folder. Hubs are only ever met by aggregations that combine on the map side and
    by joins that adaptive execution splits.
    """
    spark = edges.sparkSession
    e = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct()
    e = materialise(e, "edges")

    def stamp(df: DataFrame) -> tuple:
        r = df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        return r[0], r[1]

    before = stamp(e)
    if before[0] == 0:
        return spark.createDataFrame([], "node long, component long")
    for _ in range(max_rounds):
        both = e.unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        # a node's smaller neighbours and the node itself all point to the smallest of them
        small = large.join(least, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        e = materialise(small.where("u <> v").distinct(), "edges")
        if (now := stamp(e)) == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    # settled edges are stars: every node points to its smallest
    return e.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component")
