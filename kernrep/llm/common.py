"""Helpers shared by the training-data operators: tables, durable cuts, connected components."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``.

    Where it is unset, local mode gets a temporary folder and a cluster the warehouse, which all its executors share.
    """
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            warehouse = spark.conf.get("spark.sql.warehouse.dir")
            named = tempfile.mkdtemp(prefix="checkpoint-") if sc.master.startswith("local") else f"{warehouse}/_checkpoints"
        sc.setCheckpointDir(named)
    _end_with(spark, sc.getCheckpointDir())
    return sc.getCheckpointDir()


_ENDING: set[str] = set()


def _end_with(spark: SparkSession, path: str) -> None:
    """Let the application's own checkpoint folder, which holds all that cut() and stored() write, go when the application ends."""
    if path not in _ENDING:
        _ENDING.add(path)
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)


def cut(df: DataFrame) -> DataFrame:
    """Write df to the shared checkpoint folder and go on from there, so that a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str, plain: tuple[str, ...] = ()) -> DataFrame:
    """Like cut(), but as a Parquet table, which later reads can prune by column. plain: columns of hashes, for which no dictionary is tried."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.options(**{f"parquet.enable.dictionary#{c}": "false" for c in plain}).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Rows of texts that go to Python at once, and their bytes, beyond which a batch ends after the row that exceeds them.
TEXT_BATCH_ROWS, TEXT_BATCH_BYTES = 1000, "8m"


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of few rows: of long texts ten thousand at once would take the executors' memory beside the heap.

    The session keeps the setting, because plans read it when they run, which is after an operator has returned.
    """
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(TEXT_BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", TEXT_BATCH_BYTES)


_HELD: dict[str, Callable[[], None]] = {}


def worker_begins(operator: str, forget: Callable[[], None] | None = None) -> None:
    """At the start of a task in Python: workers are reused, so what other operators still hold in this one goes, and freed memory with it.

    ``forget`` empties what this operator keeps from task to task; it is called when a task of another one begins.
    """
    for other in [k for k in _HELD if k != operator]:
        _HELD.pop(other)()
    if forget:
        _HELD[operator] = forget
    _give_back()


def _give_back() -> None:
    """Return this process's freed memory to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # only glibc has it
    if trim:
        trim(0)


def release(spark: SparkSession) -> None:
    """Let go of finished phases' shuffle files: Spark drops them when the driver's JVM collects what refers to them, so it is asked to collect."""
    gc.collect()
    _give_back()
    spark.sparkContext._jvm.System.gc()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges(a, b)``; root is the smallest node reachable.

    Alternates large-star and small-star steps (Kiveris et al., 2014) until no edge changes. A hub's edges are never
    gathered: its smallest neighbour is a partially aggregated minimum, and the join that brings it back is one that
    adaptive execution may split. Loops are dropped; an empty input gives an empty result. Rounds grow with the logarithm
    of the longest chain; an error, not an unfinished result, follows if ``max_rounds`` of them don't suffice.
    """
    e = cut(
        edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b")
        .select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        .distinct()
    )
    before = None
    for _ in range(max_rounds):
        both = e.select("a", "b").unionAll(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a")
        e = cut(
            small.select("a", F.col("m").alias("b"))
            .unionAll(small.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")))
            .distinct()
        )
        now = e.agg(F.count("*"), F.coalesce(F.bit_xor(F.xxhash64("a", "b")), F.lit(0))).first()
        if tuple(now) == before:
            break
        before = tuple(now)
    else:
        raise RuntimeError(f"components are unfinished after {max_rounds} rounds")
    roots = e.select(F.col("b").alias("node")).distinct()
    return e.select(F.col("a").alias("node"), F.col("b").alias("root")).unionAll(roots.select("node", F.col("node").alias("root")))
