"""Packed shuffles, checked broadcasts, scratch tables and components.

Operators that move many small records between tasks pack them as binary
blobs, one per (task, target), so the shuffle moves a few large rows. Lineage is
cut by Parquet tables in the folder that ``spark.checkpoint.dir`` names, which
all executors share; nothing is kept on one machine's disk.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Largest number of rows (of a few dozen bytes each) that is broadcast; above it Spark shuffles.
BROADCAST_ROWS = 500_000
BROADCAST_BYTES = 64_000_000
#: Largest number of rows (of a few numbers) that tasks get as sorted arrays.
PACKED_ROWS = 8_000_000
#: Whether the shuffle files of a query are removed once it has ended.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def scratch_folder(spark: SparkSession) -> str:
    """A new folder under the session's checkpoint folder; it goes when the driver's JVM ends.

    Where none is set, a temporary folder serves, but only if the executors run on this machine.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = f"file://{tempfile.gettempdir()}/joinsample-scratch"
    own = f"{root.rstrip('/')}/llm-{spark.sparkContext.applicationId}"
    path = spark._jvm.org.apache.hadoop.fs.Path(own)
    files = path.getFileSystem(spark._jsc.hadoopConfiguration())
    if not files.exists(path):
        files.mkdirs(path)
        files.deleteOnExit(path)
    return f"{own}/{uuid.uuid4().hex}"


def saved(df: DataFrame, rows: int | None = None, shuffled: bool = False) -> DataFrame:
    """Written to the shared folder and read back: cuts lineage, survives lost executors, has known size.

    ``rows``: about how many there are, if that is known; ``shuffled``: narrow rows that come from a shuffle. Then no
    more files are written than rows or cores ask for.
    """
    spark = df.sparkSession
    path = scratch_folder(spark)
    if rows is not None or shuffled:
        df = df.coalesce(max(1, spark.sparkContext.defaultParallelism if rows is None else min(-(-rows // 50_000), 4096)))
    # nothing reads the shuffles of a finished write again: they leave the disk at once, not when the driver collects garbage
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def forget(df: DataFrame) -> None:
    """Deletes what `saved` wrote, once nothing reads it any more."""
    spark = df.sparkSession
    for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def small(df: DataFrame, rows: int | None = None, blob: str | None = None, hashed: bool = False) -> DataFrame:
    """``df`` with a broadcast hint if it is counted to be small enough; else as it is (a shuffle join).

    ``blob``: a binary column whose bytes are counted too; ``hashed``: when it is shuffled, the other side (texts) is not sorted.
    """
    if blob is not None:
        rows, size = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.length(blob)), F.lit(0))).first()
        return F.broadcast(df) if rows <= BROADCAST_ROWS and size <= BROADCAST_BYTES else df.hint("shuffle_hash") if hashed else df
    return F.broadcast(df) if (df.count() if rows is None else rows) <= BROADCAST_ROWS else df


def located(texts: DataFrame, places: DataFrame) -> tuple[DataFrame, Callable[[pa.RecordBatch], pa.RecordBatch]]:
    """For the rows of ``texts`` (id, text) that ``places`` (id and other numbers, one row an id) names: a table, and what
    makes of its batches (id, text, the other numbers).

    Places go to the tasks that scan the texts, as arrays, so texts are not shuffled; only beyond ``PACKED_ROWS`` they are.
    """
    if places.count() > PACKED_ROWS:
        return texts.join(places, "id").select("id", "text", *places.columns[1:]), lambda batch: batch
    table = places.toArrow()
    ids, *others = (table.column(i).to_numpy() for i in range(table.num_columns))
    order, names = np.argsort(ids), ["id", "text", *places.columns[1:]]
    ids, others = ids[order], [x[order] for x in others]

    def pick(batch: pa.RecordBatch) -> pa.RecordBatch:
        own = batch.column(0).to_numpy(zero_copy_only=False)
        at = np.searchsorted(ids, own)
        hit = np.flatnonzero(np.take(ids, at, mode="clip") == own) if len(ids) else at[:0]
        return pa.RecordBatch.from_arrays([*batch.take(pa.array(hit)).columns, *(pa.array(x[at[hit]]) for x in others)], names=names)

    return texts, pick


def input_partitions(df: DataFrame, least: int = 12) -> int:
    """Targets of a packed shuffle: two for each partition that the scan of ``df`` makes, so they grow with the input."""
    return max(least, 2 * df.rdd.getNumPartitions())


def dealt(df: DataFrame, n: int, target: str) -> DataFrame:
    """Rows sent to the partition whose number ``target`` holds."""
    return df.repartitionById(n, F.col(target).cast("int"))


def per_task(df: DataFrame, work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``work`` on the batches of each task; what it held goes back to the machine, as workers live on."""

    def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(batches)
        finally:
            release()

    return df.mapInArrow(tidy, schema)


def release() -> None:
    """Returns freed memory of Arrow and of the C library to the machine."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def split_by(values: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(value, indices of its rows in their order) for each distinct value."""
    if not len(values):
        return
    order = np.argsort(values, kind="stable")
    ordered = values[order]
    cut = np.flatnonzero(ordered[1:] != ordered[:-1]) + 1
    for part in np.split(order, cut):
        yield int(values[part[0]]), part


def components(edges: DataFrame) -> DataFrame:
    """Connected components of ``edges`` (a, b): one row (id, root) per node that is not its component's smallest.

    Alternating large-star and small-star steps until nothing changes; each
    step is two aggregations and two joins, its minimum taken by partial
    aggregation first, so a node with very many edges does not meet in one
    task. Self-loops and nulls are ignored; an empty table gives an empty one.
    """
    now = saved(
        edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), shuffled=True
    )
    mark = _mark(now)
    while mark[0]:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        near = large.groupBy("a").agg(F.min("b").alias("m"))
        joined = large.join(near, "a")
        step = (
            joined.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
            .unionByName(near.select("a", F.col("m").alias("b")))
            .distinct()
        )
        before, now = now, saved(step, 2 * mark[0])
        new = _mark(now)
        forget(before)
        if new == mark:
            break
        mark = new
    return now.select(F.col("a").alias("id"), F.col("b").alias("root"))


def _mark(edges: DataFrame) -> tuple:
    """Row count and an order-free digest: equal for equal edge sets."""
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    return int(row[0]), row[1]


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Local union-find over int64 edges: (node, smallest node of its component) for all but those."""
    if not len(a):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)], flat[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        old = label.copy()
        np.minimum.at(label, label[x], low)
        np.minimum.at(label, label[y], low)
        np.minimum.at(label, x, low)
        np.minimum.at(label, y, low)
        while True:
            jumped = label[label]
            if np.array_equal(jumped, label):
                break
            label = jumped
        if np.array_equal(old, label):
            break
    moved = label != np.arange(len(nodes))
    return nodes[moved], nodes[label[moved]]
