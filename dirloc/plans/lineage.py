"""Lineage cuts in a folder that the driver and all executors share."""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

#: Staged tables of this process: (session, path), deleted at exit.
_staged: list[tuple[SparkSession, str]] = []
#: For each settle() that is under way in a thread, the paths of the tables cut in it.
_local = threading.local()


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where that is unset and all run on one machine, a folder of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='dirloc-')}"
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """`df`, computed once and kept as a reliable checkpoint; for rows of a few numbers.

    Inside settle() it is kept as Parquet instead, which takes less room, and goes when settle() ends.
    """
    shared_dir(df.sparkSession)
    return _held(df) if _open() else df.checkpoint(eager=True)


def _open() -> list[list[str]]:
    if not hasattr(_local, "open"):
        _local.open = []
    return _local.open


def _held(df: DataFrame) -> DataFrame:
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    forget(spark, path)
    if _open():
        _open()[-1].append(path)
    df.write.parquet(path, compression="zstd")
    return spark.read.schema(df.schema).parquet(path)


def settle(spark: SparkSession, make: Callable[[], DataFrame]) -> DataFrame:
    """What `make` returns, computed once and kept; all else that was cut on the way is deleted at once.

    So the room taken is that of one step and not of all. The result belongs to the settle() around this one, or else goes
    when this process ends. The JVM then drops the shuffle files of plans that nothing holds any more.
    """
    _open().append([])
    try:
        df = make()
        own = _open().pop()
        try:
            out = _held(df)
        finally:
            _open().append(own)
    finally:
        gone = set(_open().pop())
        for path in gone:
            delete(spark, path)
        _staged[:] = [x for x in _staged if x[1] not in gone]
    del df
    gc.collect()
    spark._jvm.System.gc()
    return out


def stage(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """`df`, written once as Parquet in the shared folder and read back; for wide rows.

    The table goes when drop_staged() is called on the result, or else when this process ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path, partitionBy=partition_by, compression="zstd")
    forget(spark, path)
    out = spark.read.schema(df.schema).parquet(path) if not partition_by else spark.read.parquet(path)
    out._staged_path = path
    return out


def forget(spark: SparkSession, path: str) -> None:
    """Deletes the folder when this process ends."""
    _staged.append((spark, path))


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def drop_staged(df: DataFrame) -> None:
    """Deletes the table behind a result of stage() that nothing reads any more."""
    path = df._staged_path
    delete(df.sparkSession, path)
    _staged[:] = [x for x in _staged if x[1] != path]


@atexit.register
def _drop_all() -> None:
    for spark, path in _staged:
        try:
            delete(spark, path)
        except Exception:  # the JVM may be gone by now; the folder is the cluster's to clean
            return


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """`run`, for mapInArrow(); what memory it has freed goes back to the system when a task ends.

    Python workers stay for tasks to come, beside the executor's JVM; allocators would keep a task's peak for them.
    """

    def out(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            trim()

    return out


def trim() -> None:
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    free = getattr(ctypes.CDLL(None), "malloc_trim", None)  # the C library may not have it
    if free:
        free(0)
