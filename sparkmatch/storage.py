"""Durable intermediate tables.

Iterative plans cut their lineage by writing a table into the shared folder that the session
names in ``spark.checkpoint.dir`` and reading it back: unlike a local checkpoint the files
outlive the executor that wrote them, and unlike ``checkpoint()`` the plan runs once only.
"""

from __future__ import annotations

import tempfile
import threading
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a temporary one only where driver and executors are one process."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    folder = "file://" + tempfile.mkdtemp(prefix="sparkmatch-")
    spark.sparkContext.setCheckpointDir(folder)
    return spark.sparkContext.getCheckpointDir().rstrip("/")


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


_writing: dict = {}  # by session: the writes under way and the setting before them
_lock = threading.Lock()


@contextmanager
def _shuffles_end_with_query(spark: SparkSession):
    """Let Spark delete a query's shuffle files when it ends: what it wrote is read from the table from then on. Threads may write at once."""
    with _lock:
        n, before = _writing.get(spark, (0, None))
        _writing[spark] = n + 1, spark.conf.get(CLEANUP, "false") if n == 0 else before
        spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        with _lock:
            n, before = _writing.pop(spark)
            if n > 1:
                _writing[spark] = n - 1, before
            else:
                spark.conf.set(CLEANUP, before)


def durable(df: DataFrame, partition_by: list[str] | None = None, codec: str = "none", files: int | None = None) -> DataFrame:
    """Write ``df`` once and return it as read back, with a plan that is only a scan.

    The default leaves pages uncompressed: the tables hold ids and hashes that column encodings
    already pack, and block codecs keep off-heap buffers per file that add up over many small
    tables. ``files`` bounds the number of files of a table known to be small.
    """
    if files is not None:
        df = df.coalesce(max(1, files))
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/t-{uuid.uuid4().hex}"
    writer = df.write.mode("error").option("compression", codec)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    with _shuffles_end_with_query(spark):
        writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._durable_path = path
    return out


def release(df: DataFrame | None) -> None:
    """Delete the files behind a frame that ``durable`` returned, once nothing reads them any more."""
    path = getattr(df, "_durable_path", None)
    if path is None:
        return
    jvm = df.sparkSession._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)
    df._durable_path = None


def trimmed(run):
    """A mapInArrow function that gives memory back when its task ends: workers are kept and reused."""
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            _give_back()

    return wrapped


def _give_back() -> None:
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to trim
