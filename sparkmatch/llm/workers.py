"""What the Python-backed operators share: bounded Arrow batches, memory given back, hash samples."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BATCH_ROWS = 500
BATCH_BYTES = 8 << 20


def small_batches(spark: SparkSession) -> None:
    """Bound the rows (and, where Spark has the setting, the bytes) of a batch that goes to a Python worker: texts are long."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    if spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch", None) is not None:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def give_back() -> None:
    """Return freed memory to the system: workers are kept and reused, and the next stage's need it."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to trim


def trimmed(run):
    """A mapInArrow function that gives memory back when its task ends."""
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return wrapped


def hash_sample(df: DataFrame, key: F.Column, columns: list[str], limit: int) -> DataFrame:
    """At most ``limit`` rows of ``columns``: those with the smallest hashes of ``key``, one per hash.

    A first count turns the limit into a threshold on the hash, so every task sends only its own
    share of about twice the limit, however many tasks there are; equal keys are merged before that.
    """
    hashed = df.select(key.alias("_h"), *columns)
    n = hashed.count()
    if n > 4 * limit:
        hashed = hashed.filter(F.col("_h").bitwiseAND(F.lit((1 << 53) - 1)) <= F.lit(int((1 << 53) * min(1.0, 2 * limit / n))))
    merged = hashed.groupBy("_h").agg(F.min(F.struct(*columns)).alias("r"))
    return merged.orderBy("_h").limit(limit).select("r.*")
