"""Joins beyond equality: band, interval and as-of, each as an equi-join on buckets with an exact test after it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def band_join(a: DataFrame, b: DataFrame, left: str, right: str, width: int) -> DataFrame:
    """Rows with |left - right| <= width: right rows go to their bucket and both beside it."""
    x = a.withColumn("_b", F.floor(F.col(left) / width))
    y = b.withColumn("_b", F.explode(F.array(*(F.floor(F.col(right) / width) + i for i in (-1, 0, 1)))))
    return x.join(y, "_b").filter(F.abs(F.col(left) - F.col(right)) <= width).drop("_b")


def interval_pairs(events: DataFrame, seconds: int, at: str = "at", who: str = "user_id") -> DataFrame:
    """(a, b, n): unordered pairs of different users with events within ``seconds``."""
    e = events.select(F.col("event_id").alias("id"), F.col(who).alias("who"), F.col(at).alias("at"))
    f = e.select(*(F.col(c).alias(f"{c}2") for c in e.columns))
    pairs = band_join(e, f, "at", "at2", seconds).filter(F.col("who") < F.col("who2"))
    return pairs.groupBy(F.col("who").alias("a"), F.col("who2").alias("b")).agg(F.count(F.lit(1)).alias("n"))


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str, name: str) -> DataFrame:
    """Left rows with the latest earlier ``value`` of the same key: one sorted pass over both, no pair is formed."""
    both = left.withColumn("_v", F.lit(None).cast(dict(right.dtypes)[value])).withColumn("_s", F.lit(1)).unionByName(
        right.select(key, at, F.col(value).alias("_v"), F.lit(0).alias("_s")), allowMissingColumns=True)
    before = W.partitionBy(key).orderBy(at, F.col("_s").desc()).rowsBetween(W.unboundedPreceding, -1)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(before)).filter("_s = 1").drop("_v", "_s")
