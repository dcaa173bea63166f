"""Synthetic graph families from ``spark.range`` and hashes: equal seeds give equal graphs on any cluster."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkmatch.operators.canonical import canonical_edges

WEIGHTS = ("uniform_hash", "distance", "unit")


def _unit(*cols) -> Column:
    """A number in [0, 1) from a hash."""
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 53)) / F.lit(float(1 << 53))


def _weight(kind: str, seed: int) -> Column:
    if kind == "unit":
        return F.lit(1).cast("long")
    if kind == "uniform_hash":
        return (F.pmod(F.xxhash64("u", "v", F.lit(seed + 7)), F.lit(1_000_000)) + 1).cast("long")
    raise ValueError(f"weights are one of {WEIGHTS} (distance: rgg only)")


def grid(spark: SparkSession, rows: int, cols: int, weights: str = "unit", seed: int = 0) -> DataFrame:
    """A rows x cols grid with ordered ids."""
    v = spark.range(rows * cols)
    right = v.filter(F.col("id") % cols < cols - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))
    down = v.filter(F.col("id") < (rows - 1) * cols).select(F.col("id").alias("u"), (F.col("id") + cols).alias("v"))
    return right.union(down).withColumn("w", _weight(weights, seed))


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"), F.lit(1).cast("long").alias("w"))


def rmat(spark: SparkSession, scale: int, ef: int = 16, a: float = 0.57, b: float = 0.19, c: float = 0.19, seed: int = 1, weights: str = "uniform_hash", raw: bool = False) -> DataFrame:
    """ef * 2^scale edge draws, each a quadrant choice per bit; loops and repeats leave unless ``raw``."""
    u = v = F.lit(0).cast("long")
    for bit in range(scale):
        x = _unit("id", F.lit(bit), F.lit(seed))
        u = u + F.when(x >= a + b, F.lit(1 << bit)).otherwise(0)
        v = v + F.when(((x >= a) & (x < a + b)) | (x >= a + b + c), F.lit(1 << bit)).otherwise(0)
    drawn = spark.range(ef << scale).select(u.alias("u"), v.alias("v"))
    return drawn if raw else canonical_edges(drawn.withColumn("w", F.lit(1).cast("long"))).withColumn("w", _weight(weights, seed))


def rgg_radius(n: int) -> float:
    """Midpoint of two connectivity radii in the unit square, the default d."""
    return (math.sqrt(math.log(n) / (math.pi * n)) + math.sqrt(2.0736 / n)) / 2


def rgg_points(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    """(vid, x, y) with ids ascending in x, so that blocks of ids are strips."""
    from sparkmatch.operators.partitioning import dense_index

    raw = spark.range(n).select(_unit("id", F.lit(seed)).alias("x"), _unit("id", F.lit(seed + 1)).alias("y"), "id")
    return dense_index(raw, "x", "id", name="vid").select("vid", "x", "y")


def rgg(spark: SparkSession, n: int, d: float | None = None, seed: int = 1, weights: str = "distance") -> DataFrame:
    """Points closer than d are joined: points meet in cells of side d and the cells beside them (equi-join, then the exact test)."""
    d = d or rgg_radius(n)
    p = rgg_points(spark, n, seed).withColumns({"cx": F.floor(F.col("x") / d), "cy": F.floor(F.col("y") / d)})
    near = F.explode(F.array(*(F.struct((F.col("cx") + i).alias("cx"), (F.col("cy") + j).alias("cy")) for i in (-1, 0, 1) for j in (-1, 0, 1))))
    q = p.select(F.col("vid").alias("v"), F.col("x").alias("x2"), F.col("y").alias("y2"), near.alias("c")).select("v", "x2", "y2", "c.cx", "c.cy")
    dist = F.sqrt(F.pow(F.col("x") - F.col("x2"), 2) + F.pow(F.col("y") - F.col("y2"), 2))
    close = p.join(q, ["cx", "cy"]).filter(F.col("vid") < F.col("v")).select(F.col("vid").alias("u"), "v", dist.alias("dist")).filter(F.col("dist") < d)
    if weights == "distance":
        return close.select("u", "v", (F.lit(1_000_000) - F.floor(F.col("dist") / d * 999_999)).cast("long").alias("w"))
    return close.select("u", "v").withColumn("w", _weight(weights, seed))


def sbm(spark: SparkSession, n: int, blocks: int, degree: int = 16, inside: float = 0.5, seed: int = 1, weights: str = "uniform_hash") -> DataFrame:
    """Block model with strong overlap and little size variation: each vertex draws degree/2 partners, a share of them in its block."""
    half = max(1, degree // 2)
    size = max(1, n // blocks)
    draw = spark.range(n).select(F.col("id").alias("a"), F.explode(F.sequence(F.lit(0), F.lit(half - 1))).alias("k"))
    skewed = F.pow(_unit("a", "k", F.lit(seed)), F.lit(1.5))  # low offsets are more popular: corrected degrees
    own = F.floor(F.col("a") / size) * size + F.floor(skewed * size)
    other = F.floor(_unit("a", "k", F.lit(seed + 1)) * n)
    b = F.when(_unit("a", "k", F.lit(seed + 2)) < inside, own).otherwise(other)
    return canonical_edges(draw.select(F.col("a").alias("u"), F.least(b, F.lit(n - 1)).alias("v"), F.lit(1).cast("long").alias("w"))).withColumn("w", _weight(weights, seed))


def banded(spark: SparkSession, n: int, band: int, fill: float = 0.3, shuffle_ids: bool = False, seed: int = 1, weights: str = "uniform_hash") -> DataFrame:
    """A banded matrix with a given share of its entries; ``shuffle_ids`` relabels by a random order to hide the band."""
    from sparkmatch.operators.partitioning import dense_index

    e = spark.range(n).select(F.col("id").alias("u"), F.explode(F.sequence(F.lit(1), F.lit(band))).alias("k")).withColumn("v", F.col("u") + F.col("k"))
    e = e.filter((F.col("v") < n) & ((F.col("k") == 1) | (_unit("u", "k", F.lit(seed)) < fill))).select("u", "v")
    if shuffle_ids:
        new = dense_index(spark.range(n).withColumn("h", F.xxhash64("id", F.lit(seed))), "h", "id", name="pos")
        e = e.join(new.select(F.col("id").alias("u"), F.col("pos").alias("pu")), "u").join(new.select(F.col("id").alias("v"), F.col("pos").alias("pv")), "v").select(F.least("pu", "pv").alias("u"), F.greatest("pu", "pv").alias("v"))
    return e.withColumn("w", _weight(weights, seed))
