"""Connected components by alternating star contraction.

Each round rewires edges towards the smallest id seen so far: first every larger neighbour of a
vertex is hooked to the smallest id around it, then every smaller one. Both halves are one
``min`` aggregate (with map-side combine) and one equi-join, so a hub of any degree is
pre-aggregated before the shuffle. The aggregate is a table of its own when it is joined, so both
sides of the join have an exchange of their own and adaptive skew handling can split a hub's edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.storage import durable, release


ROWS_PER_FILE = 100_000


def _rewire_larger(edges: DataFrame, files: int) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = durable(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")).withColumnRenamed("u", "k"), files=files)
    return (
        both.filter("v > u").join(low, F.col("u") == F.col("k"))
        .select(F.least("v", "m").alias("u"), F.greatest("v", "m").alias("v"))
        .filter("u < v").distinct()
    )


def _rewire_smaller(edges: DataFrame, files: int) -> DataFrame:
    # u < v: v's smaller neighbours are the u of its rows
    low = durable(edges.groupBy("v").agg(F.min("u").alias("m")).withColumnRenamed("v", "k"), files=files)
    joined = edges.join(low, F.col("v") == F.col("k")).select("u", "m").filter("m < u")
    return (
        joined.select(F.col("m").alias("u"), F.col("u").alias("v"))
        .union(low.select(F.col("m").alias("u"), F.col("k").alias("v")))
        .distinct()
    )


def _stamp(df: DataFrame) -> tuple:
    digest = F.xxhash64("u", "v")
    high = F.shiftrightunsigned(digest, 20).cast("decimal(18,0)")  # 44 bits each: a long would overflow from 524288 rows on
    return tuple(df.agg(F.count(F.lit(1)), F.bit_xor(digest), F.sum(high)).first())


def components(edges: DataFrame, max_rounds: int = 60, rows: int | None = None) -> DataFrame:
    """(u, v) links -> (vid, label): label is the smallest id that a vertex can reach.

    ``rows``, where the caller knows it, bounds the links and with them the files that are written.
    Only vertices with an edge appear. Loops and nulls are ignored; an empty input gives an
    empty result. Raises if ``max_rounds`` is not enough, never returns a partial labelling.
    """
    now = durable(
        edges.select(F.least("u", "v").cast("long").alias("u"), F.greatest("u", "v").cast("long").alias("v"))
        .filter("u < v").distinct(), files=None if rows is None else -(-rows // ROWS_PER_FILE)
    )
    loops = edges.select(F.explode(F.array(F.col("u").cast("long"), F.col("v").cast("long"))).alias("vid")).filter("vid is not null").distinct()
    stamp, parts = _stamp(now), int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    for _ in range(max_rounds):
        if stamp[0] == 0:
            break
        files = min(parts, -(-2 * stamp[0] // ROWS_PER_FILE))  # a round has at most two rows for each edge before it
        half = durable(_rewire_larger(now, files), files=files)
        new = durable(_rewire_smaller(half, files), files=files)
        release(half)
        new_stamp = _stamp(new)
        release(now)
        now = new
        if new_stamp == stamp:
            break
        stamp = new_stamp
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    labels = now.groupBy(F.col("v").alias("vid")).agg(F.min("u").alias("label"))
    return loops.join(labels, "vid", "left").select("vid", F.coalesce("label", "vid").alias("label"))
