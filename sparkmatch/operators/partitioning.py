"""Vertex distribution, ghosts, process graph and the layout of one-sided transfers.

Global positions come from a two-level index: a range exchange, a count per range and the running
sum of those few counts, never a window over all rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sparkmatch.functions.ties import portable_hash
from sparkmatch.storage import durable

SKETCH_ERROR = 0.02


def _ranged(df: DataFrame, order: list) -> DataFrame:
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return durable(df.repartitionByRange(n, *order).withColumn("_range", F.spark_partition_id()))


def _bases(counts: DataFrame) -> DataFrame:
    """(_range, _base) from (_range, n): one row per range, so one small window."""
    w = W.orderBy("_range").rowsBetween(W.unboundedPreceding, -1)
    return counts.select("_range", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("_base"))


def dense_index(df: DataFrame, *order: str, name: str = "idx") -> DataFrame:
    """Add the rank from 0 of each row under ``order`` (distinct rows)."""
    ranged = _ranged(df, [F.col(c) for c in order])
    base = _bases(ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("n")))
    local = F.row_number().over(W.partitionBy("_range").orderBy(*order)) - 1
    return ranged.withColumn(name, local.cast("long")).join(F.broadcast(base), "_range").withColumn(name, F.col(name) + F.col("_base")).drop("_range", "_base")


def running_total(df: DataFrame, key: str, value: str, name: str) -> DataFrame:
    """Add the sum of ``value`` over all rows with a smaller ``key``."""
    ranged = _ranged(df, [F.col(key)])
    base = _bases(ranged.groupBy("_range").agg(F.sum(value).alias("n")))
    before = F.coalesce(F.sum(value).over(W.partitionBy("_range").orderBy(key).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return ranged.withColumn(name, before).join(F.broadcast(base), "_range").withColumn(name, (F.col(name) + F.col("_base")).cast("long")).drop("_range", "_base")


def owner_block(vids: DataFrame, p: int) -> DataFrame:
    """(vid, idx, part): equal ranges of the sorted ids."""
    index = dense_index(vids.select("vid").distinct(), "vid")
    n = index.count()
    return index.withColumn("part", F.floor(F.col("idx") * p / F.lit(max(1, n))).cast("int"))


def owner_hash(vids: DataFrame, p: int, portable: bool = False) -> DataFrame:
    """(vid, part) by a hash of the id; the portable form hashes the dense index, as the SQL does."""
    if portable:
        index = dense_index(vids.select("vid").distinct(), "vid")
        return index.withColumn("part", (portable_hash(F.col("idx")) % p).cast("int"))
    return vids.select("vid").distinct().withColumn("part", F.pmod(F.xxhash64("vid"), F.lit(p)).cast("int"))


def owner_balanced(degrees: DataFrame, p: int) -> DataFrame:
    """(vid, deg, part): ranges of ids with about equal sums of degrees."""
    total = degrees.agg(F.sum("deg")).first()[0] or 1
    return running_total(degrees, "vid", "deg", "before").withColumn("part", F.least(F.lit(p - 1), F.floor(F.col("before") * p / F.lit(total))).cast("int")).drop("before")


def owner_by_position(positions: DataFrame, p: int) -> DataFrame:
    """(vid, part): equal ranges of a given order (vid, pos)."""
    n = positions.count()
    return positions.select("vid", F.floor(F.col("pos") * p / F.lit(max(1, n))).cast("int").alias("part"))


def ghosts(arcs: DataFrame) -> DataFrame:
    """(part, ghost_vid, ghost_part, incidences) of arcs with src_part and dst_part."""
    return arcs.filter("src_part <> dst_part").groupBy(F.col("src_part").alias("part"), F.col("dst").alias("ghost_vid"), F.col("dst_part").alias("ghost_part")).agg(F.count(F.lit(1)).alias("incidences"))


def ghost_estimate(arcs: DataFrame, error: float = SKETCH_ERROR) -> DataFrame:
    """(part, estimate): the number of ghosts of each owner by a sketch, without a shuffle of the cross arcs."""
    return arcs.filter("src_part <> dst_part").groupBy(F.col("src_part").alias("part")).agg(F.approx_count_distinct("dst", error).alias("estimate"))


def process_graph(arcs: DataFrame) -> DataFrame:
    """(a, b, n_cross, n_ghost), a < b: cross edges and ghosts (of both sides) shared by two owners."""
    lo, hi = F.least("part", "ghost_part").alias("a"), F.greatest("part", "ghost_part").alias("b")
    return ghosts(arcs).groupBy(lo, hi).agg((F.sum("incidences") / 2).cast("long").alias("n_cross"), F.count(F.lit(1)).alias("n_ghost"))


def process_degrees(pg: DataFrame, p: int) -> DataFrame:
    """(part, deg) for all ``p`` owners; isolated ones have 0."""
    ends = pg.select(F.explode(F.array("a", "b")).alias("part")).groupBy("part").agg(F.count(F.lit(1)).alias("deg"))
    return pg.sparkSession.range(p).select(F.col("id").cast("int").alias("part")).join(ends, "part", "left").select("part", F.coalesce("deg", F.lit(0)).alias("deg"))


def pair_counts(arcs: DataFrame) -> DataFrame:
    """(src_part, dst_part, n_ghost, capacity): ghosts that src_part sees in dst_part, and two records per cross incidence."""
    return ghosts(arcs).groupBy(F.col("part").alias("src_part"), F.col("ghost_part").alias("dst_part")).agg(F.count(F.lit(1)).alias("n_ghost"), (2 * F.sum("incidences")).alias("capacity"))


def _prefix(value: str) -> Column:
    return F.coalesce(F.sum(value).over(W.partitionBy("src_part").orderBy("dst_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))


def send_layout(arcs: DataFrame) -> DataFrame:
    """(src_part, dst_part, n_ghost, capacity, send_base): where each neighbour's records start in the outgoing buffer."""
    return pair_counts(arcs).withColumn("send_base", _prefix("capacity").cast("long"))


def remote_layout(layout: DataFrame) -> DataFrame:
    """Adds remote_base: where this owner may write in the neighbour's window, read from the neighbour's own prefix sum."""
    theirs = layout.select(F.col("dst_part").alias("src_part"), F.col("src_part").alias("dst_part"), F.col("send_base").alias("remote_base"))
    return layout.join(theirs, ["src_part", "dst_part"])


def put_slots(msgs: DataFrame, layout: DataFrame, used: DataFrame | None = None) -> DataFrame:
    """Messages with the slot they are put in: remote base, plus records sent before, plus their own number."""
    rank = F.row_number().over(W.partitionBy("src_part", "dst_part").orderBy("ctx", "target", "sender")) - 1
    out = msgs.withColumn("_k", rank).join(layout.select("src_part", "dst_part", "remote_base", "capacity"), ["src_part", "dst_part"])
    if used is not None:
        out = out.join(used.select("src_part", "dst_part", "sent"), ["src_part", "dst_part"], "left")
    else:
        out = out.withColumn("sent", F.lit(0))
    return out.withColumn("slot", (F.col("remote_base") + F.coalesce("sent", F.lit(0)) + F.col("_k")).cast("long")).drop("_k")


def global_counter_slots(msgs: DataFrame) -> DataFrame:
    """The rejected way: one counter per receiver, shared by all senders."""
    return msgs.withColumn("slot", (F.row_number().over(W.partitionBy("dst_part").orderBy("src_part", "ctx", "target", "sender")) - 1).cast("long"))


def count_exchange(msgs: DataFrame) -> DataFrame:
    """(src_part, dst_part, n): what each receiver must know before it reads."""
    return msgs.groupBy("src_part", "dst_part").agg(F.count(F.lit(1)).alias("n"))
