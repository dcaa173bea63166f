"""Three interchangeable ways to move staged messages to the owners of their targets.

All take an outbox (ctx, target, sender, src_part, dst_part) and return the same rows dealt by
dst_part; they differ in what they compute on the way. Spark has no remote writes: these are the
layouts and volumes of the transports, not their network mechanism, so counts, bytes and layouts
carry over to other systems and times do not.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sparkmatch.operators import partitioning as P

RECORD_BYTES, ENVELOPE_BYTES = 24, 40
_PAIR = ("src_part", "dst_part")
COLUMNS = ["ctx", "target", "sender", "src_part", "dst_part"]


class Exchange:
    """stage: mark rows for sending; deliver: move what is staged; consume: rows as the owner reads them."""

    name = ""

    def __init__(self, arcs: DataFrame, p: int):
        self.p, self.staged = p, None

    def stage(self, outbox: DataFrame) -> None:
        self.staged = outbox.select(COLUMNS)

    def deliver(self) -> DataFrame:
        raise NotImplementedError

    def consume(self, delivered: DataFrame) -> DataFrame:
        return delivered.select(COLUMNS)

    def run(self, outbox: DataFrame) -> DataFrame:
        self.stage(outbox)
        return self.consume(self.deliver())


def _all_arrived(delivered: DataFrame, size) -> DataFrame:
    """Raise where the records of a pair (``size`` of each row) are not as many as its sender announced in ``expected``."""
    got = F.sum(size).over(W.partitionBy(*_PAIR))
    wrong = F.raise_error(F.concat(F.lit("records lost between owners "), "src_part", F.lit(" and "), "dst_part")).cast("boolean")
    return delivered.withColumn("_got", got).filter(F.when(F.col("_got") == F.col("expected"), F.lit(True)).otherwise(wrong)).drop("_got")


class PointToPoint(Exchange):
    """One record per message, never aggregated."""

    name = "p2p"

    def deliver(self) -> DataFrame:
        return self.staged.repartition(self.p, "dst_part")


class NeighbourCollective(Exchange):
    """Counts first, then one buffer per pair of neighbouring owners and chunk, once per superstep."""

    name = "nbr_coll"

    def __init__(self, arcs: DataFrame, p: int, max_buffer_rows: int = 4096):
        super().__init__(arcs, p)
        self.max_buffer_rows = max_buffer_rows

    def deliver(self) -> DataFrame:
        pair = W.partitionBy("src_part", "dst_part")
        numbered = self.staged.withColumn("_chunk", F.floor((F.row_number().over(pair.orderBy("ctx", "target", "sender")) - 1) / self.max_buffer_rows))
        buffers = numbered.groupBy("src_part", "dst_part", "_chunk").agg(F.collect_list(F.struct("ctx", "target", "sender")).alias("buffer"))
        counts = buffers.groupBy("src_part", "dst_part").agg(F.sum(F.size("buffer")).alias("expected"))
        return buffers.join(counts, ["src_part", "dst_part"]).repartition(self.p, "dst_part")

    def consume(self, delivered: DataFrame) -> DataFrame:
        return _all_arrived(delivered, F.size("buffer")).select("src_part", "dst_part", F.explode("buffer").alias("m")).select("m.*", "src_part", "dst_part").select(COLUMNS)


class OneSided(Exchange):
    """Records go to slots worked out in advance; slots are checked against the window's capacity."""

    name = "one_sided"

    def __init__(self, arcs: DataFrame, p: int):
        super().__init__(arcs, p)
        from sparkmatch.storage import durable

        self.layout = durable(P.remote_layout(P.send_layout(arcs)))
        self.used: DataFrame | None = None

    def deliver(self) -> DataFrame:
        from sparkmatch.storage import durable, release

        put = durable(P.put_slots(self.staged, self.layout, self.used))  # the flush: written before anyone reads
        sent = P.count_exchange(put).withColumnRenamed("n", "more")
        before = self.used
        now = sent.withColumn("sent", F.col("more")) if before is None else sent.join(before, ["src_part", "dst_part"], "full").withColumn("sent", F.coalesce("sent", F.lit(0)) + F.coalesce("more", F.lit(0)))
        self.used = durable(now.select("src_part", "dst_part", "sent"))
        release(before)
        return put.join(sent.withColumnRenamed("more", "expected"), list(_PAIR)).withColumn("slot", F.when(F.col("slot") < F.col("remote_base") + F.col("capacity"), F.col("slot")).otherwise(
            F.raise_error(F.lit("a slot lies beyond its window")).cast("long"))).repartition(self.p, "dst_part")

    def consume(self, delivered: DataFrame) -> DataFrame:
        return _all_arrived(delivered.filter("slot is not null"), F.lit(1)).sortWithinPartitions("dst_part", "slot").select(COLUMNS)


EXCHANGES = {c.name: c for c in (PointToPoint, OneSided, NeighbourCollective)}


def make_exchange(name: str, arcs: DataFrame, p: int) -> Exchange:
    if name not in EXCHANGES:
        raise ValueError(f"exchange is one of {sorted(EXCHANGES)}")
    return EXCHANGES[name](arcs, p)
