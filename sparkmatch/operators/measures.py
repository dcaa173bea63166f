"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sparkmatch.operators import kernels
from sparkmatch.operators.exchange import ENVELOPE_BYTES, RECORD_BYTES

ARC_BYTES, VERTEX_BYTES = 40, 24


def matching_stats(matching: DataFrame) -> DataFrame:
    """One row: card, weight."""
    return matching.agg(F.count(F.lit(1)).alias("card"), F.coalesce(F.sum("w"), F.lit(0)).cast("long").alias("weight"))


def upper_bound(edges: DataFrame) -> DataFrame:
    """One row: ub, half the sum over vertices of their heaviest edge (rounded down)."""
    both = edges.select(F.explode(F.array("u", "v")).alias("x"), "w").groupBy("x").agg(F.max("w").alias("m"))
    return both.agg(F.expr("coalesce(sum(m), 0) div 2").cast("long").alias("ub"))


def exact_matching(edges: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(keys, opt): optimum of each group with at most 26 vertices, or 12 on one side if bipartite."""
    import pyarrow as pa

    keys = keys or []
    grouped = edges.withColumn("_one", F.lit(0))

    def run(table):
        got = kernels.exact_weight(table.column("u").to_pylist(), table.column("v").to_pylist(), table.column("w").to_pylist())
        return pa.table({k: table.column(k).slice(0, 1) for k in keys} | {"opt": pa.array([got], pa.int64())})

    schema = "".join(f"{k} {dict(edges.dtypes)[k]}, " for k in keys) + "opt bigint"
    return grouped.groupBy(*(keys or ["_one"])).applyInArrow(run, schema)


def check_matching(edges: DataFrame, matching: DataFrame, tie: str = "id") -> DataFrame:
    """One row: bad_vertices, foreign_edges, addable_edges, undominated_edges; all zero for the unique dominant matching."""
    from sparkmatch.functions.ties import tie_value

    m = matching.select("u", "v", "w")
    ends = m.select(F.explode(F.array("u", "v")).alias("x"), F.col("u").alias("mu"), F.col("v").alias("mv"), F.col("w").alias("mw"))
    bad = ends.groupBy("x").count().filter("count > 1").agg(F.count(F.lit(1)).alias("bad_vertices"))
    foreign = m.join(edges.select("u", "v"), ["u", "v"], "left_anti").agg(F.count(F.lit(1)).alias("foreign_edges"))
    u, v = F.col("u"), F.col("v")
    key = F.struct("w", F.greatest(tie_value(u, v, tie), tie_value(v, u, tie)).alias("hi"), F.least(tie_value(u, v, tie), tie_value(v, u, tie)).alias("lo"), F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b"))
    keyed = edges.select("u", "v", key.alias("key"))
    mk = keyed.join(m.select("u", "v"), ["u", "v"])
    at = mk.select(F.explode(F.array("u", "v")).alias("x"), F.col("key").alias("mkey")).groupBy("x").agg(F.max("mkey").alias("mkey"))
    rest = keyed.join(m.select("u", "v"), ["u", "v"], "left_anti").join(at.select(F.col("x").alias("u"), F.col("mkey").alias("ku")), "u", "left").join(at.select(F.col("x").alias("v"), F.col("mkey").alias("kv")), "v", "left")
    free = F.col("ku").isNull() & F.col("kv").isNull()
    beaten = F.coalesce(F.col("ku") > F.col("key"), F.lit(False)) | F.coalesce(F.col("kv") > F.col("key"), F.lit(False))
    counted = rest.agg(F.count_if(free).alias("addable_edges"), F.count_if(~beaten).alias("undominated_edges"))
    return bad.crossJoin(foreign).crossJoin(counted)  # four rows of one row each


def process_stats(pg: DataFrame, p: int) -> DataFrame:
    """One row: ep, d_max, d_avg, sd_degree (deviation), rms_degree (root mean square), over all ``p`` owners."""
    from sparkmatch.operators.partitioning import process_degrees

    d = process_degrees(pg, p)
    return d.agg(
        F.expr("sum(deg) div 2").cast("long").alias("ep"), F.max("deg").alias("d_max"), F.avg("deg").alias("d_avg"),
        F.stddev_pop("deg").alias("sd_degree"), F.sqrt(F.avg(F.col("deg").cast("double") * F.col("deg"))).alias("rms_degree"))


def augmented_edges(arcs: DataFrame, p: int) -> DataFrame:
    """(part, e_aug): an owner's edges, cross edges counted by both owners."""
    local = F.when(F.col("src_part") == F.col("dst_part"), F.lit(1)).otherwise(F.lit(2))  # a local edge has two arcs here
    got = arcs.select(F.col("src_part").cast("int").alias("part"), local.alias("n")).groupBy("part").agg(F.expr("sum(n) div 2").cast("long").alias("e_aug"))
    every = arcs.sparkSession.range(p).select(F.col("id").cast("int").alias("part"))
    return every.join(got, "part", "left").select("part", F.coalesce("e_aug", F.lit(0)).alias("e_aug"))


def augmented_edge_stats(arcs: DataFrame, p: int) -> DataFrame:
    """One row: total, biggest, average, deviation of augmented_edges."""
    e = augmented_edges(arcs, p)
    x = F.col("e_aug")
    return e.agg(F.sum(x).alias("total"), F.max(x).alias("biggest"), F.avg(x).alias("average"), F.stddev_pop(x).alias("deviation"))


def comm_matrix(messages: DataFrame, record_bytes: int = RECORD_BYTES) -> DataFrame:
    """(src_part, dst_part, n_msgs, bytes)."""
    return messages.groupBy("src_part", "dst_part").agg(F.count(F.lit(1)).alias("n_msgs"), (F.count(F.lit(1)) * record_bytes).alias("bytes"))


def silent_pairs(matrix: DataFrame, p: int) -> DataFrame:
    """One row: share of ordered owner pairs without a message (none for a single owner, which has no pair)."""
    return matrix.agg((1 - F.count(F.lit(1)) / F.lit(p * (p - 1)) if p > 1 else F.lit(0.0)).alias("silent_share"))


def message_stats(messages: DataFrame) -> DataFrame:
    """One row: requests, rejects, invalids, and the most messages from one vertex to one other over their edge."""
    per = messages.groupBy("sender", "target").agg(F.count(F.lit(1)).alias("n"), *(F.count_if(F.col("ctx") == k).alias(c) for k, c in ((1, "a"), (2, "b"), (3, "c"))))
    return per.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(n) for c, n in (("a", "requests"), ("b", "rejects"), ("c", "invalids"))), F.coalesce(F.max("n"), F.lit(0)).alias("most_per_incidence"))


def best_versions(bench: DataFrame, baseline: str = "p2p") -> DataFrame:
    """(graph, p, variant, seconds, speedup): fastest variant of each problem and its gain over the baseline, where that was run."""
    best = bench.groupBy("graph", "p").agg(F.min(F.struct("seconds", "variant")).alias("b")).select("graph", "p", "b.variant", "b.seconds")  # equal times: the first name
    base = bench.filter(F.col("variant") == baseline).select("graph", "p", F.col("seconds").alias("b"))
    return best.join(base, ["graph", "p"]).select("graph", "p", "variant", "seconds", (F.col("b") / F.col("seconds")).alias("speedup"))


def performance_profile(bench: DataFrame) -> DataFrame:
    """(variant, ratio, share): share of problems that a variant solves within ``ratio`` times the best time."""
    ratio = F.col("seconds") / F.min("seconds").over(W.partitionBy("graph", "p"))
    return bench.withColumn("ratio", ratio).select("variant", "ratio", F.cume_dist().over(W.partitionBy("variant").orderBy("ratio")).alias("share")).distinct()


def edp(joule: float, seconds: float) -> float:
    """Energy-delay product."""
    return joule * seconds


def edp_from_power(energy_kj: float, power_kw: float) -> float:
    """Energy times delay, the delay being energy over power."""
    return energy_kj * 1e3 * (energy_kj / power_kw)


def memory_model(arcs: DataFrame, messages: DataFrame, p: int) -> DataFrame:
    """(variant, mb_per_owner): modelled bytes. Common part: arcs and vertices. p2p adds the busiest step's messages with
    envelopes, nbr_coll that step's send and receive buffers, one_sided the whole window and two arrays of its neighbours."""
    from sparkmatch.operators.partitioning import pair_counts

    base = arcs.agg((F.count(F.lit(1)) * ARC_BYTES + F.count_distinct("src") * VERTEX_BYTES).alias("common"))
    busiest = messages.groupBy("step").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("peak"))
    window = pair_counts(arcs).agg(F.coalesce(F.sum("capacity"), F.lit(0)).alias("slots"), F.count(F.lit(1)).alias("pairs"))
    row = base.crossJoin(busiest).crossJoin(window)  # one row each
    extra = F.explode(F.array(
        F.struct(F.lit("p2p").alias("variant"), (F.col("peak") * (RECORD_BYTES + ENVELOPE_BYTES)).alias("b")),
        F.struct(F.lit("nbr_coll").alias("variant"), (F.col("peak") * 2 * RECORD_BYTES).alias("b")),
        F.struct(F.lit("one_sided").alias("variant"), (F.col("slots") * RECORD_BYTES + F.col("pairs") * 16).alias("b"))))
    return row.select("common", extra.alias("x")).select("x.variant", ((F.col("common") + F.col("x.b")) / (p * 1e6)).alias("mb_per_owner"))


def transport_model(messages: DataFrame, degrees: DataFrame, latency: float = 2e-6, put: float = 3e-7, byte: float = 1e-10) -> DataFrame:
    """(variant, seconds, supersteps, widest): modelled exchange time of a message log on a network, under each transport.

    ``latency`` is the cost of a two-sided message at either end, ``put`` that of a remote write, ``byte`` that of a byte.
    p2p pays both ends of every message and its envelope, and no owner waits for another, so the busiest owner counts.
    The other two end each superstep together, with the busiest owner of that step: one_sided pays a write for each
    message, a count for each neighbour and a flush; nbr_coll pays, whatever there is to send, a count and a buffer for
    each neighbour, and the bytes. degrees (part, deg) are those of the process graph.
    """
    sides = F.explode(F.array(F.struct(F.col("src_part").alias("part"), F.lit(1).alias("out")), F.struct(F.col("dst_part").alias("part"), F.lit(0).alias("out"))))
    pairs = messages.groupBy("step", "src_part", "dst_part").agg(F.count(F.lit(1)).alias("n")).select("step", "n", sides.alias("x"))
    load = pairs.groupBy("step", "x.part").agg(F.sum(F.col("n") * F.col("x.out")).alias("sent"), F.sum("n").alias("n")).join(degrees, "part")
    zero = F.lit(0.0)
    free = load.groupBy("part").agg(F.sum("n").alias("n")).agg(F.coalesce(F.max("n") * (latency + (RECORD_BYTES + ENVELOPE_BYTES) * byte), zero).alias("p2p"))
    step = load.groupBy("step").agg(
        F.max(F.col("sent") * put + F.col("n") * RECORD_BYTES * byte + (F.col("deg") + 1) * latency).alias("one_sided"), F.max(F.col("n") * RECORD_BYTES * byte).alias("data"))
    barred = step.agg(F.coalesce(F.sum("one_sided"), zero).alias("one_sided"), F.coalesce(F.sum("data"), zero).alias("data"), F.count(F.lit(1)).alias("supersteps"))
    widest = degrees.agg(F.coalesce(F.max("deg"), F.lit(0)).alias("widest"))
    times = {"p2p": F.col("p2p"), "one_sided": F.col("one_sided"), "nbr_coll": F.col("data") + F.col("supersteps") * F.col("widest") * 2 * latency}
    rows = F.inline(F.array(*(F.struct(F.lit(k).alias("variant"), t.alias("seconds"), "supersteps", "widest") for k, t in times.items())))
    return free.crossJoin(barred).crossJoin(widest).select(rows)  # one row each


def trade_off(runs: DataFrame) -> DataFrame:
    """Ranks of variants by seconds, memory and energy-delay product for each graph."""
    w = lambda c: F.rank().over(W.partitionBy("graph").orderBy(c))
    return runs.select("graph", "variant", w("seconds").alias("by_time"), w("mb").alias("by_memory"), w("edp").alias("by_edp"))


def reorder_report(before: DataFrame, after: DataFrame) -> DataFrame:
    """Percent change of total, average and deviation of e_aug between two augmented_edge_stats rows."""
    a, b = before.select(*(F.col(c).alias(f"{c}_0") for c in before.columns)), after.select(*(F.col(c).alias(f"{c}_1") for c in after.columns))
    change = lambda c: (100 * (F.col(f"{c}_1") / F.col(f"{c}_0") - 1)).alias(f"{c}_pct")
    return a.crossJoin(b).select(*(change(c) for c in ("total", "average", "deviation")))


def timed(fn: Callable[[], object]) -> tuple[object, float]:
    t = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - t


class StageTimes:
    """Executor run time and exchange wait of the stages that start after this point, from the status store.

    The store keeps the latest stages only; shares are those of the stages it still has.
    """

    def __init__(self, spark):
        self.store, self.jvm, self.gateway = spark._jsc.sc().statusStore(), spark._jvm, spark.sparkContext._gateway
        self.last = max((s.stageId() for s in self._stages()), default=-1)

    def _stages(self) -> list:
        found = self.store.stageList(None, False, False, self.gateway.new_array(self.jvm.double, 0), self.jvm.java.util.ArrayList())
        return [found.apply(i) for i in range(found.size())]

    def shares(self) -> dict:
        mine = [s for s in self._stages() if s.stageId() > self.last]
        run = sum(s.executorRunTime() for s in mine)
        wait = min(run, sum(s.shuffleFetchWaitTime() + s.shuffleWriteTime() // 1_000_000 for s in mine))
        share = 100 * wait / max(1, run)
        return {"run_ms": run, "exchange_ms": wait, "compute_pct": 100 - share, "exchange_pct": share}
