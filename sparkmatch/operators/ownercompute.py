"""The owner-computes frame: changed vertices send along their arcs, owners combine and apply.

A program is four column expressions, so any step is joins and aggregates that Catalyst plans.
With ``combine`` associative, the aggregated transport combines per target before the shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sparkmatch.operators.exchange import EXCHANGES
from sparkmatch.operators.partitioning import put_slots, remote_layout, send_layout
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable, release

COMBINE = {"min": F.min, "max": F.max, "sum": F.sum}


@dataclass(frozen=True)
class Program:
    """init(vid) -> value; message(value, w) -> what a neighbour gets; combine: its aggregate; apply(old, got) -> value; active(vid) -> starts?"""

    init: Callable[[Column], Column]
    message: Callable[[Column, Column], Column]
    combine: str
    apply: Callable[[Column, Column], Column]
    active: Callable[[Column], Column] = lambda vid: F.lit(True)


def owner_computes(vertices: DataFrame, arcs: DataFrame, program: Program, exchange: str = "nbr_coll", max_steps: int = 10_000) -> tuple[DataFrame, DataFrame]:
    """((vid, value), traffic (step, src_part, dst_part, n)) at the fixed point.

    vertices (vid, part); arcs (src, dst, w, src_part, dst_part). ``p2p`` counts every message,
    ``nbr_coll`` one per target and sending owner, ``one_sided`` one per slot; its window is free
    again after each superstep, and a record beyond a pair's capacity raises.
    """
    if exchange not in EXCHANGES:
        raise ValueError(f"exchange is one of {sorted(EXCHANGES)}")
    agg = COMBINE[program.combine]
    arcs = durable(arcs.select("src", "dst", "w", "src_part", "dst_part"))
    layout = durable(remote_layout(send_layout(arcs))) if exchange == "one_sided" else None
    now = durable(vertices.select("vid", "part", program.init(F.col("vid")).alias("value"), program.active(F.col("vid")).alias("changed")))
    traffic, old = [], None
    for step in range(max_steps):
        sent = arcs.join(now.filter("changed").select(F.col("vid").alias("src"), "value"), "src").select("src", "dst", "src_part", "dst_part", program.message(F.col("value"), F.col("w")).alias("m"))
        cross = F.col("src_part") != F.col("dst_part")
        if exchange == "nbr_coll":
            sent = sent.groupBy("dst", "src_part", "dst_part").agg(agg("m").alias("m"))
        elif exchange == "one_sided":
            slots = put_slots(sent.filter(cross).withColumn("ctx", F.lit(0)).withColumn("target", F.col("dst")).withColumn("sender", F.col("src")), layout)
            beyond = F.raise_error(F.lit("a slot lies beyond its window")).cast("boolean")
            slots = slots.filter(F.when(F.col("slot") < F.col("remote_base") + F.col("capacity"), F.lit(True)).otherwise(beyond))
            sent = sent.filter(~cross).select("dst", "src_part", "dst_part", "m").unionByName(slots.select("dst", "src_part", "dst_part", "m"))
        sent = durable(sent.select("dst", "src_part", "dst_part", "m"))
        traffic.append(durable(sent.filter(cross).groupBy("src_part", "dst_part").agg(F.count(F.lit(1)).alias("n")).withColumn("step", F.lit(step))))
        got = sent.groupBy(F.col("dst").alias("vid")).agg(agg("m").alias("got"))
        value = F.when(F.col("got").isNull(), F.col("value")).otherwise(program.apply(F.col("value"), F.col("got")))
        new, seen = checkpoint_counted(
            now.join(got, "vid", "left").select("vid", "part", value.alias("new"), F.col("value").alias("was")).select("vid", "part", F.col("new").alias("value"), (~F.col("new").eqNullSafe(F.col("was"))).alias("changed")),
            changed=F.count_if("changed"))
        release(now)
        release(sent)
        now = new
        if not seen["changed"]:
            break
    else:
        raise RuntimeError(f"no fixed point after {max_steps} steps")
    release(old)
    log = traffic[0]
    for t in traffic[1:]:
        log = log.unionByName(t)
    return now.select("vid", "value"), log


def _bfs_program(roots: DataFrame) -> Program:
    ids = [int(r[0]) for r in roots.select("vid").distinct().limit(1001).collect()]
    if len(ids) > 1000:
        raise ValueError("at most 1000 roots")
    return Program(
        init=lambda vid: F.when(vid.isin(ids), F.lit(0)).otherwise(F.lit(None)).cast("long"), message=lambda value, w: value + 1, combine="min",
        apply=lambda old, got: F.coalesce(F.least(old, got), got), active=lambda vid: vid.isin(ids))


def bfs(edges: DataFrame, roots: DataFrame, owners: DataFrame, exchange: str = "nbr_coll") -> tuple[DataFrame, DataFrame]:
    """((vid, level, parent), traffic): breadth-first levels from roots (vid); parent is the smallest neighbour one level up."""
    from sparkmatch.operators.canonical import arcs, with_parts

    a = durable(with_parts(arcs(edges), owners))
    levels, traffic = owner_computes(owners.select("vid", "part"), a, _bfs_program(roots), exchange)
    reached = durable(levels.filter("value is not null").select("vid", F.col("value").alias("level")))
    up = reached.select(F.col("vid").alias("dst"), (F.col("level") + 1).alias("level"))
    parents = a.select("src", "dst").join(up, "dst").join(reached.select(F.col("vid").alias("src"), "level"), ["src", "level"]).groupBy(F.col("src").alias("vid")).agg(F.min("dst").alias("parent"))
    return reached.join(parents, "vid", "left").select("vid", "level", "parent"), traffic


def components_program() -> Program:
    return Program(init=lambda vid: vid, message=lambda value, w: value, combine="min", apply=lambda old, got: F.least(old, got))
