"""A second, independent point-to-point matcher as baseline.

Vertices send a request to their best candidate; mutual requests match; a matched vertex notifies
its remaining neighbours that it cannot be matched. There is no early invalidation and no shared
transport, and the input size is limited, as the baseline's is. Its inner working is our design.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.operators.canonical import arcs as to_arcs
from sparkmatch.functions.ties import priority
from sparkmatch.operators.canonical import with_parts
from sparkmatch.plans.planner import choose_priority
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable, release


@dataclass
class RequestRun:
    matching: DataFrame
    requests: int
    notices: int
    steps: int


def request_set_matching(edges: DataFrame, owners: DataFrame, p: int, tie: str = "id", max_edges: int = 20_000_000, max_steps: int = 10_000) -> RequestRun:
    if edges.limit(max_edges + 1).count() > max_edges:
        raise ValueError(f"this baseline takes {max_edges} edges at most")
    live, seen = checkpoint_counted(with_parts(to_arcs(edges, tie), owners).repartition(p, "src_part"), top=F.max("w"), high=F.max("src"))
    kind = choose_priority(seen["top"], seen["high"], tie, dict(edges.dtypes)["w"] in ("bigint", "int")).name
    rows, parts, asked, told, steps = seen["rows"], [], 0, 0, 0
    while rows:
        steps += 1
        if steps > max_steps:
            raise RuntimeError(f"not finished after {max_steps} steps")
        p_ = live.withColumn("p", priority(kind))
        best = p_.groupBy("src").agg(F.max("w").alias("w"), F.max_by("dst", "p").alias("dst"), F.min("src_part").alias("src_part"), F.max_by("dst_part", "p").alias("dst_part"))
        requests, sent = checkpoint_counted(best, crossing=F.count_if(F.col("src_part") != F.col("dst_part")))
        inbox = requests.select(F.col("dst").alias("me"), F.col("src").alias("from"))
        pairs, met = checkpoint_counted(requests.join(inbox, (F.col("src") == F.col("me")) & (F.col("dst") == F.col("from"))).filter("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "w"))
        if not met["rows"] and kind != "struct":
            steps, kind = steps - 1, "struct"  # equal hashes: compare field by field
            continue
        ends = pairs.select(F.explode(F.array("u", "v")).alias("x"))
        notices = live.join(ends.withColumnRenamed("x", "src"), "src", "left_semi").filter("src_part <> dst_part").join(
            pairs.select(F.col("u").alias("src"), F.col("v").alias("dst")).union(pairs.select(F.col("v").alias("src"), F.col("u").alias("dst"))), ["src", "dst"], "left_anti")
        told += notices.count()
        asked += sent["crossing"]
        rest, left = checkpoint_counted(live.join(ends.withColumnRenamed("x", "src"), "src", "left_anti").join(ends.withColumnRenamed("x", "dst"), "dst", "left_anti"))
        for df in (live, requests):
            release(df)
        parts.append(pairs)
        live, rows = rest, left["rows"]
    out = parts[0] if parts else edges.select("u", "v", "w").limit(0)
    for x in parts[1:]:
        out = out.unionByName(x)
    return RequestRun(out, asked, told, steps)
