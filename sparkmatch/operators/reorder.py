"""Vertex orders: reverse Cuthill-McKee and the orders it is compared with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sparkmatch.operators import kernels
from sparkmatch.operators.canonical import arcs as to_arcs
from sparkmatch.operators.canonical import vertices
from sparkmatch.operators.components import components
from sparkmatch.operators.partitioning import dense_index, running_total
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable, release


def rcm_order(edges: DataFrame, max_local: int = 2_000_000, max_levels: int = 1_000_000, peripheral: bool = False) -> DataFrame:
    """(vid, pos): reverse Cuthill-McKee. Components follow each other by smallest id; each starts at its vertex of least (degree, id).

    Components of at most ``max_local`` edges are ordered in one task each, larger ones level by
    level over all tasks; both give the same order. ``peripheral`` (small components only) starts from a
    vertex at the far end.
    """
    labels = durable(components(edges))
    tagged = durable(edges.join(labels.select(F.col("vid").alias("u"), "label"), "u"))
    size = durable(tagged.groupBy("label").agg(F.count(F.lit(1)).alias("m")))
    small = tagged.join(size.filter(F.col("m") <= max_local).select("label"), "label", "left_semi")

    def order(table):
        import pyarrow as pa

        ids, pos = kernels.reverse_cuthill_mckee(table.column("u").to_numpy(), table.column("v").to_numpy(), peripheral)
        return pa.table({"label": np.full(len(ids), table.column("label")[0].as_py()), "vid": ids, "at": pos})

    local = small.groupBy("label").applyInArrow(order, "label bigint, vid bigint, at bigint")
    large = [int(r["label"]) for r in size.filter(F.col("m") > max_local).limit(1001).collect()]
    if len(large) > 1000:
        raise ValueError("more than 1000 large components: raise max_local")
    placed = local
    for label in large:
        placed = placed.unionByName(_levels(tagged.filter(F.col("label") == label).select("u", "v", "w"), label, max_levels))
    placed = durable(placed)
    base = running_total(placed.groupBy("label").agg(F.count(F.lit(1)).alias("n")), "label", "n", "base")
    n = placed.count()
    return placed.join(base.select("label", "base"), "label").select("vid", (F.lit(n - 1) - F.col("base") - F.col("at")).cast("long").alias("pos"))


def _levels(edges: DataFrame, label: int, max_levels: int) -> DataFrame:
    """Level-synchronous form for one large component: new vertices rank by (parent's place, degree, id)."""
    deg = durable(vertices(edges))
    adj = durable(to_arcs(edges).select("src", "dst"))
    root = deg.orderBy("deg", "vid").first()["vid"]
    front = durable(deg.filter(F.col("vid") == root).select("vid", F.lit(0).cast("long").alias("at")))
    parts, seen, count = [front], front, 1
    for _ in range(max_levels):
        new = adj.join(front.select(F.col("vid").alias("src"), "at"), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("at").alias("parent")).join(seen.select("vid"), "vid", "left_anti").join(deg, "vid")
        ranked = dense_index(new, "parent", "deg", "vid")
        nxt, got = checkpoint_counted(ranked.select("vid", (F.col("idx") + count).alias("at")))
        if not got["rows"]:
            break
        count += got["rows"]
        merged = durable(seen.select("vid").union(nxt.select("vid")))
        if seen is not parts[0]:
            release(seen)
        seen = merged
        parts.append(nxt)
        front = nxt
    else:
        raise RuntimeError(f"more than {max_levels} levels")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select(F.lit(label).cast("long").alias("label"), "vid", "at")


def order_natural(vids: DataFrame) -> DataFrame:
    return dense_index(vids.select("vid").distinct(), "vid", name="pos")


def order_random(vids: DataFrame, seed: int = 1) -> DataFrame:
    return dense_index(vids.select("vid").distinct().withColumn("h", F.xxhash64("vid", F.lit(seed))), "h", "vid", name="pos").select("vid", "pos")


def order_degree(degrees: DataFrame) -> DataFrame:
    return dense_index(degrees.select("deg", "vid"), "deg", "vid", name="pos").select("vid", "pos")


def positioned(edges: DataFrame, positions: DataFrame) -> DataFrame:
    """(pu, pv, w, u, v)."""
    a = positions.select(F.col("vid").alias("u"), F.col("pos").alias("pu"))
    b = positions.select(F.col("vid").alias("v"), F.col("pos").alias("pv"))
    return edges.join(a, "u").join(b, "v").select("pu", "pv", "w", "u", "v")


def bandwidth(edges: DataFrame, positions: DataFrame) -> DataFrame:
    """One row: bandwidth, profile (sum over rows of the distance to the first neighbour before it), mean distance."""
    at = positioned(edges, positions)
    low = at.select(F.greatest("pu", "pv").alias("r"), F.least("pu", "pv").alias("c")).groupBy("r").agg(F.min("c").alias("c")).agg(F.coalesce(F.sum(F.col("r") - F.col("c")), F.lit(0)).alias("profile"))
    d = F.abs(F.col("pu") - F.col("pv"))
    return at.agg(F.coalesce(F.max(d), F.lit(0)).alias("bandwidth"), F.avg(d).alias("mean_distance")).crossJoin(low).select("bandwidth", "profile", "mean_distance")


def apply_order(edges: DataFrame, positions: DataFrame) -> DataFrame:
    """Edges with positions as ids, and the original id of each end beside it for tie keys that do not change."""
    first = lambda a, b: F.when(F.col("pu") < F.col("pv"), F.col(a)).otherwise(F.col(b))
    return positioned(edges, positions).select(first("pu", "pv").alias("u"), first("pv", "pu").alias("v"), "w", first("u", "v").alias("u0"), first("v", "u").alias("v0"))


def restore_ids(edges: DataFrame, positions: DataFrame) -> DataFrame:
    """Edges between positions, and what stands beside them, with the vertices at those positions as ends."""
    a = positions.select(F.col("pos").alias("u"), F.col("vid").alias("a"))
    b = positions.select(F.col("pos").alias("v"), F.col("vid").alias("b"))
    rest = [c for c in edges.columns if c not in ("u", "v")]
    return edges.join(a, "u").join(b, "v").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), *rest)


def raster(edges: DataFrame, positions: DataFrame, bins: int = 32) -> DataFrame:
    """(row_bin, col_bin, nnz) of the symmetric adjacency matrix."""
    n = positions.count()
    at = positioned(edges, positions)
    both = at.select("pu", "pv").union(at.select(F.col("pv").alias("pu"), F.col("pu").alias("pv")))
    b = lambda c: F.floor(F.col(c) * bins / F.lit(max(1, n))).cast("int")
    return both.groupBy(b("pu").alias("row_bin"), b("pv").alias("col_bin")).agg(F.count(F.lit(1)).alias("nnz"))
