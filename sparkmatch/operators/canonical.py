"""Canonical edges, arcs and the predicates over them.

Edges are (u, v, w) with u < v, one row each, weights whole numbers. Arcs hold both directions
with the tie value that completes the order of a vertex's candidates.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sparkmatch.functions.ties import tie_value

COMBINE = {"max": F.max, "sum": F.sum, "min": F.min}


def canonical_edges(df: DataFrame, combine: str = "max", drop_null: bool = False, allow_nonpositive: bool = False) -> DataFrame:
    """Drop loops, order the ends, merge parallel edges; weights must be present and positive.

    Double weights are allowed: NaN counts as null and -0.0 as 0.0. With ``drop_null`` rows
    without a weight go, else they raise when the plan runs.
    """
    if combine not in COMBINE:
        raise ValueError(f"combine is one of {sorted(COMBINE)}")
    w = F.col("w")
    if dict(df.dtypes)["w"] in ("double", "float"):
        w = F.when(F.isnan(w), None).otherwise(w + F.lit(0.0))
    whole = df.select(F.least("u", "v").cast("long").alias("u"), F.greatest("u", "v").cast("long").alias("v"), w.alias("w")).filter("u < v")
    if drop_null:
        whole = whole.filter(F.col("w").isNotNull())
    else:
        whole = whole.withColumn("w", F.when(F.col("w").isNull(), F.raise_error(F.lit("an edge has no weight")).cast(whole.schema["w"].dataType)).otherwise(F.col("w")))
    out = whole.groupBy("u", "v").agg(COMBINE[combine]("w").alias("w"))
    return out if allow_nonpositive else out.filter("w > 0")


def arcs(edges: DataFrame, tie: str = "id", named: tuple[str, str] | None = None) -> DataFrame:
    """(src, dst, w, t): both directions of every edge, one explode, no shuffle.

    ``named``: the columns whose ids make the tie value, where u and v are other numbers of the same vertices.
    """
    there, back = [], []
    if named:
        a, b = (F.col(c) for c in named)
        there, back = [tie_value(a, b, tie).alias("t")], [tie_value(b, a, tie).alias("t")]
    both = edges.select(F.explode(F.array(
        F.struct(F.col("u").alias("src"), F.col("v").alias("dst"), F.col("w").alias("w"), *there),
        F.struct(F.col("v").alias("src"), F.col("u").alias("dst"), F.col("w").alias("w"), *back),
    )).alias("a")).select("a.*")
    return both if named else both.withColumn("t", tie_value(F.col("src"), F.col("dst"), tie))


def with_parts(arcs_df: DataFrame, owners: DataFrame) -> DataFrame:
    """Arcs with src_part and dst_part from owners(vid, part)."""
    a = owners.select(F.col("vid").alias("src"), F.col("part").alias("src_part"))
    b = owners.select(F.col("vid").alias("dst"), F.col("part").alias("dst_part"))
    return arcs_df.join(a, "src").join(b, "dst")


def vertices(edges: DataFrame) -> DataFrame:
    """(vid, deg)."""
    return edges.select(F.explode(F.array("u", "v")).alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias("deg"))


def adjacency(arcs_df: DataFrame) -> DataFrame:
    """(src, nbrs): neighbour lists, heaviest first; for graphs without hubs."""
    return arcs_df.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("w", "t", "dst")), asc=False).alias("nbrs"))


def csr_offsets(arcs_df: DataFrame) -> DataFrame:
    """(src, start, len): row starts of the compressed rows, by the two-level index (no global window)."""
    from sparkmatch.operators.partitioning import running_total

    return running_total(arcs_df.groupBy("src").agg(F.count(F.lit(1)).alias("len")), "src", "len", "start")


def is_cross() -> Column:
    return F.col("src_part") != F.col("dst_part")


def is_active() -> Column:
    return F.coalesce(F.col("active"), F.lit(True))


def is_mate() -> Column:
    return F.col("mate").eqNullSafe(F.col("dst"))


def threshold(edges: DataFrame, w0) -> DataFrame:
    return edges.filter(F.col("w") >= w0)


def sample_edges(edges: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """One edge in ``k`` by hash, equal on every run."""
    return edges.filter(F.pmod(F.xxhash64("u", "v", F.lit(seed)), F.lit(k)) == 0)


def split_hubs(arcs_df: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """(arcs of vertices with more than ``d`` neighbours, the others)."""
    deg = arcs_df.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    hubs = deg.filter(F.col("deg") > d).select("src")
    return arcs_df.join(hubs, "src", "left_semi"), arcs_df.join(hubs, "src", "left_anti")


def induced(edges: DataFrame, vids: DataFrame) -> DataFrame:
    """Edges with both ends in vids(vid)."""
    return edges.join(vids.select(F.col("vid").alias("u")), "u", "left_semi").join(vids.select(F.col("vid").alias("v")), "v", "left_semi").select("u", "v", "w")
