"""Edge files in, matchings and reports out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkmatch.operators.canonical import canonical_edges


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", weight_col: str = "w", combine: str = "max") -> DataFrame:
    """Edge list with columns u, v and a weight, as Parquet or csv with a header."""
    if fmt == "csv":
        raw = spark.read.option("header", True).schema(f"u bigint, v bigint, {weight_col} bigint").csv(path)
    elif fmt == "parquet":
        raw = spark.read.parquet(path)
    else:
        raise ValueError("fmt is parquet or csv")
    return canonical_edges(raw.select("u", "v", F.col(weight_col).alias("w")), combine)


def read_mtx(spark: SparkSession, path: str, scale: float = 1.0) -> DataFrame:
    """Coordinate text of a matrix: comment lines and the size line (the first of each file) leave, ids become 0-based; pattern files get weight 1."""
    text = spark.read.text(path)
    pattern = "pattern" in (text.filter(F.col("value").startswith("%%")).first() or [""])[0]
    place = F.struct(F.col("_metadata.file_path"), F.col("_metadata.file_block_start"), F.monotonically_increasing_id().alias("line"))
    lines = text.select(F.trim("value").alias("value"), place.alias("place")).filter(~F.col("value").startswith("%") & (F.col("value") != ""))
    sizes = lines.groupBy("place.file_path").agg(F.min("place").alias("place")).select("place")  # a file's first data line
    entries = lines.join(F.broadcast(sizes), "place", "left_anti").select(F.split("value", r"\s+").alias("f"))
    w = F.lit(1).cast("long") if pattern else F.greatest(F.lit(1), F.round(F.abs(F.try_element_at("f", F.lit(3)).cast("double")) * scale).cast("long"))
    return canonical_edges(entries.select((F.get("f", F.lit(0)).cast("long") - 1).alias("u"), (F.get("f", F.lit(1)).cast("long") - 1).alias("v"), w.alias("w")))


def read_tsv_edges(spark: SparkSession, path: str) -> DataFrame:
    """Tab-separated source, target, weight; ids as they are."""
    return canonical_edges(spark.read.option("sep", "\t").schema("u bigint, v bigint, w bigint").csv(path))


def write_arcs(arcs: DataFrame, table: str, p: int) -> None:
    """Owner-partitioned store: arcs bucketed and sorted by source, so joins on src need no shuffle."""
    arcs.write.mode("overwrite").bucketBy(p, "src").sortBy("src").format("parquet").saveAsTable(table)


def write_matching(matching: DataFrame, path: str) -> None:
    matching.write.mode("overwrite").partitionBy("round").parquet(path)


def write_report(rows: DataFrame, path: str, fmt: str = "json") -> None:
    (rows.write.mode("overwrite").json if fmt == "json" else rows.write.mode("overwrite").option("header", True).csv)(path)
