"""A corpus pipeline of five stages, each written as Parquet and read back as the next one's input.

Every stage takes (spark, docs, sf_dir). All but the last return the columns of ``documents``;
where a stage changes texts, ``n_chars`` follows. The last returns the packed pieces.
"""

from __future__ import annotations

from sparkmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkmatch.llm import bwt_repeats, golay_simhash, language_id, line_dedup, packing
from sparkmatch.sources.tables import load_table
from sparkmatch.storage import durable, release

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
MIN_SCORE = 0.3


def _columns(done: DataFrame) -> DataFrame:
    return done.select("row.doc_id", "text", "row.lang", "row.source", F.length("text").cast("long").alias("n_chars"))


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Reject documents without text or letters, and those whose best language has a share below ``MIN_SCORE``."""
    docs = docs.select(COLUMNS)
    found = language_id.identify(docs, language_id.fit(docs))
    return found.filter((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= MIN_SCORE)).select("row.*")


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Delete later runs of repeated lines; a document may become empty but stays."""
    return _columns(line_dedup.line_dedup(docs.select(COLUMNS)))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each near-duplicate group: that with the smallest id, one without an id only if none has one.

    Rows with equal ids or none are documents of their own unless their texts are equal or near.
    """
    key = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", F.xxhash64("text").alias("text_hash"))
    keyed = docs.select(COLUMNS).withColumn("key", key)
    groups = golay_simhash.near_groups(keyed, "key")
    chosen = groups.filter(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("kept")).distinct()
    kept = keyed.join(chosen, keyed["key"] == chosen["kept"], "left_semi")
    return kept.groupBy("key").agg(F.min(F.struct("text", "lang", "source", "n_chars")).alias("r")).select("key.doc_id", "r.*").select(COLUMNS)


def remove_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Remove every passage of more than 50 words, and every string of 400 bytes, that occurs more than once."""
    return _columns(bwt_repeats.remove_repeats(docs.select(COLUMNS), units=(bwt_repeats.BYTES, bwt_repeats.WORDS)))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut into sequences whose lengths are powers of two."""
    return packing.pack(docs.select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"), keep_ids=False)


STAGES = [
    ("language ID", keep_known_languages),
    ("line dedup", drop_repeated_lines),
    ("SimHash near-dedup", keep_one_of_each_group),
    ("suffix-array dedup", remove_repeated_passages),
    ("packing", pack_sequences),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = load_table(spark, sf_dir, "documents"), None
    for _, stage in STAGES:
        docs = durable(stage(spark, docs, sf_dir), codec="zstd")
        release(before)
        before = docs
    return docs
