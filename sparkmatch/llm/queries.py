"""The registered queries of this subpackage, each over its whole table with production parameters."""

from __future__ import annotations

from sparkmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkmatch.llm import bpe, bwt_repeats, golay_simhash, language_id, license_scan, line_dedup, packing, transport_stream, url_rules, vector_graph
from sparkmatch.sources.tables import load_table

VOCABULARY = "byte_bpe_50k.json"


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = golay_simhash.near_groups(load_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text")
    found = license_scan.scan(docs, license_scan.fit(docs))
    sure, unsure = F.filter("hits", lambda h: h["confirmed"]), F.filter("hits", lambda h: ~h["confirmed"])
    return found.select(
        "doc_id", "n_paragraphs", F.size(sure).cast("long").alias("n_confirmed"), F.size(unsure).cast("long").alias("n_unconfirmed"),
        F.array_join(F.array_sort(F.array_distinct(F.transform(sure, lambda h: h["family"]))), ",").alias("families"))


def op3_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(load_table(spark, sf_dir, "documents"), _tokenizer_assets.path(VOCABULARY), keep_ids=False)


def op4_transport_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return transport_stream.store_texts(load_table(spark, sf_dir, "documents"), keep_media=False)


def op5_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Strings of 400 bytes are removed; ``repeated_words`` counts the words in passages of more than 50 words that repeat, which are shorter at times."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text")
    done = bwt_repeats.remove_repeats(docs, keep_text=False, counted=(bwt_repeats.WORDS,))
    return done.select("row.doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "repeated_words")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.line_dedup(load_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return done.select("row.doc_id", F.col("n_lines").cast("int"), F.col("n_removed").cast("int"), F.md5(F.col("text").cast("binary")).alias("kept_md5"))


def op6_long_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As op6_line_dedup, and later copies of one or two lines that are long by themselves."""
    done = line_dedup.line_dedup(load_table(spark, sf_dir, "documents").select("doc_id", "text"), long_words=line_dedup.LONG_WORDS)
    return done.select("row.doc_id", F.col("n_lines").cast("int"), F.col("n_removed").cast("int"), F.md5(F.col("text").cast("binary")).alias("kept_md5"))


def op7_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load_table(spark, sf_dir, "pages").select("page_id", "url")
    return url_rules.match_urls(pages, url_rules.rules_frame(spark)).select("row.page_id", "host", "path", "rule", "verdict")


def op8_power_of_two_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load_table(spark, sf_dir, "documents"), _tokenizer_assets.path(VOCABULARY), keep_ids=False)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    found = language_id.identify(docs.select("doc_id", "text"), language_id.fit(docs))
    return found.select("row.doc_id", language_id.held_out(F.col("row.doc_id")).alias("held_out"), "lang_pred", "score")


def op10_vector_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_graph.near_vectors(load_table(spark, sf_dir, "embeddings"))


QUERIES = {f.__name__: f for f in (
    op1_simhash_near_dedup, op2_license_scan, op3_bpe_round_trip, op4_transport_streams, op5_suffix_array_dedup, op6_line_dedup, op6_long_line_dedup, op7_url_filters,
    op8_power_of_two_packing, op9_language_id, op10_vector_near_dedup,
)}
ORACLES = {
    "op5_suffix_array_dedup": f"SELECT o.*, p.repeated_words FROM ({bwt_repeats.ORACLE_SQL}) o JOIN ({bwt_repeats.PASSAGE_SQL}) p ON o.doc_id IS NOT DISTINCT FROM p.doc_id",
    "op6_line_dedup": line_dedup.ORACLE_SQL, "op6_long_line_dedup": line_dedup.LONG_ORACLE_SQL, "op7_url_filters": url_rules.ORACLE_SQL,
    "op10_vector_near_dedup": vector_graph.ORACLE_SQL,
}
