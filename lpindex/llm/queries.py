"""Registered queries of the training-data operators, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lpindex.llm import decontaminate, line_dedup, near_dedup, oracles, piece_lattice, quality_rules, repeats, token_counts, toxicity, url_rules, warc

#: Fixed values of the contract of op4.
URL_RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = quality_rules.judge(docs, load(spark, sf_dir, "labels"), keep_text=False)
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pages as read back from the archives, by way of the merged index."""
    folder, runs = warc.write(load(spark, sf_dir, "pages"))
    out = warc.read(warc.merge(runs), folder)
    return out.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    out = decontaminate.scan(docs, load(spark, sf_dir, "benchmark"), keep=["doc_id"])
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), decontaminate.contaminated().alias("contaminated"))


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages").select("page_id", "url")
    return url_rules.judge(pages, url_rules.rule_frame(spark, URL_RULES)).select("page_id", "host", "path", "rule", "verdict")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return token_counts.count_tokens(docs, keep=["doc_id"])


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.fit(docs, load(spark, sf_dir, "labels"))
    out = toxicity.score(docs, model, keep=["doc_id"])
    return out.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op7_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A document, its class (the id of the class's representative) and whether it stays."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return near_dedup.classes(docs).select(F.col("__id").alias("doc_id"), F.col("rep_id").alias("class_id"), near_dedup.is_representative().alias("kept"))


def op8_repeated_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return repeats.remove(docs, with_text=False)


def op9_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The number and digest of each document's ids, and whether they decode to its text."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return piece_lattice.encode(docs, keep=["doc_id"], with_ids=False, digest=True)


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.dedup(docs).select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_quality_rules,
        op2_warc,
        op3_benchmark_decontamination,
        op4_url_filters,
        op5_token_counts,
        op6_toxicity,
        op7_minhash_near_dedup,
        op8_repeated_substrings,
        op9_sentencepiece,
        op10_line_dedup,
    )
}

ORACLES: dict[str, str] = dict(oracles.ORACLES)
