"""Registered queries of the ten operators: thin digests of what the operators return."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvgraph.llm import line_dedup, oracles
from mvgraph.llm.compression import compression_quality
from mvgraph.llm.decontaminate import contaminated
from mvgraph.llm.html_blocks import extract_main_text
from mvgraph.llm.kneser_ney import perplexity
from mvgraph.llm.minhash import near_duplicates
from mvgraph.llm.packing import pack
from mvgraph.llm.recompression import remove_repeats
from mvgraph.llm.suffix_radix import remove_repeated_bytes
from mvgraph.llm.url_reputation import judge_urls

#: (verdict, host and path) of the URL query.
URL_RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from mvgraph import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_recompression(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents"), width=20)
    return out.select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op2_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = extract_main_text(table(spark, sf_dir, "pages"))
    return out.select(F.col("id").alias("page_id"), "url", "text", F.char_length("text").cast("long").alias("n_chars"))


def op3_suffix_radix(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeated_bytes(table(spark, sf_dir, "documents"), depth=400)
    return out.select(F.col("id").alias("doc_id"), "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def trusted_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents labelled as of good quality and not toxic."""
    return table(spark, sf_dir, "labels").where("quality = 1 AND toxic = 0").select("doc_id")


def op4_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = perplexity(table(spark, sf_dir, "documents"), trusted_documents(spark, sf_dir))
    return out.select("doc_id", "lang", F.round("perplexity", 6).alias("perplexity"), "kept")


def op5_bbit_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"), width=2, percent=80)
    return out.select(F.col("id").alias("doc_id"), "n_shingles", "component_id", "kept")


def op6_swap_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = pack(table(spark, sf_dir, "documents"), tokenizer_path(), capacity=2048, end_id=0)
    return out.select(F.col("id").alias("doc_id"), "piece", "start", "length", F.col("crc32").alias("ids_crc32"), "sequence_id", "offset")


def op7_compression_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = compression_quality(table(spark, sf_dir, "documents"), trusted_documents(spark, sf_dir))
    return out.select(F.col("id").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "ratio")


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.drop_repeated_lines(table(spark, sf_dir, "documents").select("doc_id", "text"), min_chars=20, min_docs=3)
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select(F.col("id").alias("doc_id"), "item_id", F.round("score", 6).alias("score"), "start", "end")


def op10_url_reputation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The outcome of a page is the label of the document of that number: bad if of low quality or toxic."""
    labels = table(spark, sf_dir, "labels")
    outcomes = labels.select(F.col("doc_id").alias("id"), ((F.col("quality") == 0) | (F.col("toxic") == 1)).cast("int").alias("bad"))
    out = judge_urls(table(spark, sf_dir, "pages"), outcomes, URL_RULES)
    return out.select(F.col("id").alias("page_id"), "host", "path", "rule", "verdict")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_recompression": op1_recompression,
        "op2_html_blocks": op2_html_blocks,
        "op3_suffix_radix": op3_suffix_radix,
        "op4_kneser_ney": op4_kneser_ney,
        "op5_bbit_minhash": op5_bbit_minhash,
        "op6_swap_packing": op6_swap_packing,
        "op7_compression_bands": op7_compression_bands,
        "op8_line_dedup": op8_line_dedup,
        "op9_decontaminate": op9_decontaminate,
        "op10_url_reputation": op10_url_reputation,
    }


def oracle_sql() -> dict[str, str]:
    return oracles.oracle_sql(URL_RULES)
