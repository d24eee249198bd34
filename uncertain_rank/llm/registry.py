"""Queries of this subpackage over the shared tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from uncertain_rank.llm import exact_dedup, lsh_forest, ppm_language, prefix_bpe, repeated_bytes, reply_trees, site_quality, source_mixing, url_markov, weighted_fingerprint

Query = Callable[[SparkSession, str], DataFrame]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_model() -> str:
    """The stock vocabulary file; a parameter of the operator."""
    from uncertain_rank import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_markov.judge(_table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "evidence")


def op2_site_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts are the documents' sources; paths are the languages within a source."""
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    return site_quality.judge(docs, labels.select("doc_id", "quality"), docs["source"], docs["lang"])


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return exact_dedup.group_copies(docs).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op4_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weighted_fingerprint.fingerprint_with_neighbours(_table(spark, sf_dir, "documents"), samples=128)


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm_language.predict_languages(_table(spark, sf_dir, "documents"))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_bytes.remove_repeats(_table(spark, sf_dir, "documents").select("doc_id", "text")).drop("kept_bytes")


def op7_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mixing.mix(_table(spark, sf_dir, "documents"))


def op8_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_bpe.token_digests(_table(spark, sf_dir, "documents"), tokenizer_model())


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    planted = spark.createDataFrame(reply_trees.PLANTED, "conv_id long, turn long, role string, text string")
    return reply_trees.conversation_digests(given.unionByName(planted))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lsh_forest.join(_table(spark, sf_dir, "documents")).select("doc_id", "class_id", "n_links", "n_text_links", "text_id")


def queries() -> dict[str, Query]:
    return {name: f for name, f in globals().items() if name.startswith("op")}


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filter": url_markov.sql(), "op3_exact_dedup": exact_dedup.SQL, "op7_source_mixing": source_mixing.SQL, "op9_chat_format": reply_trees.SQL}
