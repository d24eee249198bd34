"""A corpus pipeline: language ID, exact dedup, near dedup, source mixing, tokenisation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.llm import exact_dedup, lsh_forest, ppm_language, prefix_bpe, source_mixing
from uncertain_rank.llm.registry import tokenizer_model
from uncertain_rank.llm.scale import materialise


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a recognisable language go; a null ``lang`` is filled in."""
    trees = ppm_language.learn(docs.where(~ppm_language.held_out(F.col("doc_id"))), "doc_id", "text", "lang")
    told = ppm_language.identify(docs, trees, pred="__lang", score="__score")
    return told.where(F.col("__lang") != ppm_language.UNKNOWN).withColumn("lang", F.coalesce("lang", "__lang")).select(*docs.columns)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts stays, that of the largest doc_id; null counts as empty, and all columns pass through."""
    return exact_dedup.keep_one(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies (five words, 0.8) stays, that of the least doc_id; texts without a word are only near equal ones."""
    return lsh_forest.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document comes as often as its source's rate says, none, one or several times; a null source is a source of its own."""
    return source_mixing.mix(docs).select(*docs.columns)


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token count and digests of ids and decoded text of each row; null and empty texts have no tokens."""
    return prefix_bpe.token_digests(docs, tokenizer_model())


STAGES = [
    ("language_id", language_id),
    ("exact_dedup", drop_copies),
    ("jaccard_join", drop_near_copies),
    ("source_mixing", mix_sources),
    ("sentencepiece", tokenise),
]

#: The language models and token ids cannot be put in SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
