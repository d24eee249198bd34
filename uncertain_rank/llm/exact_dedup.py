"""Exact deduplication that no hot group can slow down.

Equal texts are found in three steps, each of which compares digests and whole
contents: rows of one task are combined first (the partial step of the salted
aggregation), then the rows of one digest and salt, then the salts' winners.
Every row then learns its group from the winners.  That join is on the digest
alone, as the texts of a digest have been seen to be equal; should a digest ever
have two different texts, its rows are joined on the text as well.

Null counts as empty.  Of equal texts the row of the largest doc_id stays; of
rows that also share that doc_id each counts as kept.  A null doc_id is the
smallest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import materialise


def winners(rows: DataFrame, salts: int = 16) -> DataFrame:
    """``rows``: __digest, __body, __id. One row for each different body: the largest id and the number of rows."""
    salted = (
        rows.withColumn("__salt", F.pmod(F.xxhash64("__id"), F.lit(salts)))
        .groupBy("__digest", "__salt", "__body")
        .agg(F.max("__id").alias("__id"), F.count(F.lit(1)).alias("__n"))
    )
    return salted.groupBy("__digest", "__body").agg(F.max("__id").alias("keep_id"), F.sum("__n").alias("group_size"))


def group_copies(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", salts: int = 16) -> DataFrame:
    """Every row of ``docs`` with keep_id, group_size, kept and text_sha256; columns of those names are replaced."""
    added = ("keep_id", "group_size", "kept", "text_sha256")
    own = docs.drop(*[c for c in docs.columns if c.lower() in added])
    body = F.coalesce(F.col(text), F.lit(""))
    keyed = docs.select(F.unhex(F.sha2(body, 256)).alias("__digest"), body.alias("__body"), F.col(doc_id).alias("__id"))
    found = winners(keyed, salts)
    # Only groups of several rows, or digests of several texts, say more than a row knows of itself.
    per_digest = found.groupBy("__digest").agg(F.count(F.lit(1)).alias("__texts"), F.max("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))
    several = materialise(per_digest.where((F.col("__texts") > 1) | (F.col("group_size") > 1)), "copies")
    rows = own.withColumn("text_sha256", F.sha2(body, 256)).withColumn("__digest", F.unhex("text_sha256"))
    told = rows.join(several, "__digest", "left")
    clash = F.coalesce(F.col("__texts") > 1, F.lit(False))
    if not several.where("__texts > 1").isEmpty():
        exact = found.join(several.where("__texts > 1").select("__digest"), "__digest", "left_semi").select("__digest", F.col("__body"), F.col("keep_id").alias("__keep"), F.col("group_size").alias("__size"))
        told = told.join(exact.withColumnRenamed("__digest", "__other"), clash & (F.col("__digest") == F.col("__other")) & (body == F.col("__body")), "left")
        told = told.withColumn("keep_id", F.coalesce("__keep", "keep_id")).withColumn("group_size", F.coalesce("__size", "group_size")).drop("__keep", "__size", "__body", "__other")
    keep = F.coalesce(F.col("keep_id"), F.col(doc_id))
    return (
        told.withColumn("keep_id", keep)
        .withColumn("group_size", F.coalesce(F.col("group_size"), F.lit(1)).cast("long"))
        .withColumn("kept", F.col(doc_id).eqNullSafe(F.col("keep_id")))
        .drop("__digest", "__texts")
    )


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", salts: int = 16) -> DataFrame:
    """The row of the largest doc_id of each group of equal texts, by the same three steps; ties fall to the largest other columns."""
    others = [c for c in docs.columns if c not in (doc_id, text)]
    rows = docs.select(
        F.unhex(F.sha2(F.coalesce(F.col(text), F.lit("")), 256)).alias("__digest"), F.coalesce(F.col(text), F.lit("")).alias("__body"),
        F.struct(F.col(doc_id), F.col(text).isNotNull().alias("__told"), *others).alias("__row"),
    )
    salted = rows.groupBy("__digest", F.pmod(F.xxhash64(F.col("__row")[doc_id]), F.lit(salts)).alias("__salt"), "__body").agg(F.max("__row").alias("__row"))
    best = salted.groupBy("__digest", "__body").agg(F.max("__row").alias("__row"))
    return best.select(*[F.when(F.col("__row.__told"), F.col("__body")).alias(c) if c == text else F.col("__row")[c].alias(c) for c in docs.columns])


SQL = """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
       doc_id IS NOT DISTINCT FROM max(doc_id) OVER same AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
"""
