"""What the methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.functions.vectors import dot
from uncertain_rank.operators import evaluate


def all_pairs(objects: DataFrame) -> DataFrame:
    """query_id, cand_id, other_id over every object, a number that grows with their square."""
    a = objects.select("query_id", F.col("object_id").alias("cand_id"))
    b = objects.select(F.col("query_id").alias("q"), F.col("object_id").alias("other_id"))
    return a.join(b, (F.col("query_id") == F.col("q")) & (F.col("cand_id") != F.col("other_id"))).drop("q")


def linear_scan(samples: DataFrame, prefs: DataFrame, k: int, tie: str = "at_least", d: int | None = None) -> DataFrame:
    """Rank probabilities of every object against every other, from one pass over all samples, with no pruning by regions, index or bounds."""
    return evaluate.scan(evaluate.scores(samples, prefs, d=d), k, tie)


def certain_topk(points: DataFrame, prefs: DataFrame, d: int | None = None) -> DataFrame:
    """query_id, m, object_id, score: the ranked query on exact points; ties to the least id."""
    scored = points.join(F.broadcast(prefs.select("query_id", "weights", "k")), how="cross").select("query_id", "k", "object_id", dot(F.col("center"), F.col("weights"), d).alias("score"))
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "object_id"))
    most = prefs.agg(F.max("k")).first()[0] or 0
    return scored.withColumn("m", place).where(F.col("m") <= most).where("m <= k").select("query_id", "m", "object_id", "score")


def enumerate_worlds(samples: DataFrame, prefs: DataFrame, k: int, most_worlds: int = 200_000) -> DataFrame:
    """query_id, object_id, m, pr by every combination of samples: ground truth on a handful of objects."""
    sizes = {r["object_id"]: r["n"] for r in samples.groupBy("object_id").agg(F.count(F.lit(1)).alias("n")).limit(64).collect()}
    total = 1
    for n in sizes.values():
        total *= n
    if total > most_worlds or len(sizes) >= 64:
        raise ValueError("too many worlds to enumerate")
    scored = samples.join(F.broadcast(prefs.select("query_id", "weights")), how="cross").select("query_id", "object_id", "mass", dot(F.col("pos"), F.col("weights")).alias("s"))
    worlds = prefs.select("query_id", F.lit(1.0).alias("mass"), F.expr("cast(array() as array<struct<s:double,id:bigint>>)").alias("w"))
    for object_id in sorted(sizes):
        one = scored.where(F.col("object_id") == object_id).select(F.col("query_id").alias("q"), F.col("mass").alias("mass1"), F.struct("s", F.col("object_id").alias("id")).alias("x"))
        worlds = worlds.join(F.broadcast(one), F.col("query_id") == F.col("q")).select("query_id", (F.col("mass") * F.col("mass1")).alias("mass"), F.concat("w", F.array("x")).alias("w"))
    # each object's rank: one more than how many score at least as high
    ranks = worlds.select("query_id", "mass", "w", F.explode("w").alias("x")).select("query_id", "mass", F.col("x.id").alias("object_id"), F.size(F.filter("w", lambda y: y["s"] >= F.col("x.s"))).alias("m"))
    return ranks.where(F.col("m") <= k).groupBy("query_id", "object_id", "m").agg(F.sum("mass").alias("pr"))
