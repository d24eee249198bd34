"""Bounds on rank probabilities, and pruning by them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.functions.rankdp import interval_poly
from uncertain_rank.plans.shared import spread

SLACK = 1e-12


def rank_bounds(cands: DataFrame, g: DataFrame, k: int, variant: str = "endpoint") -> DataFrame:
    """query_id, object_id, m, pr_lo, pr_hi for m = 1..k; slices are bounded apart and summed by their shares.

    A candidate without any other object that may be above it holds rank 1 for sure.
    """
    packed = spread(g, "query_id", "cand_id").groupBy("query_id", "cand_id", "slice", "share").agg(F.array_sort(F.collect_list(F.struct("other_id", "g_lo", "g_hi"))).alias("g"))
    poly = packed.withColumn("poly", interval_poly(F.col("g"), k, variant))
    long = poly.select("query_id", F.col("cand_id").alias("object_id"), "share", F.posexplode(F.arrays_zip(F.col("poly.lo").alias("lo"), F.col("poly.hi").alias("hi"))).alias("j", "b"))
    summed = long.groupBy("query_id", "object_id", (F.col("j") + 1).alias("m")).agg(F.sum(F.col("share") * F.col("b.lo")).alias("pr_lo"), F.sum(F.col("share") * F.col("b.hi")).alias("pr_hi"))
    lone = cands.select("query_id", "object_id").join(g.select("query_id", F.col("cand_id").alias("object_id")).distinct(), ["query_id", "object_id"], "left_anti")
    sure = lone.select("query_id", "object_id", F.explode(F.sequence(F.lit(1), F.lit(k))).alias("m")).withColumn("pr_lo", F.when(F.col("m") == 1, 1.0).otherwise(0.0)).withColumn("pr_hi", F.col("pr_lo"))
    return summed.unionByName(sure)


def prune(bounds: DataFrame) -> DataFrame:
    """Pairs (object, rank) that may still hold the highest probability; every object's upper bound against the rank's best lower bound."""
    best = F.max("pr_lo").over(Window.partitionBy("query_id", "m"))
    return bounds.withColumn("best", best).where(F.col("pr_hi") >= F.col("best") - SLACK).where(F.col("pr_hi") > 0).drop("best")


def mass_prune(pairs_lo: DataFrame, k: int) -> DataFrame:
    """query_id, cand_id, most: an upper bound of P(fewer than k above), from the sum of lower bounds alone.

    For a sum of independent indicators of mean at least mu > k - 1, the chance of
    at most k - 1 is below exp(k - 1 - mu) (mu / (k - 1)) ** (k - 1).
    """
    mu, j = F.col("mu"), F.lit(float(k - 1))
    tail = F.exp(j - mu) * (F.pow(mu / j, j) if k > 1 else F.lit(1.0))
    return pairs_lo.groupBy("query_id", "cand_id").agg(F.sum("g_lo").alias("mu")).withColumn("most", F.when(mu > j, F.least(tail, F.lit(1.0))).otherwise(1.0))
