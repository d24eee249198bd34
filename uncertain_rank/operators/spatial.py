"""Spatial pruning: the floor, candidates, certain-above counts, support and pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

PAIR_ROWS = 50_000  # candidates that may be broadcast


def floor(intervals: DataFrame, prefs: DataFrame, most: int | None = None) -> DataFrame:
    """query_id, k, floor (k-th largest lower bound; minus infinity below k objects), floor_ids.

    The rank filter is pushed below the shuffle, so each task sends k rows a query.
    ``most`` is the largest k, where it is known.
    """
    most = most or prefs.agg(F.max("k")).first()[0] or 0
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("s_lo").desc(), "object_id"))
    top = intervals.select("query_id", "object_id", "s_lo", place.alias("place")).where(F.col("place") <= most)
    ranked = top.join(F.broadcast(prefs.select("query_id", "k")), "query_id").where("place <= k")
    found = ranked.groupBy("query_id", "k").agg(F.min("s_lo").alias("least"), F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list("object_id")).alias("floor_ids"))
    return found.select("query_id", "k", F.when(F.col("n") >= F.col("k"), F.col("least")).otherwise(float("-inf")).alias("floor"), "floor_ids")


def floor_single(intervals: DataFrame, k: int) -> DataFrame:
    """The floor of one query by a distributed top-k, without a sort of all rows."""
    top = intervals.orderBy(F.col("s_lo").desc(), "object_id").limit(k)
    return top.agg(F.when(F.count(F.lit(1)) >= k, F.min("s_lo")).otherwise(float("-inf")).alias("floor"))


def candidates(intervals: DataFrame, floors: DataFrame, tie: str = "at_least") -> DataFrame:
    """Objects whose upper bound is above the floor, and those that set the floor. ``floors`` has one row per query."""
    reach = F.col("s_hi") > F.col("floor") if tie == "at_least" else F.col("s_hi") >= F.col("floor")
    joined = intervals.join(F.broadcast(floors.select("query_id", "floor", "floor_ids")), "query_id")
    return joined.where(reach | F.array_contains("floor_ids", F.col("object_id"))).select(*intervals.columns)


def least_score(cands: DataFrame) -> DataFrame:
    return cands.groupBy("query_id").agg(F.min("s_lo").alias("min_score"))


def support(intervals: DataFrame, cands: DataFrame) -> DataFrame:
    """All objects that can influence a candidate: upper bound at or above the least candidate score."""
    joined = intervals.join(F.broadcast(least_score(cands)), "query_id")
    return joined.where("s_hi >= min_score").select(*intervals.columns)


def pairs(cands: DataFrame, supporters: DataFrame, strategy: str = "auto", bins: int = 64) -> DataFrame:
    """query_id, cand_id, other_id, both intervals and the other's region if it is given, for each other object that may score above the candidate's least.

    ``broadcast`` sends the counted candidates to every task; ``bins`` deals both
    sides out by query and score bin (a candidate to each bin at or above its least
    score), and needs no small side.
    """
    left = cands.select("query_id", F.col("object_id").alias("cand_id"), F.col("s_lo").alias("c_lo"), F.col("s_hi").alias("c_hi"))
    place = [c for c in ("center", "radius") if c in supporters.columns]
    right = supporters.select(F.col("query_id").alias("q"), F.col("object_id").alias("other_id"), F.col("s_lo").alias("o_lo"), F.col("s_hi").alias("o_hi"), *place)
    if strategy == "auto":
        strategy = "broadcast" if cands.limit(PAIR_ROWS + 1).count() <= PAIR_ROWS else "bins"
    test = (F.col("query_id") == F.col("q")) & (F.col("cand_id") != F.col("other_id")) & (F.col("o_hi") >= F.col("c_lo"))
    if strategy == "broadcast":
        return left.hint("broadcast").join(right, test).drop("q")
    edges = F.broadcast(supporters.groupBy("query_id").agg(F.min("s_hi").alias("lo"), F.max("s_hi").alias("hi")))
    at = lambda x: F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor((x - F.col("lo")) / F.greatest(F.col("hi") - F.col("lo"), F.lit(1e-300)) * bins))).cast("int")
    a = left.join(edges, "query_id").withColumn("bin", F.explode(F.sequence(at(F.col("c_lo")), F.lit(bins - 1)))).drop("lo", "hi")
    b = right.join(edges.withColumnRenamed("query_id", "q"), "q").withColumn("bin_o", at(F.col("o_hi"))).drop("lo", "hi")
    return a.join(b, test & (F.col("bin") == F.col("bin_o"))).drop("q", "bin", "bin_o")


def certain_above(cands: DataFrame, supporters: DataFrame, strategy: str = "auto") -> DataFrame:
    """query_id, object_id, c: how many objects certainly score at or above the candidate; at c >= k it can be dropped."""
    over = pairs(cands, supporters, strategy).where("o_lo >= c_hi").groupBy("query_id", "cand_id").agg(F.count(F.lit(1)).alias("c"))
    return cands.join(over.withColumnRenamed("cand_id", "object_id"), ["query_id", "object_id"], "left").select("query_id", "object_id", F.coalesce("c", F.lit(0)).alias("c"))
