"""Bounds on the chance that another object scores at least as high as a candidate."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.operators.windows import window


def from_rungs(rungs: Column, fv_minus: Column, fv_plus: Column) -> tuple[Column, Column]:
    """g_lo: p of the lowest rung strictly above ``fv_plus`` (else 0); g_hi: p of the highest rung at or below ``fv_minus`` (else 1)."""
    above = F.filter(rungs, lambda r: r["t"] > fv_plus)
    below = F.filter(rungs, lambda r: r["t"] <= fv_minus)
    return F.coalesce(F.try_element_at(above, F.lit(-1))["p"], F.lit(0.0)), F.coalesce(F.try_element_at(below, F.lit(1))["p"], F.lit(1.0))


def bounds(pairs: DataFrame, regions: DataFrame, ladder: DataFrame, prefs: DataFrame, mode: str = "ball", slices: DataFrame | None = None, tie: str = "at_least", d: int | None = None) -> DataFrame:
    """``pairs`` with g_lo and g_hi (and per slice of the candidate's scores, if slices are given).

    ``prefs`` has preset_key and v; ``ladder`` the support objects of those presets.
    A slice is query_id, cand_id, slice, share, c_lo, c_hi: part of a candidate's own scores.
    """
    if slices is None:
        rows = pairs.withColumn("slice", F.lit(0)).withColumn("share", F.lit(1.0))
    else:
        rows = pairs.drop("c_lo", "c_hi").join(slices, ["query_id", "cand_id"])
    if "center" not in pairs.columns:
        rows = rows.join(regions.select(F.col("object_id").alias("other_id"), "center", "radius"), "other_id")
    steps = ladder.select("preset_key", F.col("object_id").alias("other_id"), "rungs")
    joined = rows.join(F.broadcast(prefs.select("query_id", "weights", "v", "preset_key")), "query_id").join(steps, ["preset_key", "other_id"])
    minus, plus = window(F.col("center"), F.col("radius"), F.col("weights"), F.col("v"), F.col("c_lo"), F.col("c_hi"), mode, d)
    slack = lambda x: 1e-12 * (1 + F.abs(x))  # noqa: E731  a bound must not fall short by rounding
    told = joined.withColumn("fv_minus", minus).withColumn("fv_plus", plus)
    lo, hi = from_rungs(F.col("rungs"), F.col("fv_minus") - slack(F.col("fv_minus")), F.col("fv_plus") + slack(F.col("fv_plus")))
    sure, never = F.col("o_lo") >= F.col("c_hi"), F.col("o_hi") < F.col("c_lo")
    if tie == "id":  # an equal score of a larger id is not above
        sure = (F.col("o_lo") > F.col("c_hi")) | (sure & (F.col("other_id") < F.col("cand_id")))
    return told.select(
        "query_id", "cand_id", "other_id", "slice", "share", "fv_minus", "fv_plus",
        F.when(sure, 1.0).when(never, 0.0).otherwise(F.least(lo, hi)).alias("g_lo"), F.when(sure, 1.0).when(never, 0.0).otherwise(hi).alias("g_hi"),
    )
