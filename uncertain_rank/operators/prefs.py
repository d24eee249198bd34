"""Preferences, and the preset weight vectors that stand in for them."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from uncertain_rank.functions.hashing import normal01, uniform01
from uncertain_rank.functions.vectors import dot, norm
from uncertain_rank.plans.shared import spread


def from_rows(spark: SparkSession, rows: list[tuple[int, list[float], int]]) -> DataFrame:
    return spark.createDataFrame([(q, [float(x) for x in w], k) for q, w, k in rows], "query_id int, weights array<double>, k int")


def parse(text: str, dims: list[str]) -> list[float]:
    """Weights from text such as ``0.3*price + 0.7*age``; a dimension that is not named has weight 0."""
    found = dict.fromkeys(dims, 0.0)
    rest = text.replace(" ", "")
    for sign, number, name in re.findall(r"([+-]?)([0-9.]+(?:[eE][+-]?[0-9]+)?)\*([A-Za-z_]\w*)", rest):
        if name not in found:
            raise ValueError(f"unknown dimension {name}")
        found[name] += float(sign + number)
    return [found[d] for d in dims]


def generate(spark: SparkSession, count: int = 100, d: int = 3, k: int = 6, dist: str = "uniform", signed: bool = False, first: int = 1) -> DataFrame:
    """Hashed weights in (0, 1] (in [-1, 1] without 0 if signed): uniform, gaussian (mean 0.5, sd 0.2) or skew."""
    ids = spark.range(first, first + count).select(F.col("id").cast("int").alias("query_id"))

    def weight(j: int) -> Column:
        u = uniform01(F.col("query_id"), 20 + j)
        value = {"uniform": u, "gaussian": F.lit(0.5) + 0.2 * normal01(F.col("query_id"), 20 + j, 40 + j), "skew": u * u * u * u * u}[dist]
        value = F.round(F.least(F.greatest(value, F.lit(0.001)), F.lit(1.0)), 9)
        return F.when(value == 0.5, 0.5).otherwise(2 * value - 1) if signed else value

    return ids.select("query_id", F.array(*[weight(j) for j in range(1, d + 1)]).alias("weights"), F.lit(k).alias("k"))


def preset_grid(spark: SparkSession, l: int, d: int) -> DataFrame:  # noqa: E741
    """All l**d vectors over 1/l, 2/l, ..., 1; the id is the mixed-radix number of the grid places."""
    ids = spark.range(l**d).select(F.col("id").alias("preset_id"))
    digit = lambda j: F.pmod(F.floor(F.col("preset_id") / F.lit(float(l**j))), F.lit(l))
    return ids.select("preset_id", F.array(*[(digit(j) + 1) / F.lit(float(l)) for j in reversed(range(d))]).alias("v"), F.lit(l).alias("l"))


def nearest_preset(prefs: DataFrame, l: int = 10, rescale: bool = False) -> DataFrame:  # noqa: E741
    """``prefs`` with preset_key and v: each weight to its nearest step of 1/l, not below one step in size.

    ``rescale`` also lengthens v to come closest to the weights: its ladder's
    thresholds scale alike, and only box windows gain by it.
    """
    step = lambda x: F.signum(x) * F.greatest(F.floor(F.abs(x) * l + 0.5), F.lit(1)) / F.lit(float(l))
    out = prefs.withColumn("v", F.transform("weights", lambda x: F.when(x == 0, F.lit(0.0)).otherwise(step(x))))
    if rescale:
        out = out.withColumn("v", F.transform("v", lambda x: x * dot(F.col("weights"), F.col("v")) / dot(F.col("v"), F.col("v"))))
    return out.withColumn("preset_key", F.array_join(F.transform("v", lambda x: F.format_number(x, 6)), "/"))


def nearest_by_angle(prefs: DataFrame, grid: DataFrame, d: int | None = None) -> DataFrame:
    """``prefs`` with the grid vector of largest cosine (least id on ties), found row by row; the grid is a stated parameter's size and is broadcast."""
    listed = grid.select("preset_id", "v", norm(F.col("v"), d).alias("size")).agg(F.collect_list(F.struct("preset_id", "v", "size")).alias("grid"))

    def place(x: Column) -> Column:
        return F.struct(F.round(dot(F.col("weights"), x["v"], d) / (norm(F.col("weights"), d) * x["size"]), 12).alias("cosine"), (-x["preset_id"]).alias("n"), x["v"].alias("v"))

    best = spread(prefs, "query_id").join(F.broadcast(listed), how="cross").withColumn("best", F.array_max(F.transform("grid", place)))
    return best.select(*prefs.columns, (-F.col("best.n")).alias("preset_id"), F.col("best.v").alias("v"), F.col("best.cosine").alias("cosine"))


def grid_uses(prefs: DataFrame, l: int, d: int) -> DataFrame:  # noqa: E741
    """The whole grid, with the number of preferences that each of its vectors is nearest to."""
    grid = nearest_preset(preset_grid(prefs.sparkSession, l, d).withColumnRenamed("v", "weights"), l).drop("weights")
    counted = nearest_preset(prefs, l).groupBy("preset_key").agg(F.count(F.lit(1)).alias("uses"))
    return grid.join(counted, "preset_key", "left").withColumn("uses", F.coalesce("uses", F.lit(0)))


def select_presets(prefs: DataFrame, l: int, budget: int) -> DataFrame:  # noqa: E741
    """The ``budget`` presets that are nearest to most of a workload's preferences."""
    counted = nearest_preset(prefs, l).groupBy("preset_key", "v").agg(F.count(F.lit(1)).alias("uses"))
    return counted.orderBy(F.col("uses").desc(), "preset_key").limit(budget)
