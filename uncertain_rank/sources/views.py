"""Uncertain objects over the shared tables.

Each view gives (regions, samples); samples is a function of the wanted regions, so
that samples are made or read only for objects that survive pruning.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.functions.hashing import uniform01
from uncertain_rank.plans.shared import spread
from uncertain_rank.sources.generators import located, radii, sample_positions, shape


@dataclass(frozen=True)
class Database:
    """Regions (object_id, center, radius), their dimension, and how to get samples of some of them."""

    regions: DataFrame
    d: int
    samples_of: Callable[[DataFrame], DataFrame] | None

    def samples(self, ids: DataFrame | None = None) -> DataFrame:
        if self.samples_of is None:
            raise ValueError("the positions' distribution is not known; only candidates can be found")
        if ids is None:
            return self.samples_of(self.regions)
        # few regions make many samples
        return self.samples_of(spread(self.regions.join(ids.select("object_id").distinct(), "object_id", "left_semi"), "object_id"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _id(name: str) -> Column:
    return F.col(name).cast("long").alias("object_id")


def orders(spark: SparkSession, sf_dir: str, name: str = "lUrUpU", d: int = 3, rmin: float = 0.0, rmax: float = 0.03, n: int | None = None, spread: str = "sd") -> Database:
    """One object per order: price, date, then hashed coordinates; 100 hashed samples each."""
    s = shape(name)
    rows = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderdate")
    rows = rows.where(F.col("o_orderkey") < n) if n else rows
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    clip = lambda x: F.least(F.greatest(x, F.lit(0.0)), F.lit(1.0))
    axes = [clip((F.col("o_totalprice") - 1000.0) / 499000.0), clip(days / 2404.0), *[uniform01(F.col("o_orderkey"), j) for j in range(3, d + 1)]]
    center = F.array(*[F.round(located(a, s.location), 9) for a in axes[:d]])
    regions = rows.select(_id("o_orderkey"), center.alias("center"), radii(F.col("o_orderkey"), s.radius, rmin, rmax, spread).alias("radius"))
    return Database(regions, d, lambda r: sample_positions(r, d, s.position, 100, spread))


def supplier(spark: SparkSession, sf_dir: str, per: int = 20) -> Database:
    """One object per supplier: balance and two hashed coordinates; wide balls, ``per`` hashed samples."""
    key = F.col("s_suppkey")
    center = F.array(F.round((F.col("s_acctbal") + 1000.0) / 11000.0, 9), F.round(uniform01(key, 3), 9), F.round(uniform01(key, 4), 9))
    regions = table(spark, sf_dir, "supplier").select(_id("s_suppkey"), center.alias("center"), F.round(0.1 * uniform01(key, 9), 9).alias("radius"))
    return Database(regions, 3, lambda r: sample_positions(r, 3, "U", per))


def _from_points(points: DataFrame, centers: DataFrame, shrink: float, d: int) -> Database:
    """Samples are real rows: the centre plus ``shrink`` times each row's deviation from its object's mean."""
    means = points.groupBy("object_id").agg(*[F.avg(F.col("x")[j]).alias(f"m{j}") for j in range(d)], F.count(F.lit(1)).alias("n"))
    moved = points.join(means, "object_id").select("object_id", "sample_no", F.array(*[F.round(F.lit(shrink) * (F.col("x")[j] - F.col(f"m{j}")), 9) for j in range(d)]).alias("dev"), (1.0 / F.col("n")).alias("mass"))
    size = F.sqrt(sum(F.col("dev")[j] * F.col("dev")[j] for j in range(d)))
    spans = moved.groupBy("object_id").agg(F.ceil(F.max(size) * 1e9).alias("reach"))
    # One row per object out of many points, read by every phase: kept.
    regions = centers.join(spans, "object_id").select("object_id", "center", (F.col("reach") / 1e9).alias("radius")).persist()

    def samples(wanted: DataFrame) -> DataFrame:
        return moved.join(wanted.select("object_id", "center"), "object_id").select("object_id", "sample_no", F.zip_with("center", "dev", lambda c, x: F.round(c + x, 9)).alias("pos"), "mass")

    return Database(regions, d, samples)


def part(spark: SparkSession, sf_dir: str, shrink: float = 0.03) -> Database:
    """One object per part; its line items (quantity, price, discount) are its samples."""
    key = F.col("p_partkey")
    centers = table(spark, sf_dir, "part").select(_id("p_partkey"), F.array(F.round((F.col("p_size") - 1) / 49.0, 9), F.round((F.col("p_retailprice") - 900.0) / 100.0, 9), F.round(uniform01(key, 3), 9)).alias("center"))
    items = table(spark, sf_dir, "lineitem").select(
        _id("l_partkey"), F.xxhash64("l_orderkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate").alias("sample_no"),
        F.array(F.col("l_quantity") / 50.0, F.col("l_extendedprice") / 100000.0, F.col("l_discount") / 0.1).alias("x"),
    )
    return _from_points(items, centers, shrink, 3)


def customer(spark: SparkSession, sf_dir: str, shrink: float = 0.05) -> Database:
    """One object per customer with orders; its orders (price, date) move two of three coordinates."""
    key = F.col("c_custkey")
    centers = table(spark, sf_dir, "customer").select(_id("c_custkey"), F.array(F.round((F.col("c_acctbal") + 1000.0) / 11000.0, 9), F.round(uniform01(key, 3), 9), F.round(uniform01(key, 4), 9)).alias("center"))
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    rows = table(spark, sf_dir, "orders").select(_id("o_custkey"), F.col("o_orderkey").alias("sample_no"), F.array(F.col("o_totalprice") / 500000.0, days / 2404.0, F.lit(0.5)).alias("x"))
    return _from_points(rows, centers, shrink, 3)


def customer_preferences(spark: SparkSession, sf_dir: str, d: int = 3, k: int = 6) -> DataFrame:
    """query_id, weights, k: one preference per customer, from its balance, its nation and hashed numbers, each in [0.001, 1]."""
    key = F.col("c_custkey")
    axes = [(F.col("c_acctbal") + 1000.0) / 11000.0, (F.col("c_nationkey") + 1) / 25.0, *[uniform01(key, 20 + j) for j in range(3, d + 1)]]
    weights = F.array(*[F.round(F.least(F.greatest(a, F.lit(0.001)), F.lit(1.0)), 9) for a in axes[:d]])
    return table(spark, sf_dir, "customer").select(key.cast("long").alias("query_id"), weights.alias("weights"), F.lit(k).alias("k"))


def user(spark: SparkSession, sf_dir: str, shrink: float = 0.2) -> Database:
    """One object per event user: its events' values (log scale) and hours of the day."""
    x = F.array(F.log1p("value") / F.log(F.lit(491.0)), F.hour("ts") / 24.0)
    rows = table(spark, sf_dir, "events").select(_id("user_id"), F.col("event_id").alias("sample_no"), x.alias("x"))
    centers = rows.groupBy("object_id").agg(F.array(F.round(F.avg(F.col("x")[0]), 9), F.round(F.avg(F.col("x")[1]), 9)).alias("center"))
    return _from_points(rows, centers, shrink, 2)


def label(spark: SparkSession, sf_dir: str, d: int = 4, shrink: float = 0.2) -> Database:
    """One object per label; its vectors' first ``d`` coordinates are its samples."""
    x = F.transform(F.slice("embedding", 1, d), lambda v: (v.cast("double") + 1) / 2)
    rows = table(spark, sf_dir, "embeddings").select(_id("label"), F.col("vec_id").alias("sample_no"), x.alias("x"))
    centers = rows.groupBy("object_id").agg(F.array(*[F.round(F.avg(F.col("x")[j]), 9) for j in range(d)]).alias("center"))
    return _from_points(rows, centers, shrink, d)


def vectors(spark: SparkSession, sf_dir: str, d: int = 8) -> Database:
    key = F.col("vec_id")
    center = F.transform(F.slice("embedding", 1, d), lambda v: F.round((v.cast("double") + 1) / 2, 9))
    regions = table(spark, sf_dir, "embeddings").select(_id("vec_id"), center.alias("center"), F.round(0.02 * uniform01(key, 9), 9).alias("radius"))
    return Database(regions, d, lambda r: sample_positions(r, d, "U", 20))


def nation6(spark: SparkSession, sf_dir: str) -> Database:
    """Six objects of four samples each, few enough to enumerate."""
    key = F.col("n_nationkey")
    center = F.array(F.round(uniform01(key, 3), 9), F.round(uniform01(key, 4), 9))
    regions = table(spark, sf_dir, "nation").where("n_nationkey < 6").select(_id("n_nationkey"), center.alias("center"), F.round(0.3 * uniform01(key, 9), 9).alias("radius"))
    return Database(regions, 2, lambda r: sample_positions(r, 2, "U", 4))


def points(spark: SparkSession, sf_dir: str) -> Database:
    """Orders as exact points: radius 0, one sample."""
    base = orders(spark, sf_dir, rmax=0.0)
    return Database(base.regions, 3, lambda r: r.select("object_id", F.lit(1).alias("sample_no"), F.col("center").alias("pos"), F.lit(1.0).alias("mass")))


#: The hand fixture.
SIX_OBJECTS = [(1, [2.0, 2.0], 0.6), (2, [1.5, 3.0], 0.5), (3, [3.0, 1.2], 0.5), (4, [4.6, 4.0], 0.4), (5, [4.0, 4.9], 1.0), (6, [5.5, 5.5], 0.6)]


def six_objects(spark: SparkSession) -> Database:
    """Objects A to F (ids 1 to 6); samples at the centre plus -0.6, -0.2, 0.2, 0.6 radii on both axes."""
    regions = spark.createDataFrame(SIX_OBJECTS, "object_id long, center array<double>, radius double")
    steps = F.array(*[F.struct(F.lit(i + 1).alias("no"), F.lit(c).alias("c")) for i, c in enumerate((-0.6, -0.2, 0.2, 0.6))])
    return Database(
        regions, 2,
        lambda r: r.withColumn("x", F.explode(steps)).select("object_id", F.col("x.no").alias("sample_no"), F.transform("center", lambda c: c + F.col("x.c") * F.col("radius")).alias("pos"), F.lit(0.25).alias("mass")),
    )
