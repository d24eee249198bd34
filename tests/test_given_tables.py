"""Queries that once made their own data work on the given tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_rank.queries import methods, relational
from uncertain_rank.sources import files, views


@pytest.fixture(scope="module")
def made(spark, tmp_path_factory):
    """700 customers and 25,000 orders, keys far apart."""
    folder = str(tmp_path_factory.mktemp("made"))
    key = F.col("id") * 1_000_003 + 5
    spark.range(700).select(key.alias("c_custkey"), (F.col("id") % 25).cast("int").alias("c_nationkey"), (F.col("id") * 15.5 - 999.0).alias("c_acctbal")).write.parquet(f"{folder}/customer.parquet")
    spark.range(25_000).select((F.col("id") * 2).alias("o_orderkey")).write.parquet(f"{folder}/orders.parquet")
    return folder


def test_generated_objects_are_those_of_the_source_for_each_customer(spark, made, small):
    keys = {r.c_custkey for r in views.table(spark, made, "customer").collect()}
    rows = relational.QUERIES["op_generated_source"](spark, made).collect()
    assert len(rows) == 700 and {r.object_id for r in rows} == keys and all(len(r.center) == 3 and 0 <= r.radius <= 0.03 for r in rows)
    files.register(spark)
    source = {r.object_id: (r.center, r.radius) for r in spark.read.format("uncertain_gen").option("rows", 150).load().collect()}
    got = relational.QUERIES["op_generated_source"](spark, small).collect()
    assert len(got) == 150 and all(source[r.object_id] == (r.center, r.radius) for r in got)
    odd = spark.createDataFrame([(-3,), (None,)], "key int")
    assert sorted((r.object_id is None, r.center is None) for r in files.generated(odd).collect()) == [(False, False), (True, True)]


def weights_of(spark, folder: str, d: int) -> dict[int, np.ndarray]:
    rows = views.customer_preferences(spark, folder, d).collect()
    return {r.query_id: np.array(r.weights) for r in rows}


def steps(w: np.ndarray, l: int) -> tuple:  # noqa: E741
    return tuple(np.round(np.maximum(np.floor(w * l + 0.5), 1) / l, 6).tolist())


def test_preset_budget_counts_every_customer(spark, made):
    uses = {}
    for w in weights_of(spark, made, 2).values():
        uses[steps(w, 5)] = uses.get(steps(w, 5), 0) + 1
    want = sorted(((-n, v) for v, n in uses.items()))[:8]
    assert sum(uses.values()) == 700
    assert sorted((-r.uses, (r.v1, r.v2)) for r in methods.QUERIES["preset_budget"](spark, made).collect()) == want


def test_preset_by_angle_answers_every_customer(spark, made):
    grid = np.array([((i // 25 % 5 + 1) / 5, (i // 5 % 5 + 1) / 5, (i % 5 + 1) / 5) for i in range(125)])
    got = {r.query_id: (r.preset_id, r.cosine) for r in methods.QUERIES["preset_by_angle"](spark, made).collect()}
    want = weights_of(spark, made, 3)
    assert got.keys() == want.keys()
    for q, w in want.items():
        cosines = np.round(grid @ w / (np.linalg.norm(grid, axis=1) * np.linalg.norm(w)), 11)
        assert got[q][0] == cosines.argmax() and abs(got[q][1] - cosines.max()) < 1e-6


def test_preset_choice_answers_every_customer(spark, made):
    got = {r.query_id: (r.v1, r.v2, r.v3) for r in methods.QUERIES["preset_choice"](spark, made).collect()}
    assert got == {q: steps(w, 10) for q, w in weights_of(spark, made, 3).items()}


def test_preset_grid_is_whole_and_counts_every_customer(spark, made):
    uses = {}
    for w in weights_of(spark, made, 3).values():
        uses[steps(w, 5)] = uses.get(steps(w, 5), 0) + 1
    rows = methods.QUERIES["preset_grid"](spark, made).collect()
    assert sorted(r.preset_id for r in rows) == list(range(125)) and sum(r.uses for r in rows) == 700
    assert all(r.uses == uses.get((r.v1, r.v2, r.v3), 0) for r in rows)


def test_scan_costs_are_those_of_the_orders_there_are(spark, made):
    """25,000 orders at even keys: half as many as each size up to 50,000."""
    rows = methods.QUERIES["w8_scan_cost"](spark, made).collect()
    assert sorted((r.setting, r.d) for r in rows) == sorted([(n, 3) for n in (10_000, 20_000, 30_000, 40_000, 50_000, 100_000)] + [(30_000, d) for d in (2, 4, 5)])
    assert all(r.n == min(r.setting // 2, 25_000) and r.seconds == pytest.approx(0.00004 * r.n * r.d) for r in rows)
