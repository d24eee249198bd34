"""Registered queries read all that they are about, not a leading share of it."""

from itertools import chain

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_rank.functions import rankdp
from uncertain_rank.operators import prefs
from uncertain_rank.plans import workloads
from uncertain_rank.queries import methods, relational
from uncertain_rank.sources import views

ORDERS = 9_500


@pytest.fixture(scope="module")
def late_orders(spark, tmp_path_factory):
    """Orders whose highest prices and latest dates come last."""
    folder = str(tmp_path_factory.mktemp("late"))
    share = F.col("id") / F.lit(float(ORDERS))
    rows = spark.range(1, ORDERS + 1).select(F.col("id").alias("o_orderkey"), (1000 + 499000 * share).alias("o_totalprice"), F.date_add(F.lit("1995-01-01").cast("date"), (2404 * share).cast("int")).alias("o_orderdate"))
    rows.write.parquet(f"{folder}/orders.parquet")
    return folder


def test_sweeps_count_over_all_orders_and_the_published_queries(spark, late_orders):
    want = {}
    for dist in ("uniform", "gaussian", "skew"):
        regions = views.orders(spark, late_orders, "lUrUpU", rmax=0.03).regions.toPandas()
        weights = prefs.generate(spark, 100, 3, 6, dist).toPandas()["weights"]
        center, radius = np.array(regions["center"].tolist()), regions["radius"].to_numpy()
        counts = []
        for w in weights:
            w = np.array(w)
            mid, reach = center @ w, radius * np.linalg.norm(w)
            floor = np.sort(mid - reach)[-6]
            kept = mid + reach > floor
            counts.append((kept.sum(), (mid + reach >= (mid - reach)[kept].min()).sum()))
        want[dist] = np.mean(counts, 0)
    got = {r.setting: (r.candidates, r.support) for r in methods.QUERIES["w7_weights_lUrUpU"](spark, late_orders).collect()}
    assert all(np.allclose(got[k], v, atol=1e-5) for k, v in want.items()) and len(got) == 3


def test_every_sweep_is_registered_at_the_published_setting(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(workloads, "spatial_counts", lambda spark, sf_dir, sweep, name, queries, base: seen.append((sweep, queries, base)))
    row = spark.range(1).select(F.lit("").alias("setting"))
    monkeypatch.setattr(workloads, "refine_counts", lambda spark, sf_dir, sweep, name, queries, options, base, values=None: seen.append((sweep, queries, base)) or row)
    monkeypatch.setattr(workloads, "ablation", lambda spark, sf_dir, name, queries, base: seen.append(("w2_k", queries, base)) or row)
    names = [n for n in methods.QUERIES if n.endswith(("_lUrUpU", "_lSrUpU", "_refine"))]
    for name in chain(names, ("w_data_sets", "w10_ablation")):
        methods.QUERIES[name](spark, "")
    assert {sweep for sweep, *_ in seen} == set(workloads.SWEEPS) and all(s[1:] == (100, workloads.Setting()) for s in seen)


def test_fourier_counts_every_order_and_groups_of_any_size(spark, tmp_path):
    """The last order has more line items than the 63 frequencies that were fixed once."""
    rng = np.random.default_rng(8)
    groups = {1: [0.0, 0.1, 0.0], 1_999: [0.05], 2_000: [0.02, 0.07], 70_000: (rng.integers(0, 3, 90) / 100).tolist()}
    spark.createDataFrame([(key, g) for key, gs in groups.items() for g in gs], "l_orderkey long, l_discount double").write.parquet(str(tmp_path / "lineitem.parquet"))
    got = {(r.l_orderkey, r.j): r.p for r in methods.QUERIES["count_poly_fourier"](spark, str(tmp_path)).collect()}
    assert got.keys() == {(key, j) for key in groups for j in range(3)}
    assert all(abs(got[key, j] - x) < 2e-6 for key, gs in groups.items() for j, x in enumerate(rankdp.poly_of(np.array(gs) * 10, 3)))


def test_sampled_worlds_and_ball_samples_cover_all_suppliers(spark, small):
    ids = {r.s_suppkey for r in views.table(spark, small, "supplier").collect()}
    drawn = relational.QUERIES["op_udtf_samples"](spark, small).collect()
    assert len(drawn) == 20 * len(ids) and {r.object_id for r in drawn} == ids
    exact = {(r.query_id, r.object_id, r.m): r.pr for r in methods.QUERIES["rank_probability"](spark, small).collect()}
    got = methods.QUERIES["monte_carlo"](spark, small).collect()
    assert {r.query_id for r in got} == {1, 2, 3} and len({(r.query_id, r.m) for r in got}) == 12
    assert all(round(r.pr * 2000, 3) == round(r.pr * 2000) for r in got) and all(abs(exact[r.query_id, r.object_id, r.m] - r.pr) < 0.05 for r in got)
