"""Databases whose objects overlap widely, and large ones, are evaluated without pairs of objects."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_rank.operators import baselines, evaluate, prefs, spatial
from uncertain_rank.plans.engine import rank_winners
from uncertain_rank.plans.options import AUTO
from uncertain_rank.queries import methods
from uncertain_rank.sources import views


def brute(x: np.ndarray, k: int) -> np.ndarray:
    """pr[object, m - 1] of objects of equally likely scores, one row each."""
    n, per = x.shape
    state = np.zeros((n, per, k))
    state[:, :, 0] = 1.0
    for o in range(n):
        g = (x[o][None, None, :] >= x[:, :, None]).mean(2)
        g[o] = 0.0
        g = g[:, :, None]
        state[:, :, 1:] = state[:, :, 1:] * (1 - g) + state[:, :, :-1] * g
        state[:, :, :1] *= 1 - g
    return state.mean(1)


@pytest.fixture(scope="module")
def crowd(spark):
    """1,100 objects around one centre, of two samples each."""
    x = np.round(np.random.default_rng(4).random((1100, 2)), 3)
    rows = [(i, [float(np.mean(s))], float(abs(s[0] - s[1]) / 2 + 1e-9), [float(v) for v in s]) for i, s in enumerate(x)]
    frame = spark.createDataFrame(rows, "object_id long, center array<double>, radius double, xs array<double>")
    samples = frame.select("object_id", F.posexplode("xs").alias("sample_no", "x")).select("object_id", "sample_no", F.array("x").alias("pos"), F.lit(0.5).alias("mass"))
    near = frame.select("object_id", F.array(F.lit(0.5)).alias("center"), F.lit(0.5).alias("radius"))
    return x, views.Database(near, 1, lambda r: samples.join(r.select("object_id"), "object_id", "left_semi")), prefs.from_rows(spark, [(1, [1.0], 3)])


def test_an_overlapping_database_is_ranked_without_pairs(crowd, monkeypatch):
    x, db, p = crowd
    monkeypatch.setattr(spatial, "pairs", lambda *a, **k: pytest.fail("1.2 million pairs"))
    pr = np.round(brute(x, 3), 12)
    got = [(r.m, r.object_id, round(r.pr, 9)) for r in rank_winners(db, p).orderBy("m").collect()]
    assert got == [(m + 1, int(pr[:, m].argmax()), round(float(pr[:, m].max()), 9)) for m in range(3)]


def test_the_scan_equals_pairwise_refinement(spark, small):
    db, p = views.user(spark, small), prefs.generate(spark, 2, 2, 3)
    for tie in ("at_least", "id"):
        want = [tuple(r) for r in rank_winners(db, p, replace(AUTO, tie=tie)).orderBy("query_id", "m").collect()]
        assert want and [tuple(r) for r in rank_winners(db, p, replace(AUTO, tie=tie, most_pairs=0)).orderBy("query_id", "m").collect()] == want


def test_the_scan_leaves_out_only_samples_of_probability_0(crowd):
    x, db, p = crowd
    scored = evaluate.scores(db.samples(), p, d=1)
    kept = evaluate.leading(scored, 3, 64).count()
    assert 2 * evaluate.mass_above(3) <= kept < 2200
    got = {(r.object_id, r.m): r.pr for r in evaluate.scan(scored, 3).collect()}
    assert len(got) == 3300 and all(abs(got[i, m + 1] - v) < 1e-12 for (i, m), v in np.ndenumerate(brute(x, 3)))


def test_the_linear_scan_takes_more_than_3000_objects(spark):
    rows = spark.range(3100).select(F.col("id").alias("object_id"), F.array(F.col("id") / 3100.0).alias("center"), F.lit(0.0).alias("radius"))
    db = views.Database(rows, 1, lambda r: r.select("object_id", F.lit(1).alias("sample_no"), F.col("center").alias("pos"), F.lit(1.0).alias("mass")))
    got = [tuple(r) for r in rank_winners(db, prefs.from_rows(spark, [(1, [1.0], 3)]), "linear").orderBy("m").collect()]
    assert got == [(1, 1, 3099, 1.0), (1, 2, 3098, 1.0), (1, 3, 3097, 1.0)]


def test_rank_probability_makes_no_pairs(spark, small, monkeypatch):
    db, p = views.supplier(spark, small), prefs.generate(spark, 3, 3, 4)
    packed = evaluate.packed_scores(db.samples(), p, d=3)
    objects = packed.select("query_id", "object_id")
    want = {(r.query_id, r.object_id, r.m): r.pr for r in evaluate.refine(objects, baselines.all_pairs(objects), packed, 4).withColumn("pr", F.round("pr", 6)).collect()}
    monkeypatch.setattr(baselines, "all_pairs", lambda objects: pytest.fail("every object with every other"))
    got = methods.QUERIES["rank_probability"](spark, small)
    assert got.columns == ["query_id", "object_id", "m", "pr"] and {(r.query_id, r.object_id, r.m): r.pr for r in got.collect()} == want
