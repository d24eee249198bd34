"""The methods against worked examples, exact enumeration and each other."""

from dataclasses import replace
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_rank.functions import rankdp
from uncertain_rank.operators import baselines, cost, evaluate, gbounds, intervals, prefs, rankprune, spatial, thresholds, tiles, traverse
from uncertain_rank.operators.windows import window
from uncertain_rank.plans import workloads
from uncertain_rank.plans.engine import RankEngine, rank_winners
from uncertain_rank.plans.options import AUTO, PAPER, PlanOptions
from uncertain_rank.sources import files, views
from uncertain_rank.sources.generators import SHAPES, hashed_regions

A, B, C, D, E, G = range(1, 7)


@pytest.fixture(scope="module")
def six(spark):
    return views.six_objects(spark), prefs.from_rows(spark, [(1, [1.0, 1.0], 2)])


def test_worked_example_prunes_and_answers(six, spark):
    db, p = six
    rows = intervals.intervals(db.regions, p)
    floor = spatial.floor(rows, p).first()
    assert round(floor["floor"], 4) == 8.0343 and floor["floor_ids"] == [D, G]
    cands = spatial.candidates(rows, spatial.floor(rows, p))
    assert {r.object_id for r in cands.collect()} == {D, E, G}
    assert {r.object_id for r in spatial.support(rows, cands).collect()} == {D, E, G}
    for options in (AUTO, PAPER, replace(AUTO, slices=1), replace(PAPER, window="box", variant="tail"), replace(AUTO, variant="best"), replace(AUTO, pair_strategy="bins"), replace(AUTO, bounds_from="samples")):
        got = [(r.m, r.object_id, round(r.pr, 6)) for r in rank_winners(db, p, options).orderBy("m").collect()]
        assert got == [(1, G, 1.0), (2, E, 0.625)], options


def test_worked_example_probabilities(six, spark):
    db, _ = six
    p = prefs.from_rows(spark, [(1, [1.0, 1.0], 6)])
    want = {G: (1, 0, 0, 0, 0, 0), E: (0, 0.625, 0.375, 0, 0, 0), D: (0, 0.375, 0.625, 0, 0, 0), A: (0, 0, 0, 0.171875, 0.28125, 0.546875), B: (0, 0, 0, 0.515625, 0.34375, 0.140625), C: (0, 0, 0, 0.3125, 0.375, 0.3125)}
    for pr in (baselines.linear_scan(db.samples(), p, 6), baselines.enumerate_worlds(db.samples(), p, 6)):
        got = {(r.object_id, r.m): r.pr for r in pr.collect()}
        assert all(abs(got.get((i, m + 1), 0) - x) < 1e-9 for i, row in want.items() for m, x in enumerate(row))
    packed = evaluate.packed_scores(db.samples(), p)
    plain = evaluate.rank_probability(baselines.all_pairs(packed.select("query_id", "object_id")), packed, 6)
    got = {(r.object_id, r.m): r.pr for r in plain.collect()}
    assert all(abs(got[i, m + 1] - x) < 1e-9 for i, row in want.items() for m, x in enumerate(row))


def test_certain_ranking_of_centres(six):
    db, p = six
    assert [r.object_id for r in baselines.certain_topk(db.regions, p).orderBy("m").collect()] == [G, E]


def test_count_polynomial_equals_enumeration(spark):
    rng = np.random.default_rng(3)
    for n in range(1, 8):
        g = rng.random(n)
        want = [sum(np.prod([g[i] if i in s else 1 - g[i] for i in range(n)]) for s in combinations(range(n), j)) for j in range(4)]
        row = spark.createDataFrame([(g.tolist(),)], "g array<double>").select(rankdp.count_poly(F.col("g"), 4).alias("p"), rankdp.top1(F.col("g")).alias("t")).first()
        assert np.allclose(row.p, want) and abs(row.t - want[0]) < 1e-12
        assert np.allclose(rankdp.poly_of(g, 4), want)
    long = spark.createDataFrame([(i % 3, float(x)) for i, x in enumerate(rng.random(300))], "q int, g double")
    merged = {r.q: r.pr for r in rankdp.merged_poly(long.withColumn("n", F.monotonically_increasing_id()), ["q"], "g", 40, 5).collect()}
    direct = {r.q: r.p for r in long.groupBy("q").agg(F.collect_list("g").alias("g")).select("q", rankdp.count_poly(F.col("g"), 40).alias("p")).collect()}
    waves = {r.q: r.pr for r in rankdp.fourier(long, ["q"], "g", 40, 129).collect()}
    for q in range(3):
        assert np.allclose(merged[q], direct[q], atol=1e-12) and np.allclose(waves[q], direct[q], atol=1e-9)


def test_bounds_hold_for_any_values_between(spark):
    rng = np.random.default_rng(9)
    for variant in rankdp.VARIANTS:
        rows = []
        for i in range(40):
            lo, hi = np.sort(rng.random((2, 6)), 0)
            inner = lo + (hi - lo) * rng.random(6)
            rows.append((i, [(float(a), float(b)) for a, b in zip(lo, hi)], inner.tolist()))
        table = spark.createDataFrame(rows, "i int, p array<struct<g_lo:double,g_hi:double>>, g array<double>")
        for r in table.select(rankdp.interval_poly(F.col("p"), 4, variant).alias("b"), rankdp.count_poly(F.col("g"), 4).alias("x")).collect():
            assert all(a - 1e-12 <= x <= b + 1e-12 for a, x, b in zip(r.b.lo, r.x, r.b.hi)), variant


def test_plugging_one_side_in_is_not_a_bound():
    rng = np.random.default_rng(4)
    broken = 0
    for _ in range(50):
        lo, hi = np.sort(rng.random((2, 6)), 0)
        g = (lo + hi) / 2
        a, x, b = (rankdp.poly_of(v, 4) for v in (lo, g, hi))
        broken += bool(((x < np.minimum(a, b) - 1e-9) | (x > np.maximum(a, b) + 1e-9)).any())
    assert broken > 10


@pytest.mark.parametrize("signed", [False, True])
def test_windows_hold_every_sample(spark, signed):
    p = prefs.nearest_preset(prefs.generate(spark, 4, 3, 3, signed=signed))
    regions = hashed_regions(spark.range(1, 40).select(F.col("id").alias("object_id")), 3, rmax=0.2)
    db = views.Database(regions, 3, lambda r: views.sample_positions(r, 3, "U", 60))
    rows = db.samples().join(regions, "object_id").join(F.broadcast(p), how="cross")
    dots = lambda w: F.aggregate(F.zip_with("pos", w, lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)
    middle = F.aggregate(F.zip_with("center", "weights", lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)
    for mode, d in ((m, d) for m in ("box", "box_tight", "ball") for d in (None, 3)):
        lo, hi = window(F.col("center"), F.col("radius"), F.col("weights"), F.col("v"), middle, middle, mode, d)
        told = rows.select(dots("weights").alias("f"), dots("v").alias("fv"), middle.alias("s"), lo.alias("lo"), hi.alias("hi"))
        assert told.where("(f >= s and fv < lo - 1e-7) or (f <= s and fv > hi + 1e-7)").count() == 0, mode


def test_g_and_rank_bounds_bracket_the_truth(spark, small):
    db, p = views.supplier(spark, small), prefs.nearest_preset(prefs.generate(spark, 3, 3, 3))
    rows = intervals.intervals(db.regions, p, 3)
    cands = spatial.candidates(rows, spatial.floor(rows, p)).persist()
    support = spatial.support(rows, cands).persist()
    pairs = spatial.pairs(cands, support)
    packed = evaluate.packed_scores(db.samples(support), p, support, 3)
    truth = evaluate.refine(cands, pairs, packed, 3)
    exact = evaluate.above_probabilities(pairs, packed).groupBy("query_id", "cand_id", "other_id").agg(F.min("g").alias("a"), F.max("g").alias("b"))
    ladder5, ladder10 = (thresholds.build(db.samples(support), p, thresholds.even(n), 3) for n in (5, 10))
    for mode in ("box", "box_tight", "ball"):
        g = gbounds.bounds(pairs, db.regions, ladder10, p, mode)
        assert g.join(exact, ["query_id", "cand_id", "other_id"]).where("g_lo > a + 1e-9 or g_hi < b - 1e-9 or g_lo > g_hi").count() == 0
        coarse = gbounds.bounds(pairs, db.regions, ladder5, p, mode).select("query_id", "cand_id", "other_id", F.col("g_lo").alias("l5"), F.col("g_hi").alias("h5"))
        assert g.join(coarse, ["query_id", "cand_id", "other_id"]).where("l5 > g_lo + 1e-9 or h5 < g_hi - 1e-9").count() == 0
    for variant in rankdp.VARIANTS:
        b = rankprune.rank_bounds(cands, g, 3, variant)
        assert b.join(truth, ["query_id", "object_id", "m"]).where("pr < pr_lo - 1e-9 or pr > pr_hi + 1e-9").count() == 0
        kept = rankprune.prune(b)
        assert evaluate.winners(truth).join(kept, ["query_id", "object_id", "m"], "left_anti").count() == 0


def test_every_plan_gives_the_linear_scan(spark, small):
    db, p = views.supplier(spark, small), prefs.generate(spark, 3, 3, 3)
    want = [(r.query_id, r.m, r.object_id, round(r.pr, 9)) for r in rank_winners(db, p, "linear").orderBy("query_id", "m").collect()]
    for options in (AUTO, PAPER, replace(AUTO, probabilistic=False), replace(AUTO, spatial=False, certain=False), replace(PAPER, window="ball", variant="tail", slices=4), replace(AUTO, resolution=3, rungs=4, pair_strategy="bins"), replace(AUTO, rescale=True)):
        assert [(r.query_id, r.m, r.object_id, round(r.pr, 9)) for r in rank_winners(db, p, options).orderBy("query_id", "m").collect()] == want, options
    one = prefs.generate(spark, 1, 3, 3)
    got = [(r.m, r.object_id, round(r.pr, 9)) for r in rank_winners(db, one, replace(AUTO, index="tiles")).orderBy("m").collect()]
    assert got == [w[1:] for w in want if w[0] == 1]


def test_probabilities_sum_to_one_when_ids_break_ties(spark):
    regions = spark.createDataFrame([(i, [0.5, 0.5], 0.0 if i % 2 else 0.1) for i in range(6)], "object_id long, center array<double>, radius double")
    steps = [-0.5, 0.0, 0.5]
    db = views.Database(regions, 2, lambda r: r.withColumn("c", F.explode(F.array(*map(F.lit, steps)))).select("object_id", F.lit(1).alias("sample_no"), F.transform("center", lambda x: x + F.col("c") * F.col("radius")).alias("pos"), F.lit(1 / 3).alias("mass")))
    p = prefs.from_rows(spark, [(1, [1.0, 1.0], 6)])
    packed = evaluate.packed_scores(db.samples(), p)
    objects = packed.select("query_id", "object_id")
    pr = evaluate.refine(objects, baselines.all_pairs(objects), packed, 6, "id")
    assert all(abs(r.s - 1) < 1e-9 for r in pr.groupBy("m").agg(F.sum("pr").alias("s")).collect() + pr.groupBy("object_id").agg(F.sum("pr").alias("s")).collect())
    plain = evaluate.rank_probability(baselines.all_pairs(objects), packed, 6, "id")
    assert pr.join(plain.withColumnRenamed("pr", "x"), ["query_id", "object_id", "m"]).where("abs(pr - x) > 1e-9").count() == 0


def test_adversarial_databases(spark):
    p = prefs.from_rows(spark, [(1, [1.0, -0.5], 3), (2, [0.0, 1.0], 1)])
    one = spark.createDataFrame([(7, [0.2, 0.3], 0.0)], "object_id long, center array<double>, radius double")
    point = lambda r: r.select("object_id", F.lit(1).alias("sample_no"), F.col("center").alias("pos"), F.lit(1.0).alias("mass"))
    got = rank_winners(views.Database(one, 2, point), p, replace(AUTO, slices=1)).collect()
    assert sorted((r.query_id, r.m, r.object_id, r.pr) for r in got) == [(1, 1, 7, 1.0), (2, 1, 7, 1.0)]
    twins = spark.createDataFrame([(1, [0.5, 0.5], 0.0), (2, [0.5, 0.5], 0.0), (3, [0.1, 0.1], 0.0)], one.schema)
    got = rank_winners(views.Database(twins, 2, point), prefs.from_rows(spark, [(1, [1.0, 1.0], 3)]), replace(AUTO, slices=1, tie="id")).orderBy("m").collect()
    assert [(r.m, r.object_id) for r in got] == [(1, 1), (2, 2), (3, 3)]
    bad = spark.createDataFrame([(1, None, 0.1), (2, [0.1], 0.1), (3, [0.1, float("nan")], 0.1), (4, [0.1, 0.2], -1.0), (5, [0.1, 0.2], None), (6, [0.1, 0.2], 0.0)], one.schema)
    good, rejected = intervals.valid(bad, 2)
    assert [r.object_id for r in good.collect()] == [6] and rejected.count() == 5
    with pytest.raises(ValueError):
        views.Database(one, 2, None).samples()
    with pytest.raises(ValueError):
        PlanOptions(window="round")


def test_tiles_hold_their_regions_and_bounds_are_ordered(spark):
    regions = hashed_regions(spark.range(1500).select(F.col("id").alias("object_id")), 3)
    tiled, nodes = tiles.build(regions, 3, 40, 6)
    p = prefs.generate(spark, 5, 3, 4)
    box, ball = (tiles.upper(nodes, p, b).withColumnRenamed("ub", b) for b in ("box", "sphere"))
    assert box.join(ball, ["query_id", "level", "tile_id"]).where("box > sphere + 1e-12").count() == 0
    top = nodes.agg(F.max("level")).first()[0]
    assert top >= 2 and nodes.where(F.col("level") == top).count() == 1 and nodes.where(F.col("level") == top).first().n == 1500
    rows = intervals.intervals(tiled, p, 3, keep=("tile_id",)).join(box.where("level = 0"), ["query_id", "tile_id"])
    assert rows.where("s_hi > box + 1e-9").count() == 0


def test_best_first_search_equals_a_full_scan(spark):
    regions = hashed_regions(spark.range(1500).select(F.col("id").alias("object_id")), 3)
    tiled, nodes = tiles.build(regions, 3, 40, 6)
    tiled = tiled.persist()
    for q in (1, 2, 3):
        p = prefs.generate(spark, 1, 3, 4, first=q)
        rows = intervals.intervals(regions, p, 3)
        want = {r.object_id for r in spatial.candidates(rows, spatial.floor(rows, p)).collect()}
        support = {r.object_id for r in spatial.support(rows, spatial.candidates(rows, spatial.floor(rows, p))).collect()}
        for batch, growth in ((1, 1), (3, 2)):
            cands, pool, trace = traverse.best_first(tiled, nodes.where("level = 0"), p, 3, batch, growth)
            assert {r.object_id for r in cands.collect()} == want and {r.object_id for r in pool.collect()} == support
            assert trace.pages < nodes.where("level = 0").count() and trace.floors == sorted(trace.floors)
    p = prefs.generate(spark, 20, 3, 4)
    walk = {r.query_id: r for r in traverse.heap_kernel(tiled, nodes, p, 3).collect()}
    rows = intervals.intervals(regions, p, 3)
    found = spatial.candidates(rows, spatial.floor(rows, p)).groupBy("query_id").agg(F.sort_array(F.collect_list("object_id")).alias("ids"))
    assert all(walk[r.query_id].ids == r.ids for r in found.collect())
    literal = {r.query_id: r for r in traverse.heap_kernel(tiled, nodes, p, 3, literal_floor=True).collect()}
    assert sum(set(literal[q].ids) < set(walk[q].ids) for q in walk) > 15  # the single-object floor loses candidates


def test_certain_above_drops_only_losers(spark, small):
    db, p = views.supplier(spark, small), prefs.generate(spark, 2, 3, 2)
    rows = intervals.intervals(db.regions, p, 3)
    counts = spatial.certain_above(rows, rows, "bins")
    packed = evaluate.packed_scores(db.samples(), p, d=3)
    pr = evaluate.refine(rows, baselines.all_pairs(packed.select("query_id", "object_id")), packed, 2)
    assert pr.join(counts.where("c >= 2"), ["query_id", "object_id"]).where("pr > 1e-12").count() == 0


def test_preset_and_cost_examples(spark):
    row = prefs.nearest_preset(prefs.from_rows(spark, [(1, [0.23, 0.01, -0.96], 1)]), 10).first()
    assert [round(x, 9) for x in row.v] == [0.2, 0.1, -1.0]
    assert prefs.preset_grid(spark, 4, 3).count() == 64
    assert cost.linear_scan_seconds(30_000, 3) == pytest.approx(3.6)
    assert cost.page_capacity(3) == (51, 36)
    assert cost.speedup(30_000, 3, cost.retrieval_ms(80, 10)) == pytest.approx(20.0)
    assert prefs.parse("0.3*price + 0.7*age - 0.1*age", ["price", "age", "x"]) == [0.3, pytest.approx(0.6), 0.0]
    assert thresholds.centred(5) == [0.1, 0.3, 0.5, 0.7, 0.9]


def test_ladder_example_bounds(spark):
    """Rungs 0.1 to 0.9 with the windows on the rungs of 0.3 and 0.7."""
    rungs = [(5.0, 0.1), (4.0, 0.3), (3.0, 0.5), (2.0, 0.7), (1.0, 0.9)]
    table = spark.createDataFrame([(rungs, 2.0, 3.5)], "rungs array<struct<t:double,p:double>>, a double, b double")
    lo, hi = gbounds.from_rungs(F.col("rungs"), F.col("a"), F.col("b"))
    assert tuple(table.select(lo, hi).first()) == (0.3, 0.7)


def test_monte_carlo_and_quadrature_come_close(spark):
    regions = hashed_regions(spark.range(12).select(F.col("id").alias("object_id")), 3, rmax=0.4)
    db = views.Database(regions, 3, lambda r: views.sample_positions(r, 3, "U", 600))
    p = prefs.generate(spark, 1, 3, 3)
    rows = intervals.intervals(regions, p, 3)
    packed = evaluate.packed_scores(db.samples(), p, d=3)
    pairs = spatial.pairs(rows, rows)
    exact = evaluate.refine(rows, pairs, packed, 3)
    mc = evaluate.monte_carlo(packed, 3, 2000)
    assert mc.join(exact.withColumnRenamed("pr", "x"), ["query_id", "object_id", "m"]).where("abs(pr - x) > 5 * se + 0.003").count() == 0
    quad = evaluate.quadrature(rows, pairs, 3, 3, 100)
    assert quad.join(exact.withColumnRenamed("pr", "x"), ["query_id", "object_id", "m"]).where("abs(pr - x) > 0.05").count() == 0


def test_answers_do_not_change_with_scale_or_batch(spark, small):
    db = views.supplier(spark, small)
    w = [0.7, 0.2, 0.5]
    both = rank_winners(db, prefs.from_rows(spark, [(1, w, 3), (2, [3 * x for x in w], 3)]), replace(AUTO, probabilistic=False))
    got = [[(r.m, r.object_id, round(r.pr, 9)) for r in both.where(F.col("query_id") == q).orderBy("m").collect()] for q in (1, 2)]
    single = rank_winners(db, prefs.from_rows(spark, [(1, w, 2)]), AUTO).orderBy("m").collect()
    assert got[0] == got[1] and [(r.m, r.object_id, round(r.pr, 9)) for r in single] == got[0][:2]


def test_distinct_winners(spark, small):
    got = rank_winners(views.supplier(spark, small), prefs.generate(spark, 3, 3, 4), replace(AUTO, distinct=True, probabilistic=False))
    assert got.groupBy("query_id", "object_id").count().where("count > 1").count() == 0


def test_mass_prune_is_sound(spark):
    rng = np.random.default_rng(2)
    g = rng.random(30)
    most = rankprune.mass_prune(spark.createDataFrame([(1, 1, float(x)) for x in g], "query_id int, cand_id long, g_lo double"), 4).first().most
    assert rankdp.poly_of(g, 4).sum() <= most < 1


def test_plans(spark, small):
    p = prefs.generate(spark, 2, 3, 4)
    rows = intervals.intervals(views.orders(spark, small).regions, p, 3)
    text = lambda df: df._jdf.queryExecution().toString()
    assert "TakeOrderedAndProject" in text(spatial.floor_single(rows, 4))
    assert "WindowGroupLimit" in text(spatial.floor(rows, p))
    assert "CartesianProduct" not in text(spatial.candidates(rows, spatial.floor(rows, p)))
    assert "o_orderpriority" not in text(rows).split("ReadSchema")[-1]


def test_generators_follow_their_names(spark):
    assert len(SHAPES) == 8 == len(workloads.DATA_SETS)
    ids = spark.range(2000).select(F.col("id").alias("object_id"))
    means = {n: hashed_regions(ids, 2, n).agg(F.avg(F.col("center")[0]), F.avg("radius"), F.stddev("radius"), F.min("radius"), F.max("radius")).first() for n in ("lUrUpU", "lSrGpG")}
    assert abs(means["lUrUpU"][0] - 0.5) < 0.03 and means["lSrGpG"][0] < 0.25
    assert means["lSrGpG"][2] < means["lUrUpU"][2] and means["lSrGpG"][3] >= 0 and means["lSrGpG"][4] <= 0.03
    regions = hashed_regions(ids.limit(50), 3, rmax=0.3)
    for kind in "UG":
        far = views.sample_positions(regions, 3, kind, 40).join(regions, "object_id").select((F.aggregate(F.zip_with("pos", "center", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x) - F.col("radius") * F.col("radius")).alias("x"))
        assert far.where("x > 1e-7").count() == 0


def test_files_and_generator_source(spark, tmp_path):
    regions = hashed_regions(spark.range(20).select(F.col("id").alias("object_id")), 2)
    want = sorted(map(tuple, regions.collect()), key=lambda r: r[0])
    for kind in ("parquet", "orc", "json", "csv"):
        files.write_regions(regions, str(tmp_path / kind), kind)
        got = sorted(((r.object_id, r.center, r.radius) for r in files.read_regions(spark, str(tmp_path / kind), kind).collect()), key=lambda r: r[0])
        assert [(a, list(b), c) for a, b, c in want] == got
    files.register(spark)
    made = spark.read.format("uncertain_gen").option("rows", 50).option("dims", 4).load()
    assert made.count() == 50 and made.where("size(center) <> 4 or radius < 0").count() == 0
    (tmp_path / "prefs.csv").write_text("query_id,weights,k\n1,0.5;0.25,3\n")
    assert files.read_prefs(spark, str(tmp_path / "prefs.csv")).first().weights == [0.5, 0.25]


def test_wide_layout_round_trip(spark):
    regions = hashed_regions(spark.range(9).select(F.col("id").alias("object_id")), 3)
    assert intervals.to_array(intervals.to_wide(regions, 3), 3).exceptAll(regions).count() == 0


def test_batch_search_over_a_stored_index_equals_pruning_everything(spark, small):
    from uncertain_rank.operators import prefs as prefs_ops
    from uncertain_rank.plans import store

    db, p = views.orders(spark, small), prefs.generate(spark, 4, 3, 5)
    rows = intervals.intervals(db.regions, p, 3)
    want = spatial.candidates(rows, spatial.floor(rows, p))
    around = spatial.support(rows, want)
    stored = store.build(db, prefs_ops.nearest_preset(p), leaf_rows=20, fanout=6, samples=False)
    keys = lambda frame: {(r.query_id, r.object_id) for r in frame.collect()}
    for bound in ("box", "sphere"):
        cands, support, trace, _ = traverse.best_first_batch(stored.regions, stored.nodes, stored.top, p, 5, 3, bound)
        assert keys(cands) == keys(want) and keys(support) == keys(around)
        leaves = stored.nodes.where("level = 0").count()
        assert 0 < trace.opened.where("level = 0").count() < 4 * leaves / 2
    assert {r["level"]: r["n"] for r in stored.nodes.groupBy("level").agg(F.sum("n").alias("n")).collect()} == dict.fromkeys(range(stored.top + 1), 1500)


def test_stored_index_reads_only_the_parts_that_are_wanted(spark, small, monkeypatch):
    from uncertain_rank.plans import store

    monkeypatch.setattr(store, "PART_ROWS", 50)
    db, p = views.orders(spark, small), prefs.nearest_preset(prefs.generate(spark, 1, 3, 3))
    stored = store.build(db, p, leaf_rows=10, fanout=6, samples=False)
    _, support, _, _ = traverse.best_first_batch(stored.regions, stored.nodes, stored.top, p, 3, 3)
    parts = [r["part"] for r in support.select("part").distinct().collect()]
    plan = traverse._read(stored.regions, stored.nodes.where("level = 0").withColumn("query_id", F.lit(1)), parts, p, 3)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(part" in plan.replace("PartitionFilters: [part", "PartitionFilters: [isnotnull(part")
    assert len(parts) < len(stored.regions.inputFiles()) / 2


def test_stored_ladders_equal_those_made_by_the_query(spark, small):
    from uncertain_rank.plans import store

    db, p = views.supplier(spark, small), prefs.nearest_preset(prefs.generate(spark, 3, 3, 3))
    stored = store.build(db, p)
    told = {(r.preset_key, r.object_id): [(x.t, round(x.p, 9)) for x in r.rungs] for r in stored.ladders.collect()}
    made = {(r.preset_key, r.object_id): [(x.t, round(x.p, 9)) for x in r.rungs] for r in thresholds.build(db.samples(), p, thresholds.even(10), 3).collect()}
    assert told.keys() == made.keys() and all(np.allclose(told[k], made[k], atol=1e-9) for k in told)
    with pytest.raises(ValueError, match="not stored"):
        RankEngine(stored, prefs.generate(spark, 3, 3, 3, first=50)).bound()


def test_ball_tail_equals_the_integral(spark):
    x = np.linspace(-1, 1, 200_001)
    for d in range(1, 6):
        density = np.clip(1 - x * x, 0, None) ** ((d - 1) / 2)
        t = [-1.0, -0.7, -0.1, 0.0, 0.4, 0.95, 1.0]
        got = [r.p for r in spark.createDataFrame([(v,) for v in t], "t double").select(evaluate.ball_tail(F.col("t"), d).alias("p")).collect()]
        assert np.allclose(got, [np.trapezoid(np.where(x >= v, density, 0), x) / np.trapezoid(density, x) for v in t], atol=2e-5), d
