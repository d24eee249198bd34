"""One query per method, baseline, measure and experiment."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.functions import rankdp
from uncertain_rank.operators import baselines, cost, evaluate, gbounds, intervals, prefs, rankprune, spatial, thresholds, tiles, traverse
from uncertain_rank.operators.windows import window
from uncertain_rank.plans import store, workloads
from uncertain_rank.plans.engine import RankEngine, rank_winners
from uncertain_rank.plans.options import AUTO, PAPER, PLANS
from uncertain_rank.queries import oracle as o
from uncertain_rank.sources import views

K = 4  # ranks asked for over the suppliers
Q = 3  # preferences over the suppliers
NUDGE = 1e-10  # moves exact halves off the edge, so that engines round them alike
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def _add(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


def _rounded(frame: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return frame.withColumns({c: F.round(c, digits) for c in columns})


def _supplier(spark: SparkSession, sf_dir: str, k: int = K, options=AUTO) -> RankEngine:
    return RankEngine(views.supplier(spark, sf_dir), prefs.generate(spark, Q, 3, k), options)


def _orders(spark: SparkSession, sf_dir: str, count: int = 5, k: int = 6) -> tuple[views.Database, DataFrame, DataFrame]:
    db, p = views.orders(spark, sf_dir), prefs.generate(spark, count, 3, k)
    return db, p, intervals.intervals(db.regions, p, 3)


# --- spatial pruning ---------------------------------------------------------


def score_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_orders(spark, sf_dir)[2], "s_lo", "s_hi")


def box_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    db, p = views.supplier(spark, sf_dir), prefs.generate(spark, Q, 3, K)
    lo, hi = (F.transform("center", lambda c: c + s * F.col("radius")) for s in (-1, 1))
    rows = db.regions.select("object_id", lo.alias("lo"), hi.alias("hi")).join(F.broadcast(p), how="cross")
    a, b = intervals.box_interval(F.col("lo"), F.col("hi"), F.col("weights"))
    return _rounded(rows.select("query_id", "object_id", a.alias("s_lo"), b.alias("s_hi")), "s_lo", "s_hi")


def sample_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(intervals.sample_interval(views.supplier(spark, sf_dir).samples(), prefs.generate(spark, Q, 3, K)), "s_lo", "s_hi")


def floor_kth(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, p, rows = _orders(spark, sf_dir)
    return _rounded(spatial.floor(rows, p).select("query_id", "floor"), "floor")


def spatial_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, p, rows = _orders(spark, sf_dir)
    return spatial.candidates(rows, spatial.floor(rows, p)).select("query_id", "object_id")


def support_set(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, p, rows = _orders(spark, sf_dir)
    return spatial.support(rows, spatial.candidates(rows, spatial.floor(rows, p))).select("query_id", "object_id")


def support_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    cands, support, _ = _supplier(spark, sf_dir).prune()
    return spatial.pairs(cands, support, "bins").select("query_id", "cand_id", "other_id")


def certain_above(spark: SparkSession, sf_dir: str) -> DataFrame:
    cands, support, _ = _supplier(spark, sf_dir).prune()
    return spatial.certain_above(cands, support)


_SUP = f"WITH {o.SUPPLIERS}, {o.prefs(Q, K)}, {o.intervals()}, {o.FLOORS}"
_ORD = f"WITH {o.orders()}, {o.prefs(5)}, {o.intervals()}"
_add("score_intervals", score_intervals, f"{_ORD} SELECT query_id, object_id, round(s_lo, 6) AS s_lo, round(s_hi, 6) AS s_hi FROM ivs")
_ends = lambda f: "round(" + " + ".join(f"{f}(weights[{j}] * (center[{j}] - radius), weights[{j}] * (center[{j}] + radius))" for j in (1, 2, 3)) + ", 6)"
_add("box_intervals", box_intervals, f"WITH {o.SUPPLIERS}, {o.prefs(Q, K)} SELECT query_id, object_id, {_ends('least')} AS s_lo, {_ends('greatest')} AS s_hi FROM objs, prefs")
_add("sample_intervals", sample_intervals, f"WITH {o.SUPPLIERS}, {o.prefs(Q, K)}, {o.samples()}, {o.SCORES} SELECT query_id, object_id, round(min(s), 6) AS s_lo, round(max(s), 6) AS s_hi FROM scores GROUP BY ALL")
_add("floor_kth", floor_kth, f"{_ORD}, {o.FLOORS} SELECT query_id, round(floor, 6) AS floor FROM floors")
_add("spatial_candidates", spatial_candidates, f"{_ORD}, {o.FLOORS} SELECT query_id, object_id FROM cands")
_add("support_set", support_set, f"{_ORD}, {o.FLOORS} SELECT query_id, object_id FROM sup")
_add("support_pairs", support_pairs, f"{_SUP}, {o.PAIRS} SELECT query_id, cand_id, other_id FROM pairs")
_add("certain_above", certain_above, f"{_SUP}, {o.PAIRS} SELECT c.query_id, c.object_id, count(p.cand_id) FILTER (WHERE p.o_lo >= p.c_hi) AS c FROM cands c LEFT JOIN pairs p ON p.query_id = c.query_id AND p.cand_id = c.object_id GROUP BY ALL")

# --- index -------------------------------------------------------------------

BITS = 2


def _grid(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    db, p, _ = _orders(spark, sf_dir)
    tiled, nodes = tiles.build(db.regions, 3, fanout=8, layout="grid", bits=BITS)
    return tiled, nodes, p


def tile_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = _grid(spark, sf_dir)[1]
    side = lambda c, j: F.round(F.col(c)[j], 6).alias(f"{c}{j + 1}")
    return nodes.where("level <= 1").select("level", "tile_id", "n", *[side(c, j) for c in ("lo", "hi") for j in range(3)], F.round("radius", 6).alias("radius"))


def _tile_bounds(bound: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _, nodes, p = _grid(spark, sf_dir)
        return _rounded(tiles.upper(nodes.where("level = 0"), p, bound).select("query_id", "tile_id", "ub"), "ub")

    return run


def tile_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    tiled, nodes, p = _grid(spark, sf_dir)
    floors = spatial.floor(intervals.intervals(tiled, p, 3), p)
    return tiles.prune(tiles.upper(nodes.where("level = 0"), p), floors).select("query_id", "tile_id", "kept")


def best_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates of one query by best-first search; must equal spatial pruning of everything."""
    db, p = views.orders(spark, sf_dir), prefs.generate(spark, 1, 3, 6)
    tiled, nodes = tiles.build(db.regions, 3, leaf_rows=200)
    cands, support, _ = traverse.best_first(tiled, nodes.where("level = 0"), p, 3)
    return cands.select("object_id", F.lit("candidate").alias("role")).unionByName(support.join(cands, "object_id", "left_anti").select("object_id", F.lit("support").alias("role")))


def best_first_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates and support of several queries over a stored index; must equal spatial pruning of everything."""
    db, p, _ = _orders(spark, sf_dir)
    stored = store.build(db, prefs.nearest_preset(p), leaf_rows=200, samples=False)
    cands, support, _, _ = traverse.best_first_batch(stored.regions, stored.nodes, stored.top, p, 6, 3)
    named = lambda frame, role: frame.select("query_id", "object_id", F.lit(role).alias("role"))
    return named(cands, "candidate").unionByName(named(support.join(cands, ["query_id", "object_id"], "left_anti"), "support"))


def rank_winners_stored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The winners from an index and ladders that were written first."""
    db, p = views.supplier(spark, sf_dir), prefs.generate(spark, Q, 3, K)
    return _rounded(rank_winners(RankEngine.index(db, p), p), "pr")


def index_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.pages(spark, sf_dir, workloads.Setting(), "lUrUpU", 10)


_cell = lambda j: f"greatest(0, least({(1 << BITS) - 1}, floor(center[{j}] / 1.0::DOUBLE * {float(1 << BITS)!r}::DOUBLE)))::BIGINT"
_code = " + ".join(f"((({_cell(j)}) >> {b}) & 1) * {1 << (b * 3 + 3 - j)}" for b in range(BITS) for j in (1, 2, 3))
_LEAF = (
    f"tiled AS (SELECT *, {_code} AS tile_id FROM objs), leaf AS (SELECT 0 AS level, tile_id, count(*) AS n, "
    + ", ".join(f"min(center[{j}] - radius) AS lo{j}, max(center[{j}] + radius) AS hi{j}" for j in (1, 2, 3))
    + " FROM tiled GROUP BY tile_id)"
)
_UP = "up AS (SELECT 1 AS level, tile_id // 8 AS tile_id, sum(n)::BIGINT AS n, " + ", ".join(f"min(lo{j}) AS lo{j}, max(hi{j}) AS hi{j}" for j in (1, 2, 3)) + " FROM leaf GROUP BY tile_id // 8)"
_half = "sqrt(" + " + ".join(f"((hi{j} - lo{j}) / 2) * ((hi{j} - lo{j}) / 2)" for j in (1, 2, 3)) + ")"
_sides = ", ".join(f"round({c}{j}, 6) AS {c}{j}" for c in ("lo", "hi") for j in (1, 2, 3))
_ball_ub = " + ".join(f"weights[{j}] * (lo{j} + hi{j}) / 2" for j in (1, 2, 3)) + f" + {_half} * {o.norm('weights')}"
_box_ub = " + ".join(f"greatest(weights[{j}] * lo{j}, weights[{j}] * hi{j})" for j in (1, 2, 3))
_add("tile_boxes", tile_boxes, f"{_ORD}, {_LEAF}, {_UP} SELECT level, tile_id, n, {_sides}, round({_half}, 6) AS radius FROM (SELECT * FROM leaf UNION ALL BY NAME SELECT * FROM up)")
_add("tile_bounds_sphere", _tile_bounds("sphere"), f"{_ORD}, {_LEAF} SELECT query_id, tile_id, round({_ball_ub}, 6) AS ub FROM leaf, prefs")
_add("tile_bounds_box", _tile_bounds("box"), f"{_ORD}, {_LEAF} SELECT query_id, tile_id, round({_box_ub}, 6) AS ub FROM leaf, prefs")
_add("tile_prune", tile_prune, f"{_ORD}, {o.FLOORS}, {_LEAF} SELECT query_id, tile_id, {_box_ub} > floor AS kept FROM leaf, prefs JOIN floors USING (query_id)")
_one = f"WITH {o.orders()}, {o.prefs(1)}, {o.intervals()}, {o.FLOORS}"
_add("best_first", best_first, f"{_one} SELECT object_id, CASE WHEN object_id IN (SELECT object_id FROM cands) THEN 'candidate' ELSE 'support' END AS role FROM sup")
_add("best_first_batch", best_first_batch, f"{_ORD}, {o.FLOORS} SELECT s.query_id, s.object_id, CASE WHEN c.object_id IS NULL THEN 'support' ELSE 'candidate' END AS role FROM sup s LEFT JOIN cands c USING (query_id, object_id)")
_add("index_pages", index_pages)

# --- probabilistic pruning -----------------------------------------------------


def preset_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefs.nearest_preset(views.customer_preferences(spark, sf_dir)).select("query_id", *[F.round(F.col("v")[j], 6).alias(f"v{j + 1}") for j in range(3)])


def preset_by_angle(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefs.nearest_by_angle(views.customer_preferences(spark, sf_dir), prefs.preset_grid(spark, 5, 3), 3).select("query_id", "preset_id", F.round("cosine", 6).alias("cosine"))


def preset_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The grid, with how many customers' preferences each vector stands for."""
    return prefs.grid_uses(views.customer_preferences(spark, sf_dir), 5, 3).select("preset_id", *[F.round(F.col("v")[j], 6).alias(f"v{j + 1}") for j in range(3)], "uses")


def preset_budget(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefs.select_presets(views.customer_preferences(spark, sf_dir, 2), 5, 8).select(*[F.round(F.col("v")[j], 6).alias(f"v{j + 1}") for j in range(2)], "uses")


def ladder_even(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = prefs.nearest_preset(prefs.generate(spark, Q, 3, K))
    ladder = thresholds.build(views.supplier(spark, sf_dir).samples(), p, thresholds.even(10), 3)
    rows = ladder.join(F.broadcast(p.select("query_id", "preset_key")), "preset_key").select("query_id", "object_id", F.posexplode("rungs").alias("i", "r"))
    return rows.select("query_id", "object_id", (F.col("i") + 1).alias("rung"), F.round("r.t", 6).alias("t"), F.round("r.p", 6).alias("p"))


def _windows(mode: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        engine = _supplier(spark, sf_dir)
        cands, support, _ = engine.prune()
        others = engine.db.regions.withColumnRenamed("object_id", "other_id")
        rows = spatial.pairs(cands, support).join(others, "other_id").join(F.broadcast(engine.prefs), "query_id")
        lo, hi = window(F.col("center"), F.col("radius"), F.col("weights"), F.col("v"), F.col("c_lo"), F.col("c_hi"), mode)
        return rows.where("o_hi >= c_lo and o_lo <= c_hi").select("query_id", "cand_id", "other_id", F.round(lo, 6).alias("fv_minus"), F.round(hi, 6).alias("fv_plus"))

    return run


def _bounded(spark: SparkSession, sf_dir: str, mode: str = "ball") -> tuple[RankEngine, DataFrame, DataFrame]:
    engine = _supplier(spark, sf_dir)
    cands, support, _ = engine.prune()
    ladder = thresholds.build(engine.db.samples(support), engine.prefs, thresholds.even(10), 3)
    return engine, cands, gbounds.bounds(spatial.pairs(cands, support), engine.db.regions, ladder, engine.prefs, mode)


def g_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_bounded(spark, sf_dir)[2].select("query_id", "cand_id", "other_id", "g_lo", "g_hi"), "g_lo", "g_hi")


def _rank_bounds(variant: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _, cands, g = _bounded(spark, sf_dir)
        return _rounded(rankprune.rank_bounds(cands, g, K, variant), "pr_lo", "pr_hi")

    return run


def prob_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, cands, g = _bounded(spark, sf_dir)
    return rankprune.prune(rankprune.rank_bounds(cands, g, K, "endpoint")).select("query_id", "object_id", "m")


def pair_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, cands, g = _bounded(spark, sf_dir)
    return cost.pair_count(rankprune.prune(rankprune.rank_bounds(cands, g, K, "endpoint")))


def mass_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(rankprune.mass_prune(_bounded(spark, sf_dir)[2], K), "mu", "most")


_step = "CASE WHEN x = 0 THEN 0.0::DOUBLE ELSE sign(x) * greatest(floor(abs(x) * {l} + 0.5), 1) / {l}.0::DOUBLE END"
_vs = lambda n: ", ".join(f"round(v[{j}], 6) AS v{j}" for j in range(1, n + 1))
_add("preset_choice", preset_choice, f"WITH {o.customer_prefs()}, c AS (SELECT query_id, list_transform(weights, lambda x: {_step.format(l=10)}) AS v FROM prefs) SELECT query_id, {_vs(3)} FROM c")
_GRID5 = "grid AS (SELECT i AS preset_id, [(i // 25 % 5 + 1) / 5.0::DOUBLE, (i // 5 % 5 + 1) / 5.0::DOUBLE, (i % 5 + 1) / 5.0::DOUBLE] AS v FROM range(125) t(i))"
_add(
    "preset_grid", preset_grid,
    f"WITH {o.customer_prefs()}, {_GRID5}, c AS (SELECT list_transform(weights, lambda x: {_step.format(l=5)}) AS v FROM prefs), n AS (SELECT v, count(*) AS uses FROM c GROUP BY v) "
    f"SELECT preset_id, {_vs(3)}, coalesce(uses, 0) AS uses FROM grid LEFT JOIN n USING (v)",
)
_add(
    "preset_by_angle", preset_by_angle,
    f"WITH {o.customer_prefs()}, {_GRID5}, c AS (SELECT query_id, preset_id, round({o.dot('weights', 'v')} / ({o.norm('weights')} * {o.norm('v')}), 12) AS cosine FROM prefs, grid), "
    "r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY cosine DESC, preset_id) AS place FROM c) SELECT query_id, preset_id, round(cosine, 6) AS cosine FROM r WHERE place = 1",
)
_add(
    "preset_budget", preset_budget,
    f"WITH {o.customer_prefs(2)}, c AS (SELECT list_transform(weights, lambda x: {_step.format(l=5)}) AS v FROM prefs), n AS (SELECT v, count(*) AS uses FROM c GROUP BY v) "
    f"SELECT {_vs(2)}, uses FROM n ORDER BY uses DESC, v[1], v[2] LIMIT 8",
)
_LAD = f"{_SUP}, {o.samples()}, {o.ladder()}"
_add("ladder_even", ladder_even, f"{_LAD} SELECT query_id, object_id, round(beta * 10)::INTEGER AS rung, round(t, 6) AS t, round(p, 6) AS p FROM rungs")
for _mode in ("box", "box_tight", "ball"):
    _add(f"window_{_mode}", _windows(_mode), f"{_LAD}, {o.PAIRS}, {o.windows(_mode)} SELECT query_id, cand_id, other_id, round(fv_minus, 6) AS fv_minus, round(fv_plus, 6) AS fv_plus FROM win WHERE o_hi >= c_lo AND o_lo <= c_hi")
_G = f"{_LAD}, {o.PAIRS}, {o.windows('ball')}, {o.GBOUNDS}"
_add("g_bounds", g_bounds, f"{_G} SELECT query_id, cand_id, other_id, round(g_lo, 6) AS g_lo, round(g_hi, 6) AS g_hi FROM g")
_LISTS = "list([g_lo, g_hi] ORDER BY other_id)"
_flat = lambda v: f"pb AS (SELECT query_id, cand_id AS object_id, {o.bound_fold(_LISTS, K, v)} AS b FROM g GROUP BY ALL), rb AS (SELECT query_id, object_id, m::INTEGER AS m, b[m] AS pr_lo, b[m + {K}] AS pr_hi FROM pb, range(1, {K + 1}) t(m))"
for _v in ("independent", "endpoint"):
    _add(f"rank_bounds_{_v}", _rank_bounds(_v), f"{_G}, {_flat(_v)} SELECT query_id, object_id, m, round(pr_lo, 6) AS pr_lo, round(pr_hi, 6) AS pr_hi FROM rb")
_cum = lambda a, n: f"coalesce(list_sum({a}[1:{n}]), 0.0::DOUBLE)"
_add(
    "rank_bounds_tail", _rank_bounds("tail"),
    f"{_G}, pt AS (SELECT query_id, cand_id AS object_id, {o.fold('list([g_hi] ORDER BY other_id)', K)} AS many, {o.fold('list([g_lo] ORDER BY other_id)', K)} AS few FROM g GROUP BY ALL) "
    f"SELECT query_id, object_id, m::INTEGER AS m, round(greatest(0.0::DOUBLE, {_cum('many', 'm')} - {_cum('few', 'm - 1')}), 6) + 0.0::DOUBLE AS pr_lo, round(least(1.0::DOUBLE, {_cum('few', 'm')} - {_cum('many', 'm - 1')}), 6) + 0.0::DOUBLE AS pr_hi FROM pt, range(1, {K + 1}) t(m)",
)
_three = f"pi AS (SELECT query_id, cand_id AS object_id, {o.bound_fold(_LISTS, K, 'independent')} AS i, {o.bound_fold(_LISTS, K, 'endpoint')} AS e, {o.fold('list([g_hi] ORDER BY other_id)', K)} AS many, {o.fold('list([g_lo] ORDER BY other_id)', K)} AS few FROM g GROUP BY ALL)"
_add(
    "rank_bounds_best", _rank_bounds("best"),
    f"{_G}, {_three} SELECT query_id, object_id, m::INTEGER AS m, round(greatest(i[m], e[m], 0.0::DOUBLE, {_cum('many', 'm')} - {_cum('few', 'm - 1')}), 6) + 0.0::DOUBLE AS pr_lo, round(least(i[m + {K}], e[m + {K}], 1.0::DOUBLE, {_cum('few', 'm')} - {_cum('many', 'm - 1')}), 6) + 0.0::DOUBLE AS pr_hi FROM pi, range(1, {K + 1}) t(m)",
)
_PR = f"{_G}, {_flat('endpoint')}, kept AS (SELECT *, max(pr_lo) OVER (PARTITION BY query_id, m) AS best FROM rb), left_ AS (SELECT * FROM kept WHERE pr_hi >= best - 1e-12 AND pr_hi > 0)"
_add("prob_candidates", prob_candidates, f"{_PR} SELECT query_id, object_id, m FROM left_")
_add("pair_count", pair_count, f"{_PR} SELECT query_id, count(*) AS pairs, count(DISTINCT object_id) AS objects FROM left_ GROUP BY query_id")
_add("mass_prune", mass_prune, f"{_G}, s AS (SELECT query_id, cand_id, sum(g_lo) AS mu FROM g GROUP BY ALL) SELECT query_id, cand_id, round(mu, 6) AS mu, round(CASE WHEN mu > {K - 1} THEN least(exp({K - 1} - mu) * pow(mu / {K - 1}, {K - 1}), 1.0::DOUBLE) ELSE 1.0::DOUBLE END, 6) AS most FROM s")

# --- evaluation and baselines --------------------------------------------------


def count_poly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count probabilities of each order's line discounts taken as above-probabilities."""
    rows = views.table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.col("l_discount") * 10)).alias("g"))
    return rows.select("l_orderkey", F.posexplode(rankdp.count_poly(F.col("g"), 3)).alias("j", "p")).select("l_orderkey", "j", F.round("p", 6).alias("p"))


def count_poly_fourier(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = views.table(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_discount") * 10).alias("g"))
    most = rows.groupBy("l_orderkey").count().agg(F.max("count")).first()[0] or 0
    return rankdp.fourier(rows, ["l_orderkey"], "g", 3, 2 * (most // 2) + 3).select("l_orderkey", F.posexplode("pr").alias("j", "p")).select("l_orderkey", "j", F.round(F.abs("p") + NUDGE, 6).alias("p"))


def count_poly_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = views.table(spark, sf_dir, "lineitem").withColumn("g", F.col("l_discount") / 10)
    return rankdp.merged_poly(rows.select("l_returnflag", "l_orderkey", "l_partkey", "l_extendedprice", "g"), ["l_returnflag"], "g", 3).select("l_returnflag", F.posexplode("pr").alias("j", "p")).select("l_returnflag", "j", F.round("p", 6).alias("p"))


def rank_probability(spark: SparkSession, sf_dir: str) -> DataFrame:
    db, p = views.supplier(spark, sf_dir), prefs.generate(spark, Q, 3, K)
    return _rounded(evaluate.scan(evaluate.scores(db.samples(), p, d=db.d), K), "pr")


def top1_probability(spark: SparkSession, sf_dir: str) -> DataFrame:
    cands, support, _ = _supplier(spark, sf_dir, 1).prune()
    p = prefs.generate(spark, Q, 3, 1)
    packed = evaluate.packed_scores(views.supplier(spark, sf_dir).samples(support), p, support, 3)
    pr = evaluate.top1_probability(spatial.pairs(cands, support), packed)
    return _rounded(pr.withColumn("pr", F.col("pr") + NUDGE), "pr").where("pr > 0")


def rank_winners_auto(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=AUTO).rank_winners(), "pr")


def rank_winners_paper(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=PAPER).rank_winners(), "pr")


def spatial_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=PLANS["spatial"]).rank_winners(), "pr")


def linear_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(rank_winners(views.supplier(spark, sf_dir), prefs.generate(spark, Q, 3, K), "linear"), "pr")


def rank_winners_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=replace(AUTO, probabilistic=False, distinct=True)).rank_winners(), "pr")


def rank_winners_tie_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=replace(AUTO, tie="id", probabilistic=False)).rank_winners(), "pr")


def quadrature_winners(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_supplier(spark, sf_dir, options=replace(AUTO, method="quadrature", probabilistic=False)).rank_winners(), "pr")


def monte_carlo(spark: SparkSession, sf_dir: str) -> DataFrame:
    db = views.supplier(spark, sf_dir)
    return _rounded(evaluate.monte_carlo(evaluate.packed_scores(db.samples(), prefs.generate(spark, Q, 3, K), d=3), K), "pr", "se")


def worlds_enum(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(baselines.enumerate_worlds(views.nation6(spark, sf_dir).samples(), prefs.generate(spark, 2, 2, 3), 3), "pr")


def certain_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    db, p, _ = _orders(spark, sf_dir)
    return _rounded(baselines.certain_topk(db.regions, p, 3), "score")


def point_winners(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Radius 0: the winners are the ranked query on exact points, each with probability 1."""
    return RankEngine(views.points(spark, sf_dir), prefs.generate(spark, 5, 3, 6), replace(AUTO, slices=1)).rank_winners()


def part_winners(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Real samples: line items move each part."""
    return _rounded(rank_winners(views.part(spark, sf_dir), prefs.generate(spark, Q, 3, K)), "pr")


_ALL = f"WITH {o.SUPPLIERS}, {o.prefs(Q, K)}, {o.samples()}, {o.SCORES}, {o.above_all(K)}"
_add("count_poly", count_poly, f"WITH p AS (SELECT l_orderkey, {o.fold('list([l_discount * 10] ORDER BY l_discount)', 3)} AS p FROM lineitem GROUP BY l_orderkey) SELECT l_orderkey, (j - 1)::INTEGER AS j, round(p[j], 6) AS p FROM p, range(1, 4) t(j)")
_add("count_poly_fourier", count_poly_fourier, f"WITH p AS (SELECT l_orderkey, {o.fold('list([l_discount * 10] ORDER BY l_discount)', 3)} AS p FROM lineitem GROUP BY l_orderkey) SELECT l_orderkey, (j - 1)::INTEGER AS j, round(abs(p[j]) + 1e-10, 6) AS p FROM p, range(1, 4) t(j)")
_add("count_poly_merged", count_poly_merged, f"WITH p AS (SELECT l_returnflag, {o.fold('list([l_discount / 10])', 3)} AS p FROM lineitem GROUP BY l_returnflag) SELECT l_returnflag, (j - 1)::INTEGER AS j, round(p[j], 6) AS p FROM p, range(1, 4) t(j)")
_add("rank_probability", rank_probability, f"{_ALL} SELECT query_id, object_id, m, round(pr, 6) AS pr FROM probs")
_ALL1 = f"WITH {o.SUPPLIERS}, {o.prefs(Q, 1)}, {o.samples()}, {o.SCORES}, {o.above_all(1)}"
_add("top1_probability", top1_probability, f"{_ALL1} SELECT query_id, object_id, round(pr + 1e-10, 6) AS pr FROM probs WHERE round(pr + 1e-10, 6) > 0")
for _name, _f in (("rank_winners", rank_winners_auto), ("rank_winners_paper", rank_winners_paper), ("spatial_only", spatial_only), ("linear_scan", linear_scan), ("rank_winners_tie_id", rank_winners_tie_id), ("rank_winners_stored", rank_winners_stored)):
    _add(_name, _f, f"{_ALL}, {o.WINNERS}")
_add("rank_winners_distinct", rank_winners_distinct, f"{_ALL}, {o.distinct_winners(K)}")
_g3 = "CASE WHEN o_hi <= o_lo THEN CASE WHEN o_lo >= s THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END ELSE " + o.ball_tail("((s - (o_lo + o_hi) / 2) / greatest((o_hi - o_lo) / 2, 1e-300::DOUBLE))") + " END"
_add(
    "quadrature_winners", quadrature_winners,
    f"{_SUP}, {o.PAIRS}, steps AS (SELECT query_id, object_id AS cand_id, i, {o.ball_tail('(-1.0::DOUBLE + 2.0::DOUBLE * i / 200)')} - {o.ball_tail('(-1.0::DOUBLE + 2.0::DOUBLE * (i + 1) / 200)')} AS mass, s_lo + (s_hi - s_lo) * (i + 0.5::DOUBLE) / 200 AS s FROM cands, range(200) t(i)), "
    f"gq AS (SELECT query_id, cand_id, i, mass, other_id, {_g3} AS g FROM steps JOIN pairs USING (query_id, cand_id)), pq AS (SELECT query_id, cand_id AS object_id, mass, {o.fold('list([g] ORDER BY other_id)', K)} AS p FROM gq GROUP BY query_id, cand_id, i, mass), "
    f"probs AS (SELECT query_id, object_id, m::INTEGER AS m, sum(mass * p[m]) AS pr FROM pq, range(1, {K + 1}) t(m) GROUP BY ALL), {o.WINNERS}",
)
_add(
    "monte_carlo", monte_carlo,
    f"WITH {o.SUPPLIERS}, {o.prefs(Q, K)}, {o.samples()}, {o.SCORES}, packed AS MATERIALIZED (SELECT query_id, object_id, list(s ORDER BY s DESC) AS l FROM scores GROUP BY ALL), "
    f"tossed AS (SELECT query_id, object_id, world, l[floor({o.h('(object_id::VARCHAR || chr(47) || world::VARCHAR)', 5)} * len(l))::BIGINT + 1] AS s FROM packed, range(1, 2001) t(world)), "
    "ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id, world ORDER BY s DESC, object_id)::INTEGER AS m FROM tossed), won AS (SELECT query_id, object_id, m, count(*) / 2000.0::DOUBLE AS p FROM ranked "
    f"WHERE m <= {K} GROUP BY ALL) SELECT query_id, object_id, m, round(p, 6) AS pr, round(sqrt(p * (1 - p) / 2000.0::DOUBLE), 6) AS se FROM won",
)


def _points_sql(points: str, centers: str, shrink: float, d: int, count: int, k: int) -> str:
    return f"WITH {o.from_points(points, centers, shrink, d)}, {o.prefs(count, k, d)}, {o.intervals(d)}, {o.FLOORS}, {o.above_support(k, d)}, {o.WINNERS}"


_PART = ("SELECT l_partkey::BIGINT AS object_id, [l_quantity / 50.0::DOUBLE, l_extendedprice / 100000.0::DOUBLE, l_discount / 0.1::DOUBLE] AS x FROM lineitem", f"SELECT p_partkey::BIGINT AS object_id, [round((p_size - 1) / 49.0::DOUBLE, 9), round((p_retailprice - 900.0::DOUBLE) / 100.0::DOUBLE, 9), round({o.h('p_partkey::VARCHAR', 3)}, 9)] AS center FROM part")
_add("part_winners", part_winners, _points_sql(*_PART, 0.03, 3, Q, K))
_join6 = " ".join(f"JOIN s s{i} ON s{i}.query_id = s0.query_id AND s{i}.object_id = {i}" for i in range(1, 6))
_list6 = ", ".join(f"s{i}.s" for i in range(6))
_add(
    "worlds_enum", worlds_enum,
    f"WITH {o.NATIONS}, {o.prefs(2, 3, 2)}, {o.samples(4, 2)}, s AS (SELECT query_id, object_id, {o.dot('pos', 'weights', 2)} AS s FROM samples, prefs), "
    f"w AS (SELECT s0.query_id, [{_list6}] AS l FROM s s0 {_join6} WHERE s0.object_id = 0), r AS (SELECT query_id, i AS object_id, len(list_filter(l, lambda y: y >= l[i + 1])) AS m FROM w, range(6) t(i)) "
    "SELECT query_id, object_id, m::INTEGER AS m, round(count(*) / 4096.0::DOUBLE, 6) AS pr FROM r WHERE m <= 3 GROUP BY ALL",
)
_top = f"{_ORD}, t AS (SELECT query_id, object_id, {o.dot('center', 'weights')} AS score, row_number() OVER (PARTITION BY query_id ORDER BY {o.dot('center', 'weights')} DESC, object_id)::INTEGER AS m FROM objs, prefs)"
_add("certain_topk", certain_topk, f"{_top} SELECT query_id, m, object_id, round(score, 6) AS score FROM t WHERE m <= 6")
_add("point_winners", point_winners, f"{_top} SELECT query_id, m, object_id, 1.0::DOUBLE AS pr FROM t WHERE m <= 6")

# --- experiments -----------------------------------------------------------------

#: The published experiments: default setting (N = 30,000, or all orders where there are fewer) and queries averaged over.
PUBLISHED = workloads.Setting()
COUNT = 100


def _spatial_sweep(sweep: str, name: str):
    return lambda spark, sf_dir: workloads.spatial_counts(spark, sf_dir, sweep, name, COUNT, PUBLISHED)


def _refine_sweep(sweep: str, name: str):
    return lambda spark, sf_dir: workloads.refine_counts(spark, sf_dir, sweep, name, COUNT, PAPER, PUBLISHED)


def _sweep_sql(sweep: str, location: str) -> str | None:
    parts = []
    for value in workloads.SWEEPS[sweep][1]:
        s = workloads.setting_of(sweep, value, PUBLISHED)
        parts.append(
            f"(WITH {o.orders(s.rmax, s.d, s.n, location)}, {o.prefs(COUNT, s.k, s.d, 1, s.weights)}, {o.intervals(s.d)}, {o.FLOORS}, a AS (SELECT query_id, count(*) AS n FROM cands GROUP BY 1), b AS (SELECT query_id, count(*) AS n FROM sup GROUP BY 1) "
            f"SELECT '{value}' AS setting, round(avg(a.n), 6) AS candidates, round(avg(b.n), 6) AS support FROM a JOIN b USING (query_id))"
        )
    return " UNION ALL ".join(parts)


for _sweep in ("w1_radius", "w2_k", "w3_dim", "w4_size", "w7_weights"):
    for _location in "US":
        _add(f"{_sweep}_l{_location}rUpU", _spatial_sweep(_sweep, f"l{_location}rUpU"), _sweep_sql(_sweep, _location))
for _sweep in ("w1_radius", "w2_k", "w3_dim", "w4_size", "w5_resolution", "w6_rungs", "w7_weights", "w9_signed"):
    _add(f"{_sweep}_refine", _refine_sweep(_sweep, "lUrUpU"))


def data_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The eight data sets at the default setting: pairs and objects left to refine."""
    out = None
    for name in workloads.DATA_SETS:
        row = workloads.refine_counts(spark, sf_dir, "w2_k", name, COUNT, PAPER, PUBLISHED, (6,)).withColumn("setting", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs left by each window and bound, with and without slices."""
    return workloads.ablation(spark, sf_dir, "lUrUpU", COUNT, PUBLISHED)


_add("w_data_sets", data_sets)
_add(
    "w8_scan_cost", lambda spark, sf_dir: _rounded(workloads.scan_costs(spark, sf_dir), "seconds"),
    "WITH t AS (SELECT * FROM (VALUES (10000, 3), (20000, 3), (30000, 3), (40000, 3), (50000, 3), (100000, 3), (30000, 2), (30000, 4), (30000, 5)) t(setting, d)), "
    "c AS (SELECT setting, d, count(o_orderkey) AS n FROM t LEFT JOIN orders ON o_orderkey < setting GROUP BY ALL) SELECT setting, d, n, round(0.01::DOUBLE * n * d * 4 / 1000, 6) AS seconds FROM c",
)
_add("w10_ablation", ablation)
_CUSTOMER = (
    "SELECT o_custkey::BIGINT AS object_id, [o_totalprice / 500000.0::DOUBLE, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) / 2404.0::DOUBLE, 0.5::DOUBLE] AS x FROM orders",
    f"SELECT c_custkey::BIGINT AS object_id, [round((c_acctbal + 1000.0::DOUBLE) / 11000.0::DOUBLE, 9), round({o.h('c_custkey::VARCHAR', 3)}, 9), round({o.h('c_custkey::VARCHAR', 4)}, 9)] AS center FROM customer",
)
_rounded_means = lambda d: f"SELECT object_id, [{', '.join(f'round(avg(x[{j}]), 9)' for j in range(1, d + 1))}] AS center FROM points GROUP BY object_id"
_USER = ("SELECT user_id::BIGINT AS object_id, [ln(1 + value) / ln(491.0::DOUBLE), hour(ts) / 24.0::DOUBLE] AS x FROM events", _rounded_means(2))
_LABEL = ("SELECT label::BIGINT AS object_id, list_transform(embedding[1:4], lambda v: (v::DOUBLE + 1) / 2) AS x FROM embeddings", _rounded_means(4))
for _name, _view, _from, _shrink, _d in (("customer", views.customer, _CUSTOMER, 0.05, 3), ("user", views.user, _USER, 0.2, 2), ("label", views.label, _LABEL, 0.2, 4)):
    _add(f"w11_{_name}", lambda spark, sf_dir, view=_view: _rounded(rank_winners(db := view(spark, sf_dir), prefs.generate(spark, 2, db.d, 3)), "pr"), _points_sql(*_from, _shrink, _d, 2, 3))
_add("w11_vectors", lambda spark, sf_dir: _rounded(rank_winners(db := views.vectors(spark, sf_dir), prefs.generate(spark, 2, db.d, 3)), "pr"))
