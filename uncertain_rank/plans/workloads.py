"""The published experiments: one parameter varied, the rest at their defaults."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.operators import cost, prefs as prefs_ops, tiles, traverse
from uncertain_rank.plans import store
from uncertain_rank.plans.engine import RankEngine
from uncertain_rank.plans.options import PAPER, PlanOptions
from uncertain_rank.plans.store import RankStore
from uncertain_rank.sources import views
from uncertain_rank.sources.generators import SHAPES


@dataclass(frozen=True)
class Setting:
    rmax: float = 0.03
    k: int = 6
    d: int = 3
    n: int = 30_000
    resolution: int = 10
    rungs: int = 10
    weights: str = "uniform"
    signed: bool = False


#: The published parameter settings; the default is Setting().
SWEEPS: dict[str, tuple[str, tuple]] = {
    "w1_radius": ("rmax", (0.01, 0.02, 0.03, 0.04, 0.05)),
    "w2_k": ("k", (2, 4, 6, 8, 10, 20)),
    "w3_dim": ("d", (2, 3, 4, 5)),
    "w4_size": ("n", (10_000, 20_000, 30_000, 40_000, 50_000, 100_000)),
    "w5_resolution": ("resolution", (5, 8, 10, 20, 40)),
    "w6_rungs": ("rungs", (5, 8, 10, 15, 20)),
    "w7_weights": ("weights", ("uniform", "gaussian", "skew")),
    "w9_signed": ("signed", (False, True)),
}


def setting_of(sweep: str, value: object, base: Setting | None = None) -> Setting:
    return replace(base or Setting(), **{SWEEPS[sweep][0]: value})


def database(spark: SparkSession, sf_dir: str, s: Setting, name: str) -> views.Database:
    return views.orders(spark, sf_dir, name, s.d, 0.0, s.rmax, s.n)


def preferences(spark: SparkSession, s: Setting, count: int) -> DataFrame:
    return prefs_ops.generate(spark, count, s.d, s.k, s.weights, s.signed)


def engine(spark: SparkSession, sf_dir: str, s: Setting, name: str, queries: int, options: PlanOptions = PAPER) -> RankEngine:
    return RankEngine(database(spark, sf_dir, s, name), preferences(spark, s, queries), replace(options, resolution=s.resolution, rungs=s.rungs))


def spatial_counts(spark: SparkSession, sf_dir: str, sweep: str, name: str = "lUrUpU", queries: int = 10, base: Setting | None = None) -> DataFrame:
    """setting, candidates, support: means over queries, before probabilistic pruning."""
    out = None
    for value in SWEEPS[sweep][1]:
        cands, support, _ = engine(spark, sf_dir, setting_of(sweep, value, base), name, queries).prune()
        a = cands.groupBy("query_id").agg(F.count(F.lit(1)).alias("candidates"))
        b = support.groupBy("query_id").agg(F.count(F.lit(1)).alias("support"))
        row = a.join(b, "query_id").agg(F.round(F.avg("candidates"), 6).alias("candidates"), F.round(F.avg("support"), 6).alias("support")).select(F.lit(str(value)).alias("setting"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def refine_counts(spark: SparkSession, sf_dir: str, sweep: str, name: str = "lUrUpU", queries: int = 10, options: PlanOptions = PAPER, base: Setting | None = None, values: tuple | None = None) -> DataFrame:
    """setting, pairs, objects: means over queries of what is left to refine (objects summed over ranks)."""
    out, first = None, None
    for value in values or SWEEPS[sweep][1]:
        run = engine(spark, sf_dir, setting_of(sweep, value, base), name, queries, options)
        if first and SWEEPS[sweep][0] in ("resolution", "rungs"):  # presets and ladders differ, the pairs do not
            run.adopt(first)
        first = first or run
        found = run.bound()
        row = cost.pair_count(found.surviving).agg(F.round(F.avg("pairs"), 6).alias("pairs"), F.round(F.avg("objects"), 6).alias("objects")).select(F.lit(str(value)).alias("setting"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def ablation(spark: SparkSession, sf_dir: str, name: str = "lUrUpU", queries: int = 10, base: Setting | None = None) -> DataFrame:
    """setting (window/variant/slices), pairs, objects: what each form of the bounds leaves of the same pairs."""
    out, first = None, None
    for mode in ("box", "box_tight", "ball"):
        for variant in ("independent", "endpoint", "tail"):
            for slices in (1, 10):
                run = engine(spark, sf_dir, base or Setting(), name, queries, replace(PAPER, window=mode, variant=variant, slices=slices))
                if first:
                    run.adopt(first)
                first = first or run
                row = cost.pair_count(run.bound().surviving).agg(F.round(F.avg("pairs"), 6).alias("pairs"), F.round(F.avg("objects"), 6).alias("objects")).select(F.lit(f"{mode}/{variant}/{slices}").alias("setting"), "*")
                out = row if out is None else out.unionByName(row)
    return out


def pages(spark: SparkSession, sf_dir: str, s: Setting, name: str, queries: int = 100, stored: RankStore | None = None, bound: str = "box") -> DataFrame:
    """query_id, pages, support_pages, candidates: nodes of a disk index that best-first search reads."""
    if stored:
        tiled, nodes = stored.regions, stored.nodes
    else:
        tiled, nodes = tiles.build(database(spark, sf_dir, s, name).regions, s.d, *cost.page_capacity(s.d))
    return traverse.heap_kernel(tiled, nodes, preferences(spark, s, queries), s.d, bound=bound).select("query_id", "pages", "support_pages", "candidates")


#: The published plan, with tiles bounded by their boxes.
BOXED = replace(PAPER, tile_bound="box")


def index(spark: SparkSession, sf_dir: str, s: Setting, name: str, queries: int = 100) -> RankStore:
    """The stored index and ladders of a setting: made before a query comes."""
    leaf, inner = cost.page_capacity(s.d)
    named = prefs_ops.nearest_preset(preferences(spark, s, queries), s.resolution)
    return store.build(database(spark, sf_dir, s, name), named, s.rungs, s.resolution, leaf_rows=leaf, fanout=inner)


def measure(spark: SparkSession, sf_dir: str, s: Setting, name: str, queries: int = 100, options: PlanOptions = BOXED, stored: RankStore | None = None) -> dict[str, float]:
    """Retrieval (pruning and bounding, without evaluation) of a batch over a stored index: seconds a query, pages, pairs, speed-up over the scan's input time."""
    stored = stored or index(spark, sf_dir, s, name, queries)
    given = preferences(spark, s, queries)
    began = time.perf_counter()
    run = RankEngine(stored, given, replace(options, resolution=s.resolution, rungs=s.rungs))
    found = run.bound()
    left = cost.pair_count(found.surviving).agg(F.avg("pairs"), F.avg("objects")).first()
    cpu = (time.perf_counter() - began) / queries
    run.release()
    read = pages(spark, sf_dir, s, name, queries, stored, options.tile_bound).agg(F.avg(F.col("pages") + F.col("support_pages"))).first()[0]
    total = cost.retrieval_ms(1000 * cpu, read)
    return {"seconds": cpu, "pages": read, "modelled_ms": total, "pairs": left[0], "objects": left[1], "speedup": cost.speedup(s.n, s.d, total)}


def scan_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """setting, d, n, seconds: the linear scan's input time over the objects that the table has for each size and dimension of the experiments."""
    grid = [(n, 3) for n in SWEEPS["w4_size"][1]] + [(30_000, d) for d in SWEEPS["w3_dim"][1] if d != 3]
    found = views.table(spark, sf_dir, "orders").agg(*[F.count_if(F.col("o_orderkey") < n).alias(f"n{n}") for n in sorted({n for n, _ in grid})])
    rows = F.array(*[F.struct(F.lit(n).alias("setting"), F.lit(d).alias("d"), F.col(f"n{n}").alias("n"), cost.linear_scan_seconds(F.col(f"n{n}"), d).alias("seconds")) for n, d in grid])
    return found.select(F.inline(rows))


DATA_SETS = tuple(s.name for s in SHAPES)
