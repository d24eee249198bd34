"""The four phases - index, prune, bound, evaluate - over DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.operators import baselines, evaluate, gbounds, intervals, prefs as prefs_ops, rankprune, spatial, thresholds, tiles, traverse
from uncertain_rank.plans import store
from uncertain_rank.plans.options import PLANS, PlanOptions
from uncertain_rank.plans.shared import discard, materialise, spread
from uncertain_rank.plans.store import RankStore
from uncertain_rank.sources.views import Database


@dataclass
class Bounded:
    """What is left after pruning: candidates and support with intervals, pairs, and (object, rank) bounds."""

    candidates: DataFrame
    support: DataFrame
    pairs: DataFrame
    rank_bounds: DataFrame | None
    surviving: DataFrame | None
    trace: traverse.Trace | traverse.BatchTrace | None = None


class RankEngine:
    """Answers a batch of ranking queries over one database, or over one that ``index`` has laid out before.

    The preferences are a stated workload of some hundreds of rows.
    """

    def __init__(self, db: Database | RankStore, prefs: DataFrame, options: PlanOptions | str = "auto"):
        self.store = db if isinstance(db, RankStore) else None
        self.db = db.database() if isinstance(db, RankStore) else db
        self.options = PLANS[options] if isinstance(options, str) else options
        if self.store and (self.options.resolution, self.options.rungs) != (self.store.resolution, self.store.rungs):
            raise ValueError(f"the stored ladders have resolution {self.store.resolution} and {self.store.rungs} rungs")
        named = prefs_ops.nearest_preset(prefs, self.options.resolution, self.options.rescale)
        rows = named.toArrow()
        self.prefs = prefs.sparkSession.createDataFrame(rows)
        self.k = max(rows["k"].to_pylist())
        self.presets = rows["preset_key"].to_pylist()
        self._kept: list[DataFrame] = []
        self._sides: tuple | None = None
        self._pruned: tuple | None = None
        self._sliced: dict[int, DataFrame | None] = {}

    @staticmethod
    def index(db: Database, prefs: DataFrame, options: PlanOptions | str = "auto", path: str | None = None) -> RankStore:
        """Writes regions, samples and tiles of ``db`` and the ladders of the presets nearest to a workload's preferences."""
        o = PLANS[options] if isinstance(options, str) else options
        return store.build(db, prefs_ops.nearest_preset(prefs, o.resolution, o.rescale), o.rungs, o.resolution, path)

    def keep(self, frame: DataFrame, label: str) -> DataFrame:
        """Written to the shared folder, so that later phases neither compute it again nor plan through it."""
        self._kept.append(materialise(frame, label))
        return self._kept[-1]

    def release(self) -> None:
        """Deletes what was kept; call it once the answers have been read."""
        discard(*self._kept)
        self._kept.clear()

    def intervals(self) -> DataFrame:
        if self.options.bounds_from == "samples":
            return intervals.sample_interval(self.db.samples(), self.prefs)
        return intervals.intervals(self.db.regions, self.prefs, self.db.d)

    def prune(self) -> tuple[DataFrame, DataFrame, traverse.Trace | None]:
        """Candidates and support of every query, by spatial pruning (all objects without it)."""
        if self.store and self.options.spatial:
            cands, support, trace, kept = traverse.best_first_batch(self.store.regions, self.store.nodes, self.store.top, self.prefs, self.k, self.db.d, self.options.tile_bound, self.options.tie)
            self._kept += kept
            return cands, support, trace
        if self.options.index == "tiles":
            if self.prefs.limit(2).count() > 1:
                raise ValueError("best-first search answers one query at a time")
            tiled, nodes = tiles.build(self.db.regions, self.db.d)
            return traverse.best_first(tiled, nodes.where("level = 0"), self.prefs, self.db.d, bound=self.options.tile_bound)
        # every phase reads the regions, some several times: made once, and dealt out to all cores
        self.db = replace(self.db, regions=self.keep(spread(self.db.regions, "object_id"), "regions"))
        rows = self.intervals()
        if not self.options.spatial:
            return rows, rows, None
        cands = spatial.candidates(rows, spatial.floor(rows, self.prefs, self.k), self.options.tie)
        return cands, spatial.support(rows, cands), None

    def _slices(self, cands: DataFrame) -> DataFrame | None:
        """Equal-mass slices of each candidate's own scores."""
        if self.options.slices == 1:
            return None
        packed = evaluate.packed_scores(self.db.samples(cands), self.prefs, cands, self.db.d)
        n = self.options.slices
        rows = packed.select("query_id", F.col("object_id").alias("cand_id"), F.posexplode(F.arrays_zip("scores", "masses")).alias("i", "x"), F.size("scores").alias("size"))
        number = F.least(F.floor(F.col("i") * n / F.col("size")), F.lit(n - 1)).cast("int")
        return rows.groupBy("query_id", "cand_id", number.alias("slice")).agg(F.sum("x.masses").alias("share"), F.min("x.scores").alias("c_lo"), F.max("x.scores").alias("c_hi"))

    def adopt(self, other: RankEngine) -> None:
        """Takes over another engine's pruning: for the same objects and weights, with other presets, rungs or bounds."""
        self._sides, self._pruned, self._sliced, self.db = other._sides, other._pruned, other._sliced, other.db

    def _found(self) -> tuple[DataFrame, DataFrame, traverse.Trace | traverse.BatchTrace | None]:
        """Candidates, support, trace; written once."""
        if not self._sides:
            cands, support, trace = self.prune()
            if not self.store or not self.options.spatial:
                cands, support = self.keep(cands, "candidates"), self.keep(support, "support")
            self._sides = cands, support, trace
        return self._sides

    def _crowded(self) -> bool:
        """Whether candidates and support, which overlap widely, make more pairs than the options allow."""
        count = lambda frame, name: frame.groupBy("query_id").agg(F.count(F.lit(1)).alias(name))
        cands, support, _ = self._found()
        n = count(cands, "c").join(count(support, "o"), "query_id").agg(F.sum(F.col("c") * F.col("o"))).first()[0] or 0
        return n > self.options.most_pairs

    def _spatial(self) -> tuple[DataFrame, DataFrame, DataFrame, traverse.Trace | traverse.BatchTrace | None]:
        """Candidates, support, pairs, trace; written once."""
        if self._pruned:
            return self._pruned
        cands, support, trace = self._found()
        if self.options.certain and self.options.spatial and self.options.tie == "at_least":
            over = spatial.certain_above(cands, support, self.options.pair_strategy).join(F.broadcast(self.prefs.select("query_id", "k")), "query_id")
            cands = cands.join(over.where("c < k").select("query_id", "object_id"), ["query_id", "object_id"], "left_semi")
            cands = self.keep(cands, "candidates")
        pairs = spatial.pairs(cands, support, self.options.pair_strategy)
        if self.options.spatial:
            pairs = self.keep(spread(pairs, "query_id", "cand_id"), "pairs")
        self._pruned = cands, support, pairs, trace
        return self._pruned

    def bound(self) -> Bounded:
        cands, support, pairs, trace = self._spatial()
        if not self.options.probabilistic:
            return Bounded(cands, support, pairs, None, None, trace)
        needed = support.join(F.broadcast(self.prefs.select("query_id", "preset_key")), "query_id")
        ladder = self.store.ladder(self.presets, needed.select("preset_key", "object_id", "part")) if self.store else thresholds.build(self.db.samples(support), self.prefs, thresholds.even(self.options.rungs), self.db.d, needed.select("preset_key", "object_id"))
        if self.options.slices not in self._sliced:
            slices = self._slices(cands)
            self._sliced[self.options.slices] = slices if slices is None else self.keep(slices, "slices")
        g = gbounds.bounds(pairs, self.db.regions, ladder, self.prefs, self.options.window, self._sliced[self.options.slices], self.options.tie, self.db.d)
        bounds = rankprune.rank_bounds(cands, g, self.k, self.options.variant).join(F.broadcast(self.prefs.select("query_id", "k")), "query_id").where("m <= k").drop("k")
        bounds = self.keep(bounds, "bounds")
        return Bounded(cands, support, pairs, bounds, rankprune.prune(bounds), trace)

    def probabilities(self, bounded: Bounded | None = None) -> DataFrame:
        """query_id, object_id, m, pr of every surviving (object, rank); of every candidate where there are too many pairs to bound."""
        if bounded is None and not self._pruned and self.options.method == "samples" and self._crowded():
            cands, support, _ = self._found()
            pr = evaluate.scan(evaluate.scores(self.db.samples(support), self.prefs, support, self.db.d), self.k, self.options.tie, cands)
            return pr.join(F.broadcast(self.prefs.select("query_id", "k")), "query_id").where("m <= k").drop("k")
        found = bounded or self.bound()
        wanted = found.surviving if found.surviving is not None else None
        cands = found.candidates if wanted is None else found.candidates.join(wanted.select("query_id", "object_id").distinct(), ["query_id", "object_id"], "left_semi")
        if self.options.method == "quadrature":
            pr = evaluate.quadrature(cands, found.pairs, self.k, self.db.d)
        else:
            packed = evaluate.packed_scores(self.db.samples(found.support), self.prefs, found.support, self.db.d)
            pr = evaluate.monte_carlo(packed, self.k).drop("se") if self.options.method == "monte_carlo" else evaluate.refine(cands, found.pairs, packed, self.k, self.options.tie)
        pr = pr.join(F.broadcast(self.prefs.select("query_id", "k")), "query_id").where("m <= k").drop("k")
        return pr if wanted is None else pr.join(wanted.select("query_id", "object_id", "m"), ["query_id", "object_id", "m"], "left_semi")

    def rank_winners(self) -> DataFrame:
        return evaluate.winners(self.probabilities(), self.options.distinct)


def rank_winners(db: Database | RankStore, prefs: DataFrame, options: PlanOptions | str = "auto") -> DataFrame:
    """query_id, m, object_id, pr: for each rank up to k the object most likely to hold it."""
    if options == "linear":
        k = int(prefs.agg(F.max("k")).first()[0])
        pr = baselines.linear_scan(db.samples(), prefs, k, d=db.d).join(F.broadcast(prefs.select("query_id", "k")), "query_id").where("m <= k").drop("k")
        return evaluate.winners(pr)
    return RankEngine(db, prefs, options).rank_winners()
