"""Best-first search of the tiles, with the floor rising as tiles are read."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.operators import spatial, tiles
from uncertain_rank.plans.shared import materialise
from uncertain_rank.operators.intervals import SLACK, ball_interval, intervals

MOST_TILES = 1_000_000


@dataclass
class Trace:
    """Which tiles were read in which round, and why the search ended."""

    rounds: list[list[int]] = field(default_factory=list)
    pruned: list[tuple[int, float]] = field(default_factory=list)
    reopened: list[int] = field(default_factory=list)
    floors: list[float] = field(default_factory=list)

    @property
    def pages(self) -> int:
        return sum(map(len, self.rounds)) + len(self.reopened)


def best_first(tiled: DataFrame, leaf_tiles: DataFrame, pref: DataFrame, d: int, first_tiles: int = 1, growth: int = 2, bound: str = "box") -> tuple[DataFrame, DataFrame, Trace]:
    """(candidates, support, trace) of one query.

    Reads tiles by falling upper bound in growing batches, raises the floor to the
    k-th largest lower bound seen, and stops when no unread tile can pass it.  The
    driver holds one number per leaf tile and k lower bounds; data stays in Spark.
    Tiles that were passed over are opened again only if they may hold support
    objects.  A batch of queries has ``best_first_batch``.
    """
    k = pref.first()["k"]
    ranked = [(r["tile_id"], r["ub"]) for r in tiles.upper(leaf_tiles, pref, bound).orderBy(F.col("ub").desc(), "tile_id").limit(MOST_TILES + 1).collect()]
    if len(ranked) > MOST_TILES:
        raise ValueError("too many tiles for the driver: choose larger leaves")
    trace, tops, tau, at, batch = Trace(), [], float("-inf"), 0, first_tiles
    scored = intervals(tiled, pref, d, keep=("center", "radius", "tile_id"))

    def chosen(ids: list[int]) -> DataFrame:
        return F.broadcast(tiled.sparkSession.createDataFrame(pd.DataFrame({"tile_id": np.array(ids, np.int64)})))

    while at < len(ranked) and ranked[at][1] > tau:
        ids = [t for t, ub in ranked[at : at + batch] if ub > tau]
        rows = scored.join(chosen(ids), "tile_id", "left_semi").orderBy(F.col("s_lo").desc(), "object_id").limit(k).select("s_lo").collect()
        tops = sorted([*tops, *(r["s_lo"] for r in rows)], reverse=True)[:k]
        tau = tops[-1] if len(tops) == k else float("-inf")
        trace.rounds.append(ids)
        trace.floors.append(tau)
        at += batch
        batch *= growth
    read = [t for ids in trace.rounds for t in ids]
    known = set(read)
    trace.pruned = [(t, ub) for t, ub in ranked if t not in known]
    seen = scored.join(chosen(read), "tile_id", "left_semi")
    floors = spatial.floor(seen.select("query_id", "object_id", "s_lo"), pref)
    cands = spatial.candidates(seen, floors)
    least = cands.agg(F.min("s_lo")).first()[0]
    trace.reopened = [t for t, ub in trace.pruned if least is not None and ub >= least]
    pool = scored.join(chosen(read + trace.reopened), "tile_id", "left_semi")
    return cands, pool.where(F.col("s_hi") >= F.lit(least if least is not None else float("inf"))), trace


def _descend(nodes: DataFrame, prefs: DataFrame, top: int, bound: str, limits: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """query_id, k, level, tile_id, part, n, lb, ub of the leaves that each query opens, and the same of the tiles on the way down.

    A tile is opened if its parent is and its upper bound passes the query's limit.
    Without ``limits`` (query_id, limit) the limit of a level is what its tiles' lower
    bounds show: the largest t with at least k objects in tiles that score t or more.
    """
    asked = prefs.select("query_id", "weights", "k")
    if limits is not None:
        asked = asked.join(limits, "query_id")
    lb, ub = tiles.score_range(F.col("weights"), bound)
    open_, inner = None, nodes.sparkSession.createDataFrame([], "query_id int, k int, level int, tile_id long, part int, n long, lb double, ub double")
    for level in range(top, -1, -1):
        here = nodes.where(F.col("level") == level).select("level", "tile_id", "parent_id", "part", "lo", "hi", "center", "radius", "n")
        rows = here.join(F.broadcast(asked), how="cross") if open_ is None else here.join(open_.select(F.col("tile_id").alias("up"), F.col("query_id").alias("q")), F.col("parent_id") == F.col("up")).join(F.broadcast(asked), F.col("q") == F.col("query_id")).drop("up", "q")
        rows = rows.withColumns({"lb": lb, "ub": ub})
        if limits is None:
            held = F.sum("n").over(Window.partitionBy("query_id").orderBy(F.col("lb").desc(), "tile_id").rowsBetween(Window.unboundedPreceding, 0))
            limit = F.coalesce(F.max(F.when(F.col("held") >= F.col("k"), F.col("lb"))).over(Window.partitionBy("query_id")), F.lit(float("-inf")))
            rows = rows.withColumn("held", held).withColumn("limit", limit)
        # a tile of the floor's own objects reaches it, so equal bounds are kept on the way
        open_ = rows.where(F.col("ub") + SLACK >= F.col("limit")).select("query_id", "k", "level", "tile_id", "part", "n", "lb", "ub")
        inner = inner.unionByName(open_) if level else inner
    return open_, inner


def parts_of(wanted: DataFrame) -> list[int]:
    """Partitions that hold what is wanted: at most as many as the index has."""
    return [r["part"] for r in wanted.select("part").distinct().collect()]


def _local(frame: DataFrame) -> DataFrame:
    """One row a query of a stated workload: planned with, not through."""
    return frame.sparkSession.createDataFrame(frame.toArrow())


def _read(tiled: DataFrame, wanted: DataFrame, parts: list[int], prefs: DataFrame, d: int) -> DataFrame:
    """query_id, object_id, part, center, radius, s_lo, s_hi of the wanted (query_id, tile_id); only the given parts are read."""
    here = tiled.where(F.col("part").isin(parts)) if parts else tiled.limit(0)
    lo, hi = ball_interval(F.col("center"), F.col("radius"), F.col("weights"), d)
    joined = here.join(wanted.select("query_id", "tile_id"), "tile_id").join(F.broadcast(prefs.select("query_id", "weights")), "query_id")
    return joined.select("query_id", "object_id", "part", "center", "radius", lo.alias("s_lo"), hi.alias("s_hi"))


@dataclass
class BatchTrace:
    """Tiles opened for the floor and the candidates, and further ones for the support: query_id, level, tile_id."""

    opened: DataFrame
    reopened: DataFrame


def best_first_batch(tiled: DataFrame, nodes: DataFrame, top: int, prefs: DataFrame, most: int, d: int, bound: str = "box", tie: str = "at_least") -> tuple[DataFrame, DataFrame, BatchTrace, list[DataFrame]]:
    """(candidates, support, trace, kept frames) of all queries: only tiles that may matter to a query are read for it.

    ``tiled`` is partitioned by ``part``, and ``nodes``, whose root is on level ``top``,
    carries it; ``most`` is the largest k.  Each query goes down
    the tree with a limit from the tiles' own lower bounds; its best leaves, as many as
    hold twice k objects, raise the limit; then it reads the leaves above that, which
    settles floor and candidates, and in a second descent those that reach the least
    candidate score.  What was open to one query is nothing to the others.
    """
    first, down = _descend(nodes, prefs, top, bound)
    first = materialise(first, "descent")
    parts = parts_of(first)
    order = Window.partitionBy("query_id").orderBy(F.col("ub").desc(), "tile_id").rowsBetween(Window.unboundedPreceding, -1)
    best = first.withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0))).where("before < 2 * k")
    early = _local(spatial.floor(_read(tiled, best, parts, prefs, d), prefs, most).select("query_id", F.col("floor").alias("limit")))
    reach = F.col("ub") + SLACK >= F.col("limit")
    above = first.join(F.broadcast(early), "query_id").where(reach)
    seen = materialise(_read(tiled, above, parts, prefs, d), "seen")
    floors = spatial.floor(seen, prefs, most)
    cands = materialise(spatial.candidates(seen, floors, tie), "candidates")
    least = _local(spatial.least_score(cands).withColumnRenamed("min_score", "limit"))
    second, again = _descend(nodes, prefs, top, bound, least)
    second = materialise(second, "descent")
    support = materialise(_read(tiled, second, parts_of(second), prefs, d).join(F.broadcast(least), "query_id").where("s_hi >= limit").drop("limit"), "support")
    inner = down.join(F.broadcast(floors.select("query_id", "floor")), "query_id").where(F.col("ub") > F.col("floor"))
    opened = above.select("query_id", "level", "tile_id").unionByName(inner.select("query_id", "level", "tile_id"))
    reopened = second.unionByName(again).select("query_id", "level", "tile_id").join(opened, ["query_id", "level", "tile_id"], "left_anti")
    return cands, support, BatchTrace(opened, reopened), [first, seen, cands, second, support]


def _one_query(w: np.ndarray, k: int, levels: list[pd.DataFrame], leaves: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]], literal: bool, bound: str) -> dict:
    """One node at a time from a heap, as a disk index would; counts nodes read."""
    size = float(np.sqrt(w @ w))
    kids = [{int(p): g.index.to_numpy() for p, g in level.groupby("parent_id")} for level in levels]

    def ub(level: int) -> np.ndarray:
        t = levels[level]
        lo, hi = np.stack(t["lo"]), np.stack(t["hi"])
        if bound == "box":
            return np.maximum(lo * w, hi * w).sum(1)
        return ((lo + hi) / 2) @ w + size * np.sqrt((((hi - lo) / 2) ** 2).sum(1))

    uppers = [ub(i) for i in range(len(levels))]
    top = len(levels) - 1
    heap = [(-float(uppers[top][i]), top, int(i)) for i in range(len(levels[top]))]
    heapq.heapify(heap)
    tau, pages, objects, passed, best = float("-inf"), 0, [], [], []
    while heap:
        key, level, i = heapq.heappop(heap)
        if -key <= tau:
            passed += [(-key, level, i), *((-a, b, c) for a, b, c in heap)]
            break
        pages += 1
        tile = int(levels[level]["tile_id"].iloc[i])
        if level:
            for j in kids[level - 1].get(tile, ()):
                (heapq.heappush(heap, (-float(uppers[level - 1][j]), level - 1, int(j))) if uppers[level - 1][j] > tau else passed.append((float(uppers[level - 1][j]), level - 1, int(j))))
            continue
        ids, centers, radii = leaves[tile]
        middle, spread = centers @ w, radii * size
        for n in np.argsort(-(middle - spread)):
            lo, hi = middle[n] - spread[n], middle[n] + spread[n]
            objects.append((int(ids[n]), lo, hi))
            if literal:
                tau = max(tau, lo)
            else:
                best.append(lo)
                best = sorted(best, reverse=True)[:k]
                tau = best[-1] if len(best) == k else tau
    cands = [o for o in objects if o[2] > tau or o[1] >= tau]
    least = min((o[1] for o in cands), default=float("inf"))
    stack, reopened = [p for p in passed if p[0] >= least], 0
    while stack:
        _, level, i = stack.pop()
        reopened += 1
        tile = int(levels[level]["tile_id"].iloc[i])
        if level:
            stack += [(float(uppers[level - 1][j]), level - 1, int(j)) for j in kids[level - 1].get(tile, ()) if uppers[level - 1][j] >= least]
    return {"pages": pages, "support_pages": reopened, "candidates": len(cands), "floor": tau, "ids": sorted(o[0] for o in cands)}


def heap_kernel(tiled: DataFrame, all_tiles: DataFrame, prefs: DataFrame, d: int, literal_floor: bool = False, bound: str = "sphere", most_rows: int = 500_000) -> DataFrame:
    """query_id, pages, support_pages, candidates, floor, ids: exact node counts at the scale of a single disk index.

    Queries run in parallel; the index is sent to each task, so its size is checked.
    ``literal_floor`` raises the floor to any single lower bound; it loses answers
    and exists to show that.
    """
    rows = tiled.select("tile_id", "object_id", "center", "radius").limit(most_rows + 1).toPandas()
    if len(rows) > most_rows:
        raise ValueError("the sequential index is for small databases; use best_first")
    leaves = {int(t): (g["object_id"].to_numpy(), np.stack(g["center"]), g["radius"].to_numpy()) for t, g in rows.groupby("tile_id")}
    nodes = all_tiles.select("level", "tile_id", "parent_id", "lo", "hi").toPandas()
    levels = [g.sort_values("tile_id").reset_index(drop=True) for _, g in sorted(nodes.groupby("level"), key=lambda x: x[0])]
    shared = tiled.sparkSession.sparkContext.broadcast((levels, leaves))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            found = [_one_query(np.asarray(w, float), int(k), *shared.value, literal_floor, bound) for w, k in zip(pdf["weights"], pdf["k"], strict=True)]
            yield pd.DataFrame(found).assign(query_id=pdf["query_id"].to_numpy())[["query_id", "pages", "support_pages", "candidates", "floor", "ids"]] if found else pd.DataFrame(columns=["query_id", "pages", "support_pages", "candidates", "floor", "ids"])

    return prefs.repartition("query_id").mapInPandas(run, "query_id int, pages long, support_pages long, candidates long, floor double, ids array<long>")
