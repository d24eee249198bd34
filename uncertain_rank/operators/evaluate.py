"""Exact rank probabilities of candidates, and the winner of each rank."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.functions.rankdp import count_poly, top1
from uncertain_rank.functions.vectors import dot
from uncertain_rank.plans.shared import materialise, spread

LEAST_LOG = 720.0  # a probability below e**-720 is 0 to a double


def scores(samples: DataFrame, prefs: DataFrame, objects: DataFrame | None = None, d: int | None = None) -> DataFrame:
    """query_id, object_id, s, mass of each sample of the objects of each query."""
    rows = samples.join(F.broadcast(prefs.select("query_id", "weights")), how="cross") if objects is None else samples.join(objects.select("query_id", "object_id"), "object_id").join(F.broadcast(prefs.select("query_id", "weights")), "query_id")
    return rows.select("query_id", "object_id", F.round(dot(F.col("pos"), F.col("weights"), d), 12).alias("s"), "mass")


def pack(scored: DataFrame) -> DataFrame:
    packed = scored.groupBy("query_id", "object_id").agg(F.sort_array(F.collect_list(F.struct("s", "mass")), False).alias("xs"))
    return packed.select("query_id", "object_id", F.col("xs.s").alias("scores"), F.col("xs.mass").alias("masses"))


def packed_scores(samples: DataFrame, prefs: DataFrame, objects: DataFrame | None = None, d: int | None = None) -> DataFrame:
    """query_id, object_id, scores and masses (by falling score) of the objects of each query."""
    return pack(scores(samples, prefs, objects, d))


def above(scores: Column, masses: Column, s: Column, strict: bool | Column = False) -> Column:
    """The chance that a packed object scores at least (``strict``: more than) ``s``."""
    hit = lambda x: x["s"] > s if strict is True else x["s"] >= s if strict is False else F.when(strict, x["s"] > s).otherwise(x["s"] >= s)
    held = F.filter(F.arrays_zip(scores.alias("s"), masses.alias("m")), hit)
    return F.least(F.aggregate(held, F.lit(0.0), lambda a, x: a + x["m"]), F.lit(1.0))


def above_probabilities(pairs: DataFrame, packed: DataFrame, tie: str = "at_least") -> DataFrame:
    """query_id, cand_id, sample_no, mass, other_id, g: one row per candidate sample and other object. DataFrame form."""
    own = packed.select("query_id", F.col("object_id").alias("cand_id"), F.posexplode(F.arrays_zip("scores", "masses")).alias("sample_no", "x"))
    others = packed.select("query_id", F.col("object_id").alias("other_id"), "scores", "masses")
    rows = pairs.select("query_id", "cand_id", "other_id").join(own, ["query_id", "cand_id"]).join(others, ["query_id", "other_id"])
    strict: bool | Column = False if tie == "at_least" else F.col("other_id") > F.col("cand_id")
    return rows.select("query_id", "cand_id", "sample_no", F.col("x.masses").alias("mass"), "other_id", above(F.col("scores"), F.col("masses"), F.col("x.scores"), strict).alias("g"))


def rank_probability(pairs: DataFrame, packed: DataFrame, k: int, tie: str = "at_least") -> DataFrame:
    """query_id, object_id, m, pr for m = 1..k by plain DataFrame operations: the count polynomial of each sample, averaged.

    Every packed object is a candidate; one without pairs holds rank 1.
    """
    g = above_probabilities(pairs, packed, tie)
    per_sample = g.groupBy("query_id", "cand_id", "sample_no", "mass").agg(F.array_sort(F.collect_list(F.struct("other_id", "g"))).alias("gs"))
    poly = per_sample.select("query_id", F.col("cand_id").alias("object_id"), "mass", F.posexplode(count_poly(F.col("gs.g"), k)).alias("j", "p"))
    return poly.groupBy("query_id", "object_id", (F.col("j") + 1).alias("m")).agg(F.sum(F.col("mass") * F.col("p")).alias("pr"))


def top1_probability(pairs: DataFrame, packed: DataFrame, tie: str = "at_least") -> DataFrame:
    g = above_probabilities(pairs, packed, tie)
    per_sample = g.groupBy("query_id", "cand_id", "sample_no", "mass").agg(F.array_sort(F.collect_list(F.struct("other_id", "g"))).alias("gs"))
    return per_sample.groupBy("query_id", F.col("cand_id").alias("object_id")).agg(F.sum(F.col("mass") * top1(F.col("gs.g"))).alias("pr"))


def refine(cands: DataFrame, pairs: DataFrame, packed: DataFrame, k: int, tie: str = "at_least") -> DataFrame:
    """query_id, object_id, m, pr: as ``rank_probability``, for the given candidates, in an Arrow kernel per candidate.

    A group holds one candidate's support set: its scores arrive packed, one row per other object.
    """
    wanted = cands.select("query_id", F.col("object_id").alias("cand_id")).distinct()
    own = wanted.join(packed.withColumnRenamed("object_id", "cand_id"), ["query_id", "cand_id"]).select("query_id", "cand_id", F.col("cand_id").alias("other_id"), "scores", "masses")
    others = pairs.select("query_id", "cand_id", "other_id").join(wanted, ["query_id", "cand_id"], "left_semi").join(packed.withColumnRenamed("object_id", "other_id"), ["query_id", "other_id"])
    rows = own.unionByName(others.select("query_id", "cand_id", "other_id", "scores", "masses"))

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("other_id")
        cand = int(pdf["cand_id"].iloc[0])
        mine = pdf[pdf["other_id"] == cand].iloc[0]
        s, mass = np.asarray(mine["scores"], float), np.asarray(mine["masses"], float)
        state = np.zeros((len(s), k))
        state[:, 0] = 1.0
        for other, scores, masses in zip(pdf["other_id"], pdf["scores"], pdf["masses"], strict=True):
            if other == cand:
                continue
            rising, held = np.asarray(scores, float)[::-1], np.concatenate([[0.0], np.cumsum(np.asarray(masses, float))])
            below = np.searchsorted(rising, s, "right" if tie == "id" and other > cand else "left")
            g = np.minimum(held[len(rising) - below], 1.0)[:, None]
            state[:, 1:] = state[:, 1:] * (1 - g) + state[:, :-1] * g
            state[:, :1] *= 1 - g
        return pd.DataFrame({"query_id": pdf["query_id"].iloc[0], "object_id": cand, "m": np.arange(1, k + 1, dtype=np.int32), "pr": mass @ state})

    return spread(rows, "query_id", "cand_id").groupBy("query_id", "cand_id").applyInPandas(kernel, "query_id int, object_id long, m int, pr double")


def mass_above(k: int) -> float:
    """How many objects, on average, score above a sample that holds none of the ranks 1..k: there its count's lower tail is 0 to a double.

    A count of independent objects with mean mu is at most a < mu with probability
    exp(a - mu) (mu / a)**a at most.
    """
    a, mu = k - 1, float(k + LEAST_LOG)
    while a - mu + (a * math.log(mu / a) if a else 0.0) > -LEAST_LOG:
        mu += 1.0
    return mu + 1.0  # the sample's own object


def leading(scored: DataFrame, k: int, buckets: int = 4096) -> DataFrame:
    """The rows of ``scored`` that can hold one of the ranks 1..k in their query, or lie above one that can; and few others.

    All mass is counted into score buckets; those with more than ``mass_above`` over
    them go.  Repeated over what is left, until that no longer shrinks by half.
    """
    spark = scored.sparkSession
    bounds = scored.groupBy("query_id").agg(F.min("s").alias("lo"), F.max("s").alias("hi"), F.count(F.lit(1)).alias("n")).collect()
    lows, highs, size = {r.query_id: r.lo for r in bounds}, {r.query_id: r.hi for r in bounds}, sum(r.n for r in bounds)
    while True:
        edges = F.broadcast(spark.createDataFrame([(q, lows[q], highs[q]) for q in lows], "query_id int, lo double, hi double"))
        rows = scored.join(edges, "query_id").where("s >= lo")
        at = F.least(F.floor((F.col("hi") - F.col("s")) / F.greatest(F.col("hi") - F.col("lo"), F.lit(1e-300)) * buckets), F.lit(buckets - 1))
        counted = rows.groupBy("query_id", at.alias("at")).agg(F.sum("mass").alias("mass"), F.min("s").alias("least"), F.count(F.lit(1)).alias("n"))
        over = F.sum("mass").over(Window.partitionBy("query_id").orderBy("at").rowsBetween(Window.unboundedPreceding, -1))
        kept = counted.withColumn("over", over).where(F.coalesce("over", F.lit(0.0)) <= mass_above(k)).groupBy("query_id").agg(F.min("least").alias("lo"), F.sum("n").alias("n")).collect()
        lows, before, size = {r.query_id: r.lo for r in kept}, size, sum(r.n for r in kept)
        if 2 * size > before or not kept:
            cuts = spark.createDataFrame(list(lows.items()), "query_id int, lo double")
            return scored.join(F.broadcast(cuts), "query_id").where("s >= lo").drop("lo")


def scan(scored: DataFrame, k: int, tie: str = "at_least", wanted: DataFrame | None = None) -> DataFrame:
    """query_id, object_id, m, pr of every object (``wanted``: of those) against every other, without pairs of objects.

    ``scored``: as ``scores`` gives it, masses summing to 1; it is written once.  Each
    query's samples are folded object by object into the count polynomials of its
    sample scores, a share of which each group has; same steps and order as ``refine``.
    Samples below the ``leading`` ones have probability 0.
    """
    spark = scored.sparkSession
    scored = materialise(scored, "scores")
    objects = scored.select("query_id", "object_id").distinct()
    if wanted is not None:
        objects = objects.join(wanted.select("query_id", "object_id").distinct(), ["query_id", "object_id"], "left_semi")
    top = pack(leading(scored, k)).join(objects.withColumn("asked", F.lit(True)), ["query_id", "object_id"], "left")
    shares = spark.sparkContext.defaultParallelism
    share = F.pmod(F.xxhash64("object_id"), F.lit(shares)).cast("int")
    rows = top.withColumn("mine", F.when(F.col("asked"), share).otherwise(-1)).withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1)))).drop("asked")

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("object_id")
        own = pdf[pdf["mine"] == pdf["share"]]
        if own.empty:
            return pd.DataFrame({"query_id": [], "object_id": [], "m": [], "pr": []})
        s = np.concatenate([np.asarray(x, float) for x in own["scores"]])
        owner = np.repeat(own["object_id"].to_numpy(), own["scores"].map(len).to_numpy())
        order = np.argsort(-s, kind="stable")
        s, owner = s[order], owner[order]
        falling = -s
        by_owner = np.argsort(owner, kind="stable")
        ends = np.searchsorted(owner[by_owner], own["object_id"].to_numpy(), "right")
        places = dict(zip(own["object_id"], np.split(by_owner, ends[:-1]), strict=True))
        state = np.zeros((k, len(s)))
        state[0] = 1.0
        for other, x, masses in zip(pdf["object_id"], pdf["scores"], pdf["masses"], strict=True):
            x, held = np.asarray(x, float), np.concatenate([[0.0], np.cumsum(np.asarray(masses, float))])
            first = np.searchsorted(falling, -x[0])  # what is above the object's best does not change
            if first == len(s):
                continue
            rising, at = x[::-1], s[first:]
            below = np.searchsorted(rising, at, "left")
            if tie == "id":
                below = np.where(owner[first:] < other, np.searchsorted(rising, at, "right"), below)
            g = np.minimum(held[len(rising) - below], 1.0)
            mine = places.get(other)
            kept = None if mine is None else state[:, mine]
            now = state[:, first:]
            stay = 1 - g
            now[1:] = now[1:] * stay + now[:-1] * g
            now[0] *= stay
            if mine is not None:
                state[:, mine] = kept
        pr = np.concatenate([np.asarray(mass, float) @ np.ascontiguousarray(state[:, places[i]].T) for i, mass in zip(own["object_id"], own["masses"], strict=True)])
        return pd.DataFrame({"query_id": pdf["query_id"].iloc[0], "object_id": np.repeat(own["object_id"].to_numpy(), k), "m": np.tile(np.arange(1, k + 1, dtype=np.int32), len(own)), "pr": pr})

    found = spread(rows, "query_id", "share").groupBy("query_id", "share").applyInPandas(kernel, "query_id int, object_id long, m int, pr double")
    rest = objects.join(top.select("query_id", "object_id"), ["query_id", "object_id"], "left_anti")
    return found.unionByName(rest.select("query_id", "object_id", F.explode(F.sequence(F.lit(1), F.lit(k))).alias("m"), F.lit(0.0).alias("pr")))


def monte_carlo(packed: DataFrame, k: int, worlds: int = 2000, seed: int = 5) -> DataFrame:
    """query_id, object_id, m, pr, se: each world draws one sample of every object (equal masses) and ranks them."""
    from uncertain_rank.functions.hashing import uniform01

    place = F.floor(uniform01(F.concat_ws("/", F.col("object_id").cast("string"), F.col("world").cast("string")), seed) * F.size("scores")).cast("int")
    drawn = packed.withColumn("world", F.explode(F.sequence(F.lit(1), F.lit(worlds)))).select("query_id", "object_id", "world", F.get("scores", place).alias("s"))
    ranked = drawn.withColumn("m", F.row_number().over(Window.partitionBy("query_id", "world").orderBy(F.col("s").desc(), "object_id"))).where(F.col("m") <= k)
    pr = F.count(F.lit(1)) / F.lit(float(worlds))
    return ranked.groupBy("query_id", "object_id", "m").agg(pr.alias("pr"), F.sqrt(pr * (1 - pr) / F.lit(float(worlds))).alias("se"))


def ball_tail(t: Column, d: int) -> Column:
    """The chance that a point drawn evenly from a d-ball of radius 1 has a coordinate of at least ``t``; d = 1 to 5 in closed form."""
    x = F.least(F.greatest(t, F.lit(-1.0)), F.lit(1.0))
    forms = {1: lambda: (1 - x) / 2, 2: lambda: (F.acos(x) - x * F.sqrt(1 - x * x)) / F.lit(3.141592653589793), 3: lambda: (2 - 3 * x + x * x * x) / 4, 4: lambda: 0.5 - (x * (5 - 2 * x * x) * F.sqrt(1 - x * x) + 3 * F.asin(x)) / F.lit(9.42477796076938), 5: lambda: (8 - 15 * x + 10 * x * x * x - 3 * x * x * x * x * x) / 16}
    if d not in forms:
        raise ValueError(f"no closed form for d = {d}; use samples")
    return forms[d]()


def quadrature(cands: DataFrame, pairs: DataFrame, k: int, d: int, points: int = 200) -> DataFrame:
    """query_id, object_id, m, pr for evenly spread balls: the candidate's score range in equal steps, each at its middle with its exact mass."""
    steps = F.explode(F.sequence(F.lit(0), F.lit(points - 1))).alias("i")
    at = lambda x, lo, hi: (x - (lo + hi) / 2) / F.greatest((hi - lo) / 2, F.lit(1e-300))
    grid = cands.select("query_id", F.col("object_id").alias("cand_id"), "s_lo", "s_hi", steps)
    edge = lambda i: F.lit(-1.0) + 2.0 * i / F.lit(float(points))
    grid = grid.withColumn("mass", ball_tail(edge(F.col("i")), d) - ball_tail(edge(F.col("i") + 1), d)).withColumn("s", F.col("s_lo") + (F.col("s_hi") - F.col("s_lo")) * (F.col("i") + 0.5) / F.lit(float(points)))
    joined = grid.join(pairs.select("query_id", "cand_id", "other_id", "o_lo", "o_hi"), ["query_id", "cand_id"])
    g = F.when(F.col("o_hi") <= F.col("o_lo"), F.when(F.col("o_lo") >= F.col("s"), 1.0).otherwise(0.0)).otherwise(ball_tail(at(F.col("s"), F.col("o_lo"), F.col("o_hi")), d))
    packed = joined.select("query_id", "cand_id", "i", "mass", "other_id", g.alias("g")).groupBy("query_id", "cand_id", "i", "mass").agg(F.array_sort(F.collect_list(F.struct("other_id", "g"))).alias("gs"))
    poly = packed.select("query_id", F.col("cand_id").alias("object_id"), "mass", F.posexplode(count_poly(F.col("gs.g"), k)).alias("j", "p"))
    return poly.groupBy("query_id", "object_id", (F.col("j") + 1).alias("m")).agg(F.sum(F.col("mass") * F.col("p")).alias("pr"))


def winners(probabilities: DataFrame, distinct: bool = False) -> DataFrame:
    """query_id, m, object_id, pr: the likeliest holder of each rank, ties to the least id, no rank of probability 0.

    ``distinct`` gives an object one rank only: ranks are filled from the first on,
    by a fold over each query's few surviving pairs.
    """
    kept = probabilities.where("pr > 0")
    if not distinct:
        best = kept.groupBy("query_id", "m").agg(F.max_by("object_id", F.struct(F.round("pr", 12), -F.col("object_id"))).alias("object_id"), F.max("pr").alias("pr"))
        return best.select("query_id", "m", "object_id", "pr")
    listed = kept.groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("m", (-F.round("pr", 12)).alias("n"), "object_id", "pr"))).alias("rows"))
    empty = F.expr("named_struct('m', 0, 'ids', cast(array() as array<bigint>), 'out', cast(array() as array<struct<m:int,n:double,object_id:bigint,pr:double>>))")

    def take(s: Column, r: Column) -> Column:
        free = (r["m"] > s["m"]) & ~F.array_contains(s["ids"], r["object_id"])
        return F.struct(F.when(free, r["m"]).otherwise(s["m"]).alias("m"), F.when(free, F.concat(s["ids"], F.array(r["object_id"]))).otherwise(s["ids"]).alias("ids"), F.when(free, F.concat(s["out"], F.array(r))).otherwise(s["out"]).alias("out"))

    rows = F.transform("rows", lambda r: F.struct(r["m"].cast("int").alias("m"), r["n"].alias("n"), r["object_id"].alias("object_id"), r["pr"].alias("pr")))
    return listed.select("query_id", F.explode(F.aggregate(rows, empty, take)["out"]).alias("r")).select("query_id", "r.m", "r.object_id", "r.pr")
