"""Threshold ladders: score quantiles of every object under a preset function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.functions.vectors import dot
from uncertain_rank.plans.shared import spread

EPS = 1e-9


def even(n: int) -> list[float]:
    return [(i + 1) / n for i in range(n)]


def centred(n: int) -> list[float]:
    return [(2 * i + 1) / (2 * n) for i in range(n)]


def build(samples: DataFrame, presets: DataFrame, betas: list[float], d: int | None = None, wanted: DataFrame | None = None) -> DataFrame:
    """preset_key, object_id, rungs ARRAY<STRUCT<t, p>> with t falling and p rising.

    t is the largest score that the object reaches with probability at least beta,
    p the probability that it reaches t (which ties may make larger than beta).
    ``wanted`` (preset_key, object_id) limits the ladder to what a workload needs;
    without it every object gets every preset.
    """
    functions = F.broadcast(presets.select("preset_key", "v").distinct())
    paired = samples.join(functions, how="cross") if wanted is None else samples.join(wanted.select("preset_key", "object_id").distinct(), "object_id").join(functions, "preset_key")
    scored = paired.select("preset_key", "object_id", "mass", F.round(dot(F.col("pos"), F.col("v"), d), 12).alias("t"))
    same = spread(scored, "preset_key", "object_id").groupBy("preset_key", "object_id", "t").agg(F.sum("mass").alias("mass"))
    order = Window.partitionBy("preset_key", "object_id").orderBy(F.col("t").desc()).rowsBetween(Window.unboundedPreceding, 0)
    reached = same.withColumn("p", F.least(F.sum("mass").over(order), F.lit(1.0)))
    rungs = [F.struct(F.max(F.when(F.col("p") >= b - EPS, F.col("t"))).alias("t"), F.min(F.when(F.col("p") >= b - EPS, F.col("p"))).alias("p")) for b in sorted(betas)]
    return reached.groupBy("preset_key", "object_id").agg(F.array(*rungs).alias("rungs"))


LADDER_SCHEMA = "preset_key string, object_id long, rungs array<struct<t:double,p:double>>"


def ladder_batches(batch: pa.RecordBatch, functions: list[tuple[str, list[float]]], betas: list[float], d: int, objects: int = 200) -> Iterator[pa.RecordBatch]:
    """Rows of LADDER_SCHEMA and part for a batch of object_id, pos and mass lists, part: as ``build``, for many presets at once."""
    keys, v = pa.array([k for k, _ in functions]), np.array([x for _, x in functions], float).reshape(-1, d).T
    ids, parts = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 3))
    kind = pa.struct([("t", pa.float64()), ("p", pa.float64())])
    for first in range(0, len(ids), objects):
        t = np.empty((min(objects, len(ids) - first), len(functions), len(betas)))
        p = np.empty_like(t)
        for i in range(len(t)):
            pos = batch.column(1)[first + i].values.flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            mass = batch.column(2)[first + i].values.to_numpy(zero_copy_only=False)
            scores = np.round(sum(pos[:, j, None] * v[j] for j in range(d)), 12)
            by = np.argsort(-scores, axis=0, kind="stable")
            falling, reached = np.take_along_axis(scores, by, 0), np.minimum(np.cumsum(mass[by], axis=0), 1.0)
            column = np.arange(len(functions))
            for j, beta in enumerate(sorted(betas)):
                hit = reached >= beta - EPS
                at = np.where(hit.any(0), hit.argmax(0), len(mass) - 1)
                t[i, :, j] = falling[at, column]
                same = (falling >= t[i, :, j]).sum(0) - 1  # equal scores count together
                p[i, :, j] = reached[same, column]
        rows = len(t) * len(functions)
        pairs = pa.StructArray.from_arrays([pa.array(t.ravel()), pa.array(p.ravel())], fields=list(kind))
        rungs = pa.ListArray.from_arrays(pa.array(np.arange(rows + 1) * len(betas), pa.int32()), pairs)
        named = pa.concat_arrays([keys] * len(t))
        yield pa.RecordBatch.from_arrays([named, pa.array(np.repeat(ids[first : first + len(t)], len(functions))), rungs, pa.array(np.repeat(parts[first : first + len(t)], len(functions)))], names=["preset_key", "object_id", "rungs", "part"])
