"""Functions and table functions for SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from uncertain_rank.functions.rankdp import count_poly_batches


@udtf(returnType="key long, m int, lo double, hi double")
class RankBoundsOf:
    """Bounds of the first k count probabilities for each row of (key, g_lo, g_hi), endpoint form."""

    def eval(self, row: Row, k: int):
        lo, hi = np.eye(1, k)[0], np.eye(1, k)[0]
        for a, b in zip(row[1], row[2]):
            step = lambda s, g: s * (1 - g) + np.concatenate([[0.0], s[:-1]]) * g
            lo, hi = np.minimum(step(lo, a), step(lo, b)), np.minimum(np.maximum(step(hi, a), step(hi, b)), 1.0)
        for m in range(k):
            yield row[0], m + 1, float(lo[m]), float(hi[m])


@udtf(returnType="sample_no int, pos array<double>")
class BallSamples:
    """Points drawn evenly from a ball, the same for the same id."""

    def eval(self, object_id: int, center: list, radius: float, n: int):
        draws = np.random.default_rng(object_id)
        for i in range(n):
            z = draws.standard_normal(len(center))
            z *= radius * draws.random() ** (1 / len(center)) / np.linalg.norm(z)
            yield i + 1, [float(c + x) for c, x in zip(center, z)]


def register(spark: SparkSession) -> None:
    """``rank_bounds_of``, ``ball_samples`` and ``count_poly_4`` for use in SQL."""
    spark.udtf.register("rank_bounds_of", RankBoundsOf)
    spark.udtf.register("ball_samples", BallSamples)
    spark.udf.register("count_poly_4", count_poly_batches(4))
