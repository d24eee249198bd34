"""Cost and accuracy measures."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PAGE_SECONDS = 0.01
FLOAT_BYTES = 4


def page_capacity(d: int, page_bytes: int = 1024) -> tuple[int, int]:
    """Entries of a leaf page (centre, radius, id) and of an inner page (two corners, pointer)."""
    return page_bytes // ((d + 2) * FLOAT_BYTES), page_bytes // ((2 * d + 1) * FLOAT_BYTES)


def linear_scan_seconds(n: int | Column, d: int, page_bytes: int = 1000) -> float | Column:
    """Input time of one pass over the centres alone."""
    return PAGE_SECONDS * n * d * FLOAT_BYTES / page_bytes


def retrieval_ms(cpu_ms: float, pages: float) -> float:
    return cpu_ms + 1000 * PAGE_SECONDS * pages


def speedup(n: int, d: int, retrieval: float) -> float:
    return 1000 * linear_scan_seconds(n, d) / max(retrieval, 1e-9)


def ladder_bytes(n: int, rungs: int, presets: int, value_bytes: int = 8) -> int:
    return n * rungs * presets * 2 * value_bytes


def pair_count(rank_bounds: DataFrame) -> DataFrame:
    """query_id, pairs (objects summed over ranks), objects: what is left to refine."""
    return rank_bounds.groupBy("query_id").agg(F.count(F.lit(1)).alias("pairs"), F.count_distinct("object_id").alias("objects"))


def accuracy(answer: DataFrame, truth: DataFrame) -> DataFrame:
    """recall of the true winners and the largest error of a probability."""
    joined = truth.select("query_id", "m", F.col("object_id").alias("true_id"), F.col("pr").alias("true_pr")).join(answer, ["query_id", "m"], "left")
    return joined.agg(F.avg(F.when(F.col("object_id") == F.col("true_id"), 1.0).otherwise(0.0)).alias("recall"), F.max(F.abs(F.col("pr") - F.col("true_pr"))).alias("largest_error"))


@dataclass
class PhaseReport:
    """Seconds and rows of each phase."""

    rows: list[tuple[str, float, int]] = field(default_factory=list)

    def run(self, phase: str, action) -> object:
        began = time.perf_counter()
        out = action()
        self.rows.append((phase, time.perf_counter() - began, out if isinstance(out, int) else -1))
        return out
