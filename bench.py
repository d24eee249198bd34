"""Headline timings as one JSON line. Retrieval excludes evaluation, as in the published figures; phases are apart."""

from __future__ import annotations

import contextlib
import json
import os
import statistics
import sys
import time
from dataclasses import replace

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
QUERIES = int(os.environ.get("BENCH_QUERIES", "100"))


def main() -> None:
    from pyspark.sql import SparkSession

    from uncertain_rank.operators import intervals, prefs, spatial
    from uncertain_rank.plans import workloads
    from uncertain_rank.plans.engine import RankEngine
    from uncertain_rank.sources import views

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    notes: dict[str, dict] = {}

    def timed(name: str, action, repeat: int = 1) -> None:
        runs = []
        for _ in range(repeat):
            began = time.perf_counter()
            action()
            runs.append(time.perf_counter() - began)
            spark.catalog.clearCache()
        took[name] = round(statistics.median(runs), 4)
        print(name, took[name], file=sys.stderr, flush=True)

    default = workloads.Setting()
    # retrieval (pruning and bounding over a stored index) per query of a batch: the published measure
    settings = [("default", default, "lUrUpU"), ("default", default, "lSrUpU"), ("r05", replace(default, rmax=0.05), "lUrUpU"), ("k20", replace(default, k=20), "lUrUpU"), ("skew_weights", replace(default, weights="skew"), "lUrUpU"), ("n100k", replace(default, n=100_000), "lUrUpU")]
    kept: dict[str, object] = {}
    warm = workloads.engine(spark, SF_DIR, replace(default, n=2000), "lUrUpU", 3)
    warm.bound()
    warm.release()
    for label, s, name in settings:
        if label != "k20":  # the same objects and ladders as the default's
            timed(f"index_{label}_{name}", lambda s=s, name=name: kept.update(index=workloads.index(spark, SF_DIR, s, name, QUERIES)))
            kept[f"{label}_{name}"] = kept["index"]
        stored = kept["default_lUrUpU"] if label == "k20" else kept["index"]
        notes[f"{label}_{name}"] = {k: round(v, 5) for k, v in workloads.measure(spark, SF_DIR, s, name, QUERIES, stored=stored).items()}
        took[f"retrieval_{label}_{name}"] = round(notes[f"{label}_{name}"]["seconds"] * QUERIES, 4)
        print(label, name, notes[f"{label}_{name}"], file=sys.stderr, flush=True)
    few = prefs.generate(spark, 5, 3, 6)
    timed("winners_stored_5_queries", lambda: RankEngine(kept["default_lUrUpU"], few, workloads.BOXED).rank_winners().collect())
    run = workloads.engine(spark, SF_DIR, default, "lUrUpU", QUERIES)
    timed("spatial_batch_without_index", lambda: run.prune()[1].count())
    one = prefs.generate(spark, 1, 3, 6)
    timed("floor_single_query_150k", lambda: spatial.floor_single(intervals.intervals(views.orders(spark, SF_DIR).regions, one, 3), 6).collect(), 3)
    print(json.dumps({"metric": "retrieval_seconds_per_query_default_uniform", "value": notes["default_lUrUpU"]["seconds"], "unit": "sec", "queries": took, "sf": SF_DIR, "details": notes}))


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    with contextlib.suppress(BrokenPipeError):
        main()
