"""Connected components of a graph of any size, by alternating star steps.

Each round hangs every vertex's neighbours on its least neighbour; the edges
become stars in about log(longest path) rounds, none where they are stars at
first.  Edges are never gathered: each round is two joins on least neighbours,
written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import discard, materialise


def _round(edges: DataFrame) -> DataFrame:
    """A large star and a small star step; ``edges`` and what lies between are deleted."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    # Written first, so that the join deals both sides out anew and can split a vertex with very many neighbours.
    least = materialise(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m")), "least")
    large = both.where("b > a").join(least.hint("merge"), "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
    large = materialise(large.distinct(), "large")
    discard(edges, least)
    down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = materialise(down.groupBy("a").agg(F.min("b").alias("m")), "least")
    small = down.join(least.hint("merge"), "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    small = materialise(small.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    discard(large, least)
    return small


def _all_stars(edges: DataFrame) -> bool:
    """Whether each vertex hangs on one lesser vertex that hangs on none, in edges (a, b) with b < a, each once."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("a").alias("vertex"), F.lit(1).alias("hangs")), F.struct(F.col("b").alias("vertex"), F.lit(0).alias("hangs")))).alias("end"))
    seen = ends.groupBy("end.vertex").agg(F.sum("end.hangs").alias("hangs"), F.count(F.lit(1)).alias("n"))
    return seen.where((F.col("hangs") > 1) | ((F.col("hangs") == 1) & (F.col("n") > 1))).isEmpty()


def connected(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges``: a, b (long, different). vertex, component: the least vertex of each component, for all vertices with an edge."""
    state = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    for _ in range(max_rounds):
        if _all_stars(state):
            break
        state = _round(state)
    else:
        raise RuntimeError("components did not settle")
    return state.select(F.col("a").alias("vertex"), F.col("b").alias("component")).unionByName(state.select(F.col("b").alias("vertex"), F.col("b").alias("component")).distinct())
