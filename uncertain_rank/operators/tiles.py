"""The layout index: regions packed into tiles, and tiles into parents."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.functions.vectors import box_corner, dot, norm
from uncertain_rank.plans.shared import materialise


def _cell(x: Column, lo: float, hi: float, bits: int) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit((1 << bits) - 1), F.floor((x - F.lit(lo)) / F.lit(max(hi - lo, 1e-300)) * F.lit(float(1 << bits))))).cast("long")


def curve(center: Column, d: int, bits: int, lo: list[float] | None = None, hi: list[float] | None = None) -> Column:
    """Bits of the grid cell's coordinates, interleaved: highest first, first dimension first."""
    lo, hi = lo or [0.0] * d, hi or [1.0] * d
    cells = [_cell(center[j], lo[j], hi[j], bits) for j in range(d)]
    out = F.lit(0).cast("long")
    for b in range(bits):
        for j in range(d):
            bit = F.shiftright(cells[j], b).bitwiseAND(F.lit(1).cast("long"))
            out = out.bitwiseOR(F.shiftleft(bit, b * d + (d - 1 - j)))
    return out


def packed(rows: DataFrame, axes: list[Column], by: str, capacity: int, count: int, most_rows: int = 4_000_000) -> DataFrame:
    """``rows`` with tile_id, in tiles of ``capacity`` rows by sorting one axis after the other.

    The first axis is dealt out by range, at most about ``most_rows`` rows a task; each
    further one is sorted within its task and cut into runs by position, so there is one
    exchange and nothing reaches the driver.  ``by`` breaks ties.  Ranges are sampled
    anew each time the frame is run: write it before it is read twice.
    """
    d, tiles = len(axes), max(1, -(-count // capacity))
    slabs = max(math.ceil(tiles ** (1 / d)), -(-count // most_rows))
    runs = math.ceil((tiles / slabs) ** (1 / max(d - 1, 1)))
    names = [f"__axis{j}" for j in range(d)]
    out = rows.withColumns(dict(zip(names, axes, strict=True))).withColumn("__run", F.lit(0).cast("long"))
    out = out.repartitionByRange(slabs, names[0], by)
    for j in range(min(1, d - 1), d):
        position = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
        out = out.sortWithinPartitions("__run", names[j], by).withColumn("__run", F.floor(position / F.lit(float(capacity * runs ** (d - 1 - j)))).cast("long"))
    tile = F.shiftleft(F.spark_partition_id().cast("long"), 33) + F.col("__run")
    return out.withColumn("tile_id", tile).drop(*names, "__run")


def assign(regions: DataFrame, d: int, leaf_rows: int, layout: str = "str", bits: int = 10) -> DataFrame:
    """``regions`` with tile_id, in tiles of about ``leaf_rows`` rows.

    ``grid``: the curve's cell at ``bits`` a dimension over the unit cube, the same in any engine.
    ``str``: sorted and cut axis by axis.  ``curve``: runs along the space-filling curve.
    """
    if layout == "grid":
        return regions.withColumn("tile_id", curve(F.col("center"), d, bits))
    if layout == "str":
        return packed(regions, [F.col("center")[j] for j in range(d)], "object_id", leaf_rows, regions.count())
    ends = regions.agg(F.count(F.lit(1)).alias("n"), *[f(F.col("center")[j]).alias(f"{a}{j}") for j in range(d) for f, a in ((F.min, "lo"), (F.max, "hi"))]).first()
    z = curve(F.col("center"), d, bits, [ends[f"lo{j}"] or 0.0 for j in range(d)], [ends[f"hi{j}"] or 1.0 for j in range(d)])
    return packed(regions, [z], "object_id", leaf_rows, ends["n"])


def _with_ball(boxed: DataFrame) -> DataFrame:
    center = F.zip_with("lo", "hi", lambda a, b: (a + b) / 2)
    half = F.zip_with("lo", "hi", lambda a, b: (b - a) / 2)
    return boxed.withColumn("center", center).withColumn("radius", norm(half))


def summarise(tiled: DataFrame, d: int) -> DataFrame:
    """Leaf tiles: level 0, tile_id, the box that holds every region, its centre, circumscribed radius, and n."""
    sides = [f(F.col("center")[j] + s * F.col("radius")).alias(f"{a}{j}") for j in range(d) for f, a, s in ((F.min, "l", -1), (F.max, "h", 1))]
    grouped = tiled.groupBy("tile_id").agg(*sides, F.count(F.lit(1)).alias("n"))
    return _with_ball(grouped.select(F.lit(0).alias("level"), "tile_id", F.array(*[f"l{j}" for j in range(d)]).alias("lo"), F.array(*[f"h{j}" for j in range(d)]).alias("hi"), "n"))


def parents(tiles: DataFrame, d: int) -> DataFrame:
    """The next level up, one row per parent_id."""
    sides = [f(F.col(c)[j]).alias(f"{c}{j}") for j in range(d) for f, c in ((F.min, "lo"), (F.max, "hi"))]
    up = tiles.groupBy((F.col("level") + 1).alias("level"), F.col("parent_id").alias("tile_id")).agg(*sides, F.sum("n").alias("n"))
    return _with_ball(up.select("level", "tile_id", F.array(*[f"lo{j}" for j in range(d)]).alias("lo"), F.array(*[f"hi{j}" for j in range(d)]).alias("hi"), "n"))


def with_parent(tiles: DataFrame, d: int, fanout: int, layout: str = "str") -> DataFrame:
    """``tiles`` of one level with parent_id: packed like regions by their centres, or by number."""
    if layout == "grid":
        return tiles.withColumn("parent_id", F.floor(F.col("tile_id") / fanout).cast("long"))
    own = tiles.withColumnRenamed("tile_id", "own_id")
    axes = [F.col("center")[j] for j in range(d)] if layout == "str" else [F.col("own_id")]
    return packed(own, axes, "own_id", fanout, tiles.count()).withColumnRenamed("tile_id", "parent_id").withColumnRenamed("own_id", "tile_id")


def build(regions: DataFrame, d: int, leaf_rows: int = 51, fanout: int = 36, layout: str = "str", bits: int = 10, max_levels: int = 12) -> tuple[DataFrame, DataFrame]:
    """(regions with tile_id, all tiles of all levels up to one root), written to the shared folder."""
    tiled = materialise(assign(regions, d, leaf_rows, layout, bits), "tiled")
    level = materialise(with_parent(summarise(tiled, d), d, fanout, layout), "tiles")
    out = level
    for _ in range(max_levels):
        if level.limit(2).count() <= 1:
            break
        level = materialise(with_parent(parents(level, d), d, fanout, layout), "tiles")
        out = out.unionByName(level)
    return tiled, out


def score_range(w: Column, bound: str = "box") -> tuple[Column, Column]:
    """Least and largest score in a tile: of its box, or of the ball around it."""
    if bound == "box":
        return box_corner(F.col("lo"), F.col("hi"), w, False), box_corner(F.col("lo"), F.col("hi"), w, True)
    middle, spread = dot(F.col("center"), w), F.col("radius") * norm(w)
    return middle - spread, middle + spread


def upper(tiles: DataFrame, prefs: DataFrame, bound: str = "box") -> DataFrame:
    """query_id, level, tile_id, parent_id, n, ub: the largest score of any point in the tile's box or its circumscribed ball."""
    joined = tiles.join(F.broadcast(prefs.select("query_id", "weights")), how="cross")
    return joined.select("query_id", "level", "tile_id", "parent_id", "n", score_range(F.col("weights"), bound)[1].alias("ub"))


def prune(bounds: DataFrame, floors: DataFrame) -> DataFrame:
    """``bounds`` with kept: whether the tile may hold an object above the query's floor."""
    return bounds.join(F.broadcast(floors.select("query_id", "floor")), "query_id").withColumn("kept", F.col("ub") > F.col("floor"))
