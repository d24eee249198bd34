"""A database laid out before any query comes: regions and samples by tile, the tiles, ladders by preset."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.operators import thresholds, tiles
from uncertain_rank.plans.shared import fresh_path
from uncertain_rank.sources.views import Database

MOST_PARTS, PART_ROWS = 1024, 1000  # partitions of the laid-out tables, and the least rows worth one


@dataclass(frozen=True)
class RankStore:
    """Paths of a written index; ``ladders`` lists the rungs that are stored."""

    spark: SparkSession
    path: str
    d: int
    resolution: int
    rungs: int
    top: int  # level of the root
    presets: frozenset[str] = frozenset()

    def _table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")

    @property
    def regions(self) -> DataFrame:
        return self._table("regions")

    @property
    def nodes(self) -> DataFrame:
        return self._table("tiles")

    @property
    def ladders(self) -> DataFrame:
        return self.spark.read.schema(f"{thresholds.LADDER_SCHEMA}, part int").parquet(f"{self.path}/ladders")

    @property
    def samples(self) -> DataFrame:
        return self._table("samples")

    def ladder(self, keys: list[str], wanted: DataFrame) -> DataFrame:
        """The stored ladders of the wanted (preset_key, object_id, part), whose presets are ``keys``; presets that are not stored are refused."""
        if missing := set(keys) - self.presets:
            raise ValueError(f"{len(missing)} presets are not stored: {sorted(missing)[:3]}")
        return self.ladders.where(F.col("preset_key").isin(keys)).join(wanted.distinct(), ["preset_key", "object_id", "part"]).drop("part")

    def database(self) -> Database:
        """The stored tables as a database."""
        parts = self.samples
        return Database(self.regions.select("object_id", "center", "radius"), self.d, lambda r: parts.join(r.select("object_id"), "object_id", "left_semi").select("object_id", F.posexplode(F.arrays_zip("pos", "mass")).alias("sample_no", "x")).select("object_id", "sample_no", "x.pos", "x.mass"))

    def bytes(self) -> DataFrame:
        """name, bytes, files: what is stored."""
        jvm, rows = self.spark.sparkContext._jvm, []
        for name in ("regions", "tiles", "samples", "ladders"):
            path = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
            summary = path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(path)
            rows.append((name, summary.getLength(), summary.getFileCount()))
        return self.spark.createDataFrame(rows, "name string, bytes long, files long")


def build(db: Database, presets: DataFrame, rungs: int = 10, resolution: int = 10, path: str | None = None, leaf_rows: int = 51, fanout: int = 36, samples: bool = True) -> RankStore:
    """Writes the index of ``db`` with the ladders of ``presets`` (preset_key, v), under ``path`` or in the shared folder.

    Regions are partitioned by the ancestor of their tile on the lowest level of at
    most ``MOST_PARTS`` nodes of some size, and so are ladders, sorted by preset, so that readers skip
    what they don't need.
    """
    spark = presets.sparkSession
    path = path or fresh_path(spark, "index")
    tiled, nodes = tiles.build(db.regions, db.d, leaf_rows, fanout)
    counts = {r["level"]: (r["count"], r["n"]) for r in nodes.groupBy("level").agg(F.count(F.lit(1)).alias("count"), F.sum("n").alias("n")).collect()}
    level = min((i for i, (c, n) in counts.items() if c <= max(1, min(MOST_PARTS, n / PART_ROWS))), default=0)
    part = nodes.where(F.col("level") == level).select(F.lit(level).alias("level"), "tile_id", F.col("tile_id").alias("part"))
    named = part
    for below in range(level - 1, -1, -1):
        part = nodes.where(F.col("level") == below).select("level", "tile_id", "parent_id").join(part.select(F.col("tile_id").alias("parent_id"), "part"), "parent_id").select("level", "tile_id", "part")
        named = named.unionByName(part)
    # parts get small numbers, which make plain folder names
    numbers = named.select("part").distinct().orderBy("part").collect()
    number = spark.createDataFrame([(r["part"], i) for i, r in enumerate(numbers)], "part long, number int")
    named = named.join(F.broadcast(number), "part").select("level", "tile_id", F.col("number").alias("part"))
    nodes.join(named, ["level", "tile_id"], "left").coalesce(1 if len(numbers) < MOST_PARTS // 2 else 64).write.parquet(f"{path}/tiles")
    laid = tiled.join(named.where("level = 0").select("tile_id", "part"), "tile_id")
    laid.select("object_id", "center", "radius", "tile_id", "part").repartition("part").sortWithinPartitions("part", "tile_id", "object_id").write.partitionBy("part").parquet(f"{path}/regions")
    store = RankStore(spark, path, db.d, resolution, rungs, max(counts, default=0))
    if not samples:
        return store
    stored = spark.read.parquet(f"{path}/regions")
    rows = db.samples_of(stored.select("object_id", "center", "radius")).groupBy("object_id").agg(F.array_sort(F.collect_list(F.struct("sample_no", "pos", "mass"))).alias("s"))
    placed = rows.select("object_id", F.col("s.pos").alias("pos"), F.col("s.mass").alias("mass")).join(stored.select("object_id", "part", "tile_id"), "object_id")
    placed.sortWithinPartitions("part", "tile_id", "object_id").write.parquet(f"{path}/samples")
    functions = [(r["preset_key"], list(r["v"])) for r in presets.select("preset_key", "v").distinct().collect()]  # a stated parameter's size
    betas, d = thresholds.even(rungs), db.d

    def ladders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from thresholds.ladder_batches(batch, functions, betas, d)

    told = spark.read.parquet(f"{path}/samples").select("object_id", "pos", "mass", "part").mapInArrow(ladders, f"{thresholds.LADDER_SCHEMA}, part int")
    told.repartition("part").sortWithinPartitions("part", "preset_key", "object_id").write.partitionBy("part").parquet(f"{path}/ladders")
    return replace(store, presets=frozenset(k for k, _ in functions))


