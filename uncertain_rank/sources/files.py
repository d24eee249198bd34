"""Objects and preferences from files, a generator source, and sinks."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from uncertain_rank.plans.shared import spread

REGION_SCHEMA = "object_id long, center array<double>, radius double"
FLAT_PREFS = "query_id int, weights string, k int"


def read_regions(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Regions from parquet, orc or json (arrays as they are), or csv (centre as numbers with ``;`` between)."""
    if kind == "csv":
        flat = spark.read.schema("object_id long, center string, radius double").option("header", True).csv(path)
        return flat.withColumn("center", F.split("center", ";").cast("array<double>"))
    return spark.read.schema(REGION_SCHEMA).format(kind).load(path)


def write_regions(regions: DataFrame, path: str, kind: str = "parquet", by: str | None = None) -> None:
    out = regions.withColumn("center", F.array_join(F.transform("center", lambda x: x.cast("string")), ";")) if kind == "csv" else regions
    writer = out.write.mode("overwrite").format(kind)
    (writer.partitionBy(by) if by else writer).option("header", True).save(path)


def read_prefs(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(FLAT_PREFS).option("header", True).csv(path).withColumn("weights", F.split("weights", ";").cast("array<double>"))


def _ball(seed: int, key: int, d: int, rmax: float) -> tuple[list[float], float]:
    """Centre and radius of an object of the generator: a number's ball is the same in every run and source."""
    import numpy as np

    draws = np.random.default_rng((seed, key % 2**64)).random(d + 1).tolist()
    return draws[:d], draws[d] * rmax


def generated(keys: DataFrame, d: int = 3, rmax: float = 0.03, seed: int = 1) -> DataFrame:
    """The generator's object of each key, the one column of ``keys``, whatever table it comes from; a null key has none."""

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_pylist()
            balls = [(None, None) if i is None else _ball(seed, i, d, rmax) for i in ids]
            yield pa.record_batch([pa.array(ids, pa.int64()), pa.array([c for c, _ in balls], pa.list_(pa.float64())), pa.array([r for _, r in balls], pa.float64())], ["object_id", "center", "radius"])

    name = keys.columns[0]
    return spread(keys.select(F.col(name).cast("long")), name).mapInArrow(made, REGION_SCHEMA)


class _Span(InputPartition):
    def __init__(self, first: int, stop: int):
        self.first, self.stop = first, stop


class GeneratedObjects(DataSource):
    """``spark.read.format("uncertain_gen").option("rows", n)``: random balls in the unit cube, made in parallel."""

    @classmethod
    def name(cls) -> str:
        return "uncertain_gen"

    def schema(self) -> str:
        return REGION_SCHEMA

    def reader(self, schema: object) -> DataSourceReader:
        return _GeneratedReader({k.lower(): v for k, v in self.options.items()})


class _GeneratedReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.rows, self.d = int(options.get("rows", 1000)), int(options.get("dims", 3))
        self.rmax, self.seed, self.parts = float(options.get("rmax", 0.03)), int(options.get("seed", 1)), int(options.get("parts", 8))

    def partitions(self) -> list[InputPartition]:
        size = max(1, -(-self.rows // self.parts))
        return [_Span(a, min(a + size, self.rows)) for a in range(0, self.rows, size)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(partition.first, partition.stop):
            yield i, *_ball(self.seed, i, self.d, self.rmax)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(GeneratedObjects)
