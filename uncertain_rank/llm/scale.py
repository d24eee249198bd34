"""Small helpers for plans over very large tables."""

from __future__ import annotations

import contextlib
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it; refused where it names none, as a folder of one machine would lose rows."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder:
        return folder
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    # one machine, one process: any folder is shared
    import tempfile

    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return spark.sparkContext.getCheckpointDir()


def small_batches(spark: SparkSession, rows: int = 2000) -> None:
    """Texts go to Python in batches of at most this many rows, so that a batch of long texts stays small."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, str(rows))


@contextlib.contextmanager
def _own_shuffles(spark: SparkSession) -> Iterator[None]:
    """Within it, a query's shuffle files go as soon as it has ended."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    if before is None:  # an older Spark, which leaves them to its cleaner
        yield
        return
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def materialise(frame: DataFrame, label: str, free: bool = True) -> DataFrame:
    """Written once to the shared folder and read back: survives lost executors and cuts lineage.

    ``free`` removes the shuffle files of ``frame`` once it is written.
    """
    spark = frame.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    with _own_shuffles(spark) if free else contextlib.nullcontext():
        frame.write.parquet(path)
    out = spark.read.schema(frame.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes tables made by ``materialise`` that no later plan reads."""
    for frame in frames:
        jvm, spark = frame.sparkSession.sparkContext._jvm, frame.sparkSession
        path = jvm.org.apache.hadoop.fs.Path(frame.scratch_path)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def small_or_plain(frame: DataFrame, most_rows: int) -> DataFrame:
    """Marked for broadcast if it has been counted to hold at most ``most_rows`` rows; else left to a shuffled join."""
    return F.broadcast(frame) if frame.limit(most_rows + 1).count() <= most_rows else frame
