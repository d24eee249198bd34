"""The folder that driver and executors share, and tables written there."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """As the session names it; refused where it names none, as a folder of one machine would lose rows on a cluster."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))  # one process: any folder is shared
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def spread(frame: DataFrame, *columns: str) -> DataFrame:
    """Dealt out by the columns to all cores, however few bytes there are: for groups whose work is far larger than their rows."""
    session = frame.sparkSession
    return frame.repartition(max(int(session.conf.get("spark.sql.shuffle.partitions")), session.sparkContext.defaultParallelism), *columns)


def materialise(frame: DataFrame, label: str) -> DataFrame:
    """Written once to the shared folder and read back: survives lost executors and cuts lineage."""
    path = fresh_path(frame.sparkSession, label)
    frame.write.parquet(path)
    out = frame.sparkSession.read.schema(frame.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes tables made by ``materialise`` that no later plan reads."""
    for frame in frames:
        context = frame.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(frame.scratch_path)
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)
