"""Streaming queries, run to the end of what there is; append mode emits what the watermark has closed."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_rank.plans.shared import shared_folder
from uncertain_rank.sources.views import table
from uncertain_rank.streaming import objects

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

_ENDED = "WITH e AS (SELECT *, max(ts) OVER () - INTERVAL 1 HOUR AS mark FROM events)"
_OBJECT = "user_id, count(*) AS n, round(avg(value), 6) AS center, round(greatest(max(value) - avg(value), avg(value) - min(value)), 6) AS radius"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return objects.read_events(spark, sf_dir, "events.parquet")


def _text(rows: DataFrame) -> DataFrame:
    return rows.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss.SSSSSS") for c in ("start", "stop")})


def _stamp(c: str, name: str) -> str:
    return f"strftime({c}, '%Y-%m-%d %H:%M:%S.%f') AS {name}"


def st_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _text(objects.run_to_table(objects.tumbling(_events(spark, sf_dir))))


def st_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _text(objects.run_to_table(objects.sliding(_events(spark, sf_dir))))


def st_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _text(objects.run_to_table(objects.sessions(_events(spark, sf_dir))))


def st_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A second file, which comes after the first has been read, repeats every event two years late; all of it is behind the watermark and dropped."""
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex}"
    events = table(spark, sf_dir, "events")
    events.coalesce(1).write.mode("append").parquet(folder)
    late = events.withColumn("ts", F.expr("ts - interval 2 years")).coalesce(1)
    stream = objects.read_events(spark, folder, "*.parquet")
    return _text(objects.run_to_table(objects.tumbling(stream), then=lambda: late.write.mode("append").parquet(folder)))


def st_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    twice = _events(spark, sf_dir).unionByName(_events(spark, sf_dir))
    return objects.run_to_table(objects.without_repeats(twice).select("event_id", "user_id"))


def st_stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last report of each user, and how far it may be from there at the end of the year 2030 at 0.001 an hour."""
    latest = objects.run_to_table(objects.last_reports(_events(spark, sf_dir)), "update")
    now = F.lit(1_924_991_999_000_000)
    return objects.grown(latest, now, 0.001).select("user_id", "value", "n", F.round("radius", 4).alias("radius"))


def st_join_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = _events(spark, sf_dir).join(customer, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return objects.run_to_table(joined, "complete")


_DAY = f"{_ENDED}, w AS (SELECT *, date_trunc('day', ts) AS start FROM e) SELECT {_stamp('start', 'start')}, {_stamp('start + INTERVAL 1 DAY', 'stop')}, {_OBJECT} FROM w WHERE start + INTERVAL 1 DAY <= mark GROUP BY start, user_id"
_HALF = f"{_ENDED}, w AS (SELECT *, time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 12 HOUR * k AS start FROM e, range(2) t(k)) SELECT {_stamp('start', 'start')}, {_stamp('start + INTERVAL 1 DAY', 'stop')}, {_OBJECT} FROM w WHERE start + INTERVAL 1 DAY <= mark GROUP BY start, user_id"
_GAPS = (
    f"{_ENDED}, g AS (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM e), "
    "s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g) "
    f"SELECT {_stamp('min(ts)', 'start')}, {_stamp('max(ts) + INTERVAL 6 HOUR', 'stop')}, {_OBJECT} FROM s GROUP BY user_id, session HAVING max(ts) + INTERVAL 6 HOUR <= any_value(mark)"
)
for _f, _sql in (
    (st_tumbling, _DAY), (st_sliding, _HALF), (st_session, _GAPS), (st_late, _DAY), (st_dedup, "SELECT event_id, user_id FROM events"),
    (st_stateful, "SELECT user_id, max_by(value, (ts, value)) AS value, count(*) AS n, round(0.001::DOUBLE * greatest((1924991999000000 - epoch_us(max(ts))) / 3.6e9::DOUBLE, 0), 4) AS radius FROM events GROUP BY user_id"),
    (st_join_static, "SELECT c_mktsegment, count(*) AS n, round(sum(value), 4) AS total FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment"),
):
    QUERIES[_f.__name__] = _f
    SQL[_f.__name__] = _sql
