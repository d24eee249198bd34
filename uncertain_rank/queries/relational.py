"""The operators around the methods, one query each on the given tables."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from uncertain_rank import udfs
from uncertain_rank.functions import rankdp
from uncertain_rank.functions.hashing import uniform01
from uncertain_rank.functions.vectors import box_corner, dot
from uncertain_rank.operators import intervals, prefs, spatial
from uncertain_rank.queries import oracle as o
from uncertain_rank.sources import files, views
from uncertain_rank.sources.views import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def _query(sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


_NORM_PRICE = "(o_totalprice - 1000.0::DOUBLE) / 499000.0::DOUBLE"


@_query(f"WITH {o.orders()} SELECT object_id, round(center[1] + 1e-10, 6) AS c1, round(center[2] + 1e-10, 6) AS c2, round(center[3] + 1e-10, 6) AS c3, round(radius + 1e-10, 6) AS radius FROM objs")
def op_scan_regions(spark, sf_dir):
    return views.orders(spark, sf_dir).regions.select("object_id", *[F.round(F.col("center")[j] + 1e-10, 6).alias(f"c{j + 1}") for j in range(3)], F.round(F.col("radius") + 1e-10, 6).alias("radius"))


@_query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority NOT LIKE '%LOW%' ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def op_filter_then_rank(spark, sf_dir):
    rows = table(spark, sf_dir, "orders").where((F.col("o_orderstatus") == "F") & ~F.col("o_orderpriority").contains("LOW"))
    return rows.select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(10)


@_query("SELECT p_partkey, round(0.4::DOUBLE * (p_size - 1) / 49.0::DOUBLE + 0.6::DOUBLE * (p_retailprice - 900.0::DOUBLE) / 100.0::DOUBLE - 0.01::DOUBLE, 6) AS s_lo, round(0.4::DOUBLE * (p_size - 1) / 49.0::DOUBLE + 0.6::DOUBLE * (p_retailprice - 900.0::DOUBLE) / 100.0::DOUBLE + 0.01::DOUBLE, 6) AS s_hi FROM part")
def op_interval_project(spark, sf_dir):
    s = F.lit(0.4) * (F.col("p_size") - 1) / 49.0 + F.lit(0.6) * (F.col("p_retailprice") - 900.0) / 100.0
    return table(spark, sf_dir, "part").select("p_partkey", F.round(s - 0.01, 6).alias("s_lo"), F.round(s + 0.01, 6).alias("s_hi"))


@_query("SELECT p_partkey, l_orderkey, l_quantity FROM part JOIN lineitem ON p_partkey = l_partkey WHERE p_size <= 5")
def op_join_inner(spark, sf_dir):
    return table(spark, sf_dir, "part").where("p_size <= 5").join(table(spark, sf_dir, "lineitem"), F.col("p_partkey") == F.col("l_partkey")).select("p_partkey", "l_orderkey", "l_quantity")


@_query("SELECT p_brand, count(*) AS n, round(sum(l_quantity), 4) AS q FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_brand")
def op_join_merge_hint(spark, sf_dir):
    joined = table(spark, sf_dir, "part").hint("merge").join(table(spark, sf_dir, "lineitem"), F.col("p_partkey") == F.col("l_partkey"))
    return joined.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 4).alias("q"))


@_query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def op_join_left(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@_query("SELECT coalesce(n_nationkey, -1) AS nation, count(DISTINCT s_suppkey) AS suppliers FROM (SELECT * FROM nation WHERE n_nationkey < 20) n FULL JOIN supplier ON n_nationkey = s_nationkey GROUP BY 1")
def op_join_full(spark, sf_dir):
    nation = table(spark, sf_dir, "nation").where("n_nationkey < 20")
    joined = nation.join(table(spark, sf_dir, "supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "full")
    return joined.groupBy(F.coalesce("n_nationkey", F.lit(-1)).alias("nation")).agg(F.count_distinct("s_suppkey").alias("suppliers"))


_SEMI = f"WITH {o.orders()}, {o.prefs(1)}, {o.intervals()}, {o.FLOORS}"


@_query(f"{_SEMI} SELECT l_orderkey, count(*) AS n FROM lineitem WHERE EXISTS (SELECT 1 FROM sup WHERE object_id = l_orderkey) GROUP BY 1")
def op_join_semi(spark, sf_dir):
    db, p = views.orders(spark, sf_dir), prefs.generate(spark, 1, 3, 6)
    rows = intervals.intervals(db.regions, p, 3)
    support = spatial.support(rows, spatial.candidates(rows, spatial.floor(rows, p)))
    return table(spark, sf_dir, "lineitem").join(support, F.col("l_orderkey") == F.col("object_id"), "left_semi").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"))


@_query(f"{_SEMI} SELECT object_id FROM objs WHERE NOT EXISTS (SELECT 1 FROM cands WHERE cands.object_id = objs.object_id)")
def op_join_anti(spark, sf_dir):
    db, p = views.orders(spark, sf_dir), prefs.generate(spark, 1, 3, 6)
    rows = intervals.intervals(db.regions, p, 3)
    return db.regions.join(spatial.candidates(rows, spatial.floor(rows, p)), "object_id", "left_anti").select("object_id")


@_query(f"WITH {o.SUPPLIERS}, {o.prefs(5)} SELECT query_id, object_id, round({o.dot('center', 'weights')}, 6) AS score FROM objs, prefs")
def op_join_cross(spark, sf_dir):
    rows = views.supplier(spark, sf_dir).regions.join(F.broadcast(prefs.generate(spark, 5, 3)), how="cross")
    return rows.select("query_id", "object_id", F.round(dot(F.col("center"), F.col("weights"), 3), 6).alias("score"))


@_query(f"WITH {o.SUPPLIERS}, {o.prefs(1)}, {o.intervals()} SELECT a.object_id AS a, b.object_id AS b FROM ivs a JOIN ivs b ON a.object_id < b.object_id AND a.s_lo <= b.s_hi AND b.s_lo <= a.s_hi")
def op_join_overlap(spark, sf_dir):
    """Overlapping score intervals: an equi-join on score bins, each pair kept in its first common bin."""
    rows = intervals.intervals(views.supplier(spark, sf_dir).regions, prefs.generate(spark, 1, 3), 3)
    width = 0.1
    binned = rows.withColumn("bin", F.explode(F.sequence(F.floor(F.col("s_lo") / width), F.floor(F.col("s_hi") / width))))
    a, b = (binned.select(F.col("object_id").alias(x), F.col("s_lo").alias(f"{x}_lo"), F.col("s_hi").alias(f"{x}_hi"), "bin") for x in "ab")
    first = F.col("bin") == F.floor(F.greatest("a_lo", "b_lo") / width)
    return a.join(b, "bin").where("a < b and a_lo <= b_hi and b_lo <= a_hi").where(first).select("a", "b")


@_query(f"WITH {o.SUPPLIERS}, {o.prefs(1)}, {o.intervals()}, {o.FLOORS}, {o.PAIRS} SELECT cand_id, count(*) AS n FROM pairs GROUP BY cand_id")
def op_join_theta(spark, sf_dir):
    p = prefs.generate(spark, 1, 3, 6)
    rows = intervals.intervals(views.supplier(spark, sf_dir).regions, p, 3)
    cands = spatial.candidates(rows, spatial.floor(rows, p))
    return spatial.pairs(cands, spatial.support(rows, cands), "broadcast").groupBy("cand_id").agg(F.count(F.lit(1)).alias("n"))


@_query("WITH b AS (SELECT user_id, event_id, ts FROM events WHERE event_type = 'purchase') SELECT b.event_id, max(e.ts) AS last_ts FROM b LEFT JOIN events e ON e.user_id = b.user_id AND e.event_type <> 'purchase' AND e.ts <= b.ts GROUP BY b.event_id")
def op_join_asof(spark, sf_dir):
    """The last other event of the user at or before each purchase, by one window over both."""
    rows = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", F.col("event_type") == "purchase")
    rows = rows.toDF("event_id", "user_id", "ts", "bought")
    order = Window.partitionBy("user_id").orderBy("ts", F.col("bought").cast("int")).rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("last_ts", F.last(F.when(~F.col("bought"), F.col("ts")), ignorenulls=True).over(order)).where("bought").select("event_id", "last_ts")


@_query("SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t")
def op_join_lateral(spark, sf_dir):
    customer = table(spark, sf_dir, "customer")
    inner = customer.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.col("c_acctbal").desc(), "c_custkey").limit(3)
    return table(spark, sf_dir, "nation").lateralJoin(inner).select("n_nationkey", "c_custkey")


@_query("SELECT l_partkey, count(*) AS n, round(avg(l_quantity), 6) AS mean, round(var_samp(l_quantity), 6) AS variance, max(abs(l_quantity - m)) AS far FROM (SELECT *, round(avg(l_quantity) OVER (PARTITION BY l_partkey), 9) AS m FROM lineitem) GROUP BY l_partkey")
def op_agg_moments(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity")
    stats = rows.groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"), F.avg("l_quantity").alias("mean"), F.var_samp("l_quantity").alias("variance"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))
    m = F.round("mean", 9)
    return stats.select("l_partkey", "n", F.round("mean", 6).alias("mean"), F.round("variance", 6).alias("variance"), F.greatest(F.abs(F.col("lo") - m), F.abs(F.col("hi") - m)).alias("far"))


@_query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def op_agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@_query("SELECT l_partkey, round(quantile_cont(l_extendedprice, 0.1), 4) AS p10, round(quantile_cont(l_extendedprice, 0.5), 4) AS p50, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY l_partkey")
def op_agg_percentile(spark, sf_dir):
    q = F.percentile("l_extendedprice", F.array(F.lit(0.1), F.lit(0.5), F.lit(0.9))).alias("q")
    return table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(q).select("l_partkey", *[F.round(F.col("q")[i], 4).alias(n) for i, n in enumerate(("p10", "p50", "p90"))])


@_query("SELECT o_custkey, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r = 1")
def op_agg_argmax(spark, sf_dir):
    best = F.max_by(F.struct("o_orderkey", "o_totalprice"), F.struct("o_totalprice", -F.col("o_orderkey"))).alias("b")
    return table(spark, sf_dir, "orders").groupBy("o_custkey").agg(best).select("o_custkey", "b.o_orderkey", "b.o_totalprice")


def _grouped(kind: str):
    def run(spark, sf_dir):
        rows = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
        keys = ["c_mktsegment", "o_orderstatus", "o_orderpriority"]
        if kind == "cube":
            grouped = rows.cube(*keys)
        elif kind == "rollup":
            grouped = rows.rollup(*keys)
        else:
            grouped = rows.groupingSets([[F.col("c_mktsegment")], [F.col("o_orderstatus"), F.col("o_orderpriority")], []], *[F.col(k) for k in keys])
        return grouped.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    return run


for _kind, _by in (("cube", "CUBE (c_mktsegment, o_orderstatus, o_orderpriority)"), ("rollup", "ROLLUP (c_mktsegment, o_orderstatus, o_orderpriority)"), ("grouping_sets", "GROUPING SETS ((c_mktsegment), (o_orderstatus, o_orderpriority), ())")):
    QUERIES[f"op_agg_{_kind}"] = _grouped(_kind)
    SQL[f"op_agg_{_kind}"] = f"SELECT c_mktsegment, o_orderstatus, o_orderpriority, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY {_by}"


@_query("SELECT user_id, round(sum(value) FILTER (WHERE event_type = 'click'), 4) AS click, round(sum(value) FILTER (WHERE event_type = 'purchase'), 4) AS purchase FROM events GROUP BY user_id")
def op_agg_pivot(spark, sf_dir):
    out = table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.round(F.sum("value"), 4))
    return out


@_query("SELECT l_suppkey, round(coalesce(sum(l_extendedprice) FILTER (WHERE l_returnflag = 'R'), 0), 2) AS returned FROM lineitem GROUP BY l_suppkey")
def op_agg_filter(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.round(F.coalesce(F.sum(F.when(F.col("l_returnflag") == "R", F.col("l_extendedprice"))), F.lit(0.0)), 2).alias("returned"))


@_query("SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w2 AS rk, dense_rank() OVER w2 AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w2, 9) AS pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey), w2 AS (PARTITION BY c_nationkey ORDER BY round(c_acctbal / 1000) DESC)")
def op_win_rank(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.col("c_acctbal").desc(), "c_custkey")
    w2 = Window.partitionBy("c_nationkey").orderBy(F.round(F.col("c_acctbal") / 1000).desc())
    return table(spark, sf_dir, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w2).alias("rk"), F.dense_rank().over(w2).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w2), 9).alias("pr"))


@_query("SELECT l_partkey, l_extendedprice, round(cume_dist() OVER (PARTITION BY l_partkey ORDER BY l_extendedprice DESC), 9) AS above FROM lineitem")
def op_win_cdf(spark, sf_dir):
    """The empirical chance that a line item of the part costs at least as much."""
    w = Window.partitionBy("l_partkey").orderBy(F.col("l_extendedprice").desc())
    return table(spark, sf_dir, "lineitem").select("l_partkey", "l_extendedprice", F.round(F.cume_dist().over(w), 9).alias("above"))


@_query(f"WITH {o.SUPPLIERS}, {o.prefs(5)}, {o.intervals()} SELECT query_id, object_id, round(s_lo, 6) AS s_lo FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY s_lo DESC, object_id) AS r FROM ivs) WHERE r = 6")
def op_win_kth(spark, sf_dir):
    rows = intervals.intervals(views.supplier(spark, sf_dir).regions, prefs.generate(spark, 5, 3), 3)
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("s_lo").desc(), "object_id"))
    return rows.withColumn("r", place).where("r <= 6").where("r = 6").select("query_id", "object_id", F.round("s_lo", 6).alias("s_lo"))


@_query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_win_lag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(whole).alias("second"))


@_query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS mean3, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW), 4) AS hour FROM events")
def op_win_frames(spark, sf_dir):
    rows = table(spark, sf_dir, "events").withColumn("sec", F.unix_timestamp(F.date_trunc("second", F.col("ts"))) + F.when(F.date_format("ts", "SSSSSS") >= "500000", 1).otherwise(0))
    w = Window.partitionBy("user_id")
    return rows.select("event_id", F.round(F.avg("value").over(w.orderBy("ts", "event_id").rowsBetween(-2, 0)), 6).alias("mean3"), F.round(F.sum("value").over(w.orderBy("sec").rangeBetween(-3600, 0)), 4).alias("hour"))


@_query(f"SELECT o_orderkey, round({_NORM_PRICE}, 6) AS score FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk_certain(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20).select("o_orderkey", F.round((F.col("o_totalprice") - 1000.0) / 499000.0, 6).alias("score"))


@_query("SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 5")
def op_topk_per_group(spark, sf_dir):
    place = F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.col("c_acctbal").desc(), "c_custkey"))
    return table(spark, sf_dir, "customer").withColumn("r", place).where("r <= 5").select("c_nationkey", "c_custkey")


@_query("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 10")
def op_offset(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(10).limit(10).select("o_orderkey")


_SET = f"WITH {o.orders()}, {o.prefs(2)}, {o.intervals()}, {o.FLOORS}"


def _two(spark, sf_dir):
    db, p = views.orders(spark, sf_dir), prefs.generate(spark, 2, 3, 6)
    rows = intervals.intervals(db.regions, p, 3)
    cands = spatial.candidates(rows, spatial.floor(rows, p))
    return [cands.where(F.col("query_id") == q).select("object_id") for q in (1, 2)]


for _name, _f, _word in (("union", lambda a, b: a.union(b).distinct(), "UNION"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("except", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
    QUERIES[f"op_set_{_name}"] = lambda spark, sf_dir, f=_f: f(*_two(spark, sf_dir))
    SQL[f"op_set_{_name}"] = f"{_SET} SELECT object_id FROM cands WHERE query_id = 1 {_word} SELECT object_id FROM cands WHERE query_id = 2"


@_query(f"WITH {o.SUPPLIERS} SELECT object_id, round({o.norm('center')}, 6) AS size, round(exp(-radius), 6) AS e, round(atan2(center[2], center[1]), 6) AS angle, greatest(0.0::DOUBLE, least(1.0::DOUBLE, round(center[1] * 2 - 0.5, 6))) AS clamped FROM objs")
def op_fn_math(spark, sf_dir):
    c = F.col("center")
    return views.supplier(spark, sf_dir).regions.select("object_id", F.round(F.sqrt(dot(c, c, 3)), 6).alias("size"), F.round(F.exp(-F.col("radius")), 6).alias("e"), F.round(F.atan2(c[1], c[0]), 6).alias("angle"), F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.round(c[0] * 2 - 0.5, 6))).alias("clamped"))


@_query("SELECT s_suppkey, regexp_extract(t, '([0-9.]+)\\*bal', 1)::DOUBLE AS w1, regexp_extract(t, '([0-9.]+)\\*key', 1)::DOUBLE AS w2, lpad(s_suppkey::VARCHAR, 6, '0') AS code, split_part(s_name, '#', 2) AS tail FROM (SELECT *, '0.' || (s_suppkey % 9 + 1) || '*bal + 0.5*key' AS t FROM supplier)")
def op_fn_string(spark, sf_dir):
    """Weights out of a written preference, and formatted ids."""
    rows = table(spark, sf_dir, "supplier").withColumn("t", F.concat(F.lit("0."), (F.col("s_suppkey") % 9 + 1).cast("string"), F.lit("*bal + 0.5*key")))
    pick = lambda n: F.regexp_extract("t", rf"([0-9.]+)\*{n}", 1).cast("double")
    return rows.select("s_suppkey", pick("bal").alias("w1"), pick("key").alias("w2"), F.lpad(F.col("s_suppkey").cast("string"), 6, "0").alias("code"), F.split_part("s_name", F.lit("#"), F.lit(2)).alias("tail"))


@_query("SELECT o_orderkey, date_diff('day', o_orderdate::DATE, DATE '2002-01-01') AS age, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, round(0.0001::DOUBLE * date_diff('day', o_orderdate::DATE, DATE '2002-01-01'), 6) AS reach FROM orders")
def op_fn_date(spark, sf_dir):
    """How far an object may have moved since its last report: speed times staleness."""
    age = F.datediff(F.lit("2002-01-01").cast("date"), F.col("o_orderdate").cast("date"))
    return table(spark, sf_dir, "orders").select("o_orderkey", age.cast("long").alias("age"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.round(0.0001 * age, 6).alias("reach"))


@_query(f"WITH {o.SUPPLIERS} SELECT object_id, round(list_sort(center)[1], 6) AS least, round(list_sum(center), 6) AS total, round(0.5::DOUBLE * (center[1] + radius) - 0.5::DOUBLE * (center[2] - radius), 6) AS corner, len(list_filter(center, lambda x: x > 0.5)) AS over FROM objs")
def op_fn_array(spark, sf_dir):
    c, r = F.col("center"), F.col("radius")
    w = F.array(F.lit(0.5), F.lit(-0.5), F.lit(0.0))
    corner = box_corner(F.transform(c, lambda x: x - r), F.transform(c, lambda x: x + r), w, True)
    return views.supplier(spark, sf_dir).regions.select("object_id", F.round(F.sort_array(c)[0], 6).alias("least"), F.round(F.aggregate(c, F.lit(0.0), lambda a, x: a + x), 6).alias("total"), F.round(corner, 6).alias("corner"), F.size(F.filter(c, lambda x: x > 0.5)).cast("long").alias("over"))


@_query(f"WITH {o.SUPPLIERS} SELECT object_id, unnest(['a', 'b', 'c']) AS dim, round(unnest(center), 6) AS at FROM objs")
def op_fn_map(spark, sf_dir):
    named = F.map_from_arrays(F.array(F.lit("a"), F.lit("b"), F.lit("c")), F.col("center"))
    return views.supplier(spark, sf_dir).regions.select("object_id", F.explode(named).alias("dim", "x")).select("object_id", "dim", F.round("x", 6).alias("at"))


@_query("SELECT event_id, (props::JSON ->> 'k')::INTEGER AS k FROM events")
def op_fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@_query("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT 0.98::DOUBLE * max(o_totalprice) FROM orders) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def op_subquery(spark, sf_dir):
    return spark.sql(
        "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT CAST(0.98 AS DOUBLE) * max(o_totalprice) FROM {orders}) AND EXISTS (SELECT 1 FROM {items} WHERE l_orderkey = o_orderkey)",
        orders=table(spark, sf_dir, "orders"), items=table(spark, sf_dir, "lineitem"),
    )


_NATION_G = "gs AS (SELECT s_nationkey, list([greatest(0.0::DOUBLE, least(1.0::DOUBLE, (s_acctbal + 1000) / 11000))] ORDER BY s_suppkey) AS g FROM supplier GROUP BY s_nationkey)"


def _by_nation(spark, sf_dir):
    g = F.greatest(F.lit(0.0), F.least(F.lit(1.0), (F.col("s_acctbal") + 1000.0) / 11000.0))
    return table(spark, sf_dir, "supplier").select("s_nationkey", "s_suppkey", g.alias("g"))


@_query(f"WITH {_NATION_G}, p AS (SELECT s_nationkey, {o.fold('g', 3)} AS p FROM gs) SELECT s_nationkey, (j - 1)::INTEGER AS j, round(p[j], 6) AS p FROM p, range(1, 4) t(j)")
def op_udf_scalar(spark, sf_dir):
    rows = _by_nation(spark, sf_dir).groupBy("s_nationkey").agg(F.array_sort(F.collect_list(F.struct("s_suppkey", "g"))).alias("gs"))
    return rows.select("s_nationkey", F.posexplode(rankdp.count_poly_batches(3)(F.col("gs.g"))).alias("j", "p")).select("s_nationkey", "j", F.round("p", 6).alias("p"))


@_query(SQL["op_udf_scalar"])
def op_udaf_poly(spark, sf_dir):
    @F.pandas_udf("array<double>")
    def poly(g: pd.Series) -> list[float]:
        return rankdp.poly_of(g.to_numpy(float), 3).tolist()

    rows = _by_nation(spark, sf_dir).groupBy("s_nationkey").agg(poly("g").alias("p"))
    return rows.select("s_nationkey", F.posexplode("p").alias("j", "p")).select("s_nationkey", "j", F.round("p", 6).alias("p"))


@_query(
    f"WITH {_NATION_G}, b AS (SELECT s_nationkey, {o.bound_fold('list_transform(g, lambda x: [x[1] * 0.9, x[1]])', 3, 'endpoint')} AS b FROM gs) "
    "SELECT s_nationkey, m::INTEGER AS m, round(b[m], 6) AS lo, round(b[m + 3], 6) AS hi FROM b, range(1, 4) t(m)"
)
def op_udtf_bounds(spark, sf_dir):
    udfs.register(spark)
    rows = _by_nation(spark, sf_dir).groupBy("s_nationkey").agg(F.array_sort(F.collect_list(F.struct("s_suppkey", "g"))).alias("gs")).select("s_nationkey", F.col("gs.g").alias("hi"))
    return spark.sql("SELECT CAST(key AS INT) AS s_nationkey, m, round(lo, 6) AS lo, round(hi, 6) AS hi FROM rank_bounds_of(TABLE(SELECT s_nationkey, transform(hi, x -> x * 0.9D) AS g_lo, hi AS g_hi FROM {rows}), 3)", rows=rows)


@_query()
def op_udtf_samples(spark, sf_dir):
    udfs.register(spark)
    return spark.sql("SELECT object_id, sample_no, pos FROM {r} r, LATERAL ball_samples(r.object_id, r.center, r.radius, 20)", r=views.supplier(spark, sf_dir).regions)


@_query(f"SELECT o_orderkey FROM orders WHERE {o.h('o_orderkey::VARCHAR', 77)} < 0.1")
def op_sample(spark, sf_dir):
    return table(spark, sf_dir, "orders").where(uniform01(F.col("o_orderkey"), 77) < 0.1).select("o_orderkey")


@_query("SELECT source, lang, count(*) AS docs, round(avg(n_chars), 4) AS mean_chars, round(coalesce(avg(quality), 0), 6) AS good FROM documents LEFT JOIN labels USING (doc_id) GROUP BY source, lang")
def op_docs_rank(spark, sf_dir):
    joined = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", "n_chars").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id", "left")
    return joined.groupBy("source", "lang").agg(F.count(F.lit(1)).alias("docs"), F.round(F.avg("n_chars"), 4).alias("mean_chars"), F.round(F.coalesce(F.avg("quality"), F.lit(0)), 6).alias("good"))


@_query("SELECT c_custkey, c_nationkey, c_acctbal FROM customer WHERE c_acctbal > 0")
def op_sink_roundtrip(spark, sf_dir):
    """Written partitioned by nation to the shared folder, and read again."""
    import uuid

    from uncertain_rank.plans.shared import shared_folder

    path = f"{shared_folder(spark)}/roundtrip-{uuid.uuid4().hex}"
    table(spark, sf_dir, "customer").where("c_acctbal > 0").select("c_custkey", "c_nationkey", "c_acctbal").write.partitionBy("c_nationkey").parquet(path)
    return spark.read.schema("c_custkey long, c_acctbal double, c_nationkey int").parquet(path)


@_query()
def op_generated_source(spark, sf_dir):
    """The generator's object of every customer."""
    return files.generated(table(spark, sf_dir, "customer").select("c_custkey"))


@_query("SELECT count(*) AS n, count(*) FILTER (WHERE o_totalprice IS NULL) AS missing, min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders")
def op_observe(spark, sf_dir):
    return table(spark, sf_dir, "orders").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("o_totalprice").isNull()).alias("missing"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"))


