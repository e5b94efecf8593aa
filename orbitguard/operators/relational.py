"""Relational operators around the methods: joins, windows, grouping sets, set operations and functions on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from orbitguard.sources.graph import Graph, load


def edge_sets(a: Graph, b: Graph, op: str) -> DataFrame:
    """Union, intersection, difference or symmetric difference of two edge sets."""
    x, y = a.edges, b.edges
    return {"union": lambda: x.unionByName(y).distinct(), "intersect": lambda: x.intersect(y), "except": lambda: x.subtract(y), "symmetric": lambda: x.subtract(y).unionByName(y.subtract(x))}[op]()


# ---------------------------------------------------------------- over the tables

def filter_project(spark: SparkSession, d: str) -> DataFrame:
    t = load(spark, d, "part", "p_partkey", "p_brand")
    return t.filter(F.col("p_partkey").between(10, 500) & F.col("p_brand").like("Brand#1%") & ~F.col("p_partkey").isin(11, 13) & ~F.col("p_brand").eqNullSafe(None))


def join_semi(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "customer", "c_custkey").join(load(spark, d, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


def join_anti(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part", "p_partkey").join(load(spark, d, "lineitem", "l_partkey", "l_quantity").filter("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_anti")


def join_full(spark: SparkSession, d: str) -> DataFrame:
    a = load(spark, d, "customer", "c_nationkey").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = load(spark, d, "supplier", "s_nationkey").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full_outer")


def join_range(spark: SparkSession, d: str) -> DataFrame:
    """Orders by size band: a range join with a table of few bands, which is broadcast."""
    bands = spark.createDataFrame([(0, 0.0, 10.0), (1, 10.0, 25.0), (2, 25.0, 1000.0)], "band int, low double, high double")
    t = load(spark, d, "lineitem", "l_quantity")
    return t.join(F.broadcast(bands), (F.col("l_quantity") >= F.col("low")) & (F.col("l_quantity") < F.col("high"))).groupBy("band").agg(F.count("*").alias("n"))


def asof(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """left(by, at, ...) with the last value of right(by, at, value) at or before at: both in one stream a key, no pair is made."""
    own = [c for c in left.columns if c not in (by, at)]
    a = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1))
    b = right.select(by, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    for c in own:
        b = b.withColumn(c, F.lit(None).cast(left.schema[c].dataType))
    last = F.last("_v", ignorenulls=True).over(Window.partitionBy(by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0))
    return a.unionByName(b).withColumn(value, last).filter("_side = 1").select(by, at, *own, value)


def asof_events(spark: SparkSession, d: str) -> DataFrame:
    """Each purchase-like event with the user's last earlier event of another kind."""
    e = load(spark, d, "events", "event_id", "ts", "user_id", "event_type")
    out = asof(e.filter("event_type <> 'click'").select("user_id", "ts", "event_id"), e.filter("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("last_click")), "user_id", "ts", "last_click")
    return out.select("event_id", F.coalesce("last_click", F.lit(-1)).alias("last_click"))


def interval_events(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of events of one user within five minutes: an equi-join on the user and the five-minute slot, each event also in the slot before."""
    e = load(spark, d, "events", "event_id", "ts", "user_id").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp"))).withColumn("slot", F.floor(F.col("s") / 300))
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.explode(F.array("slot", F.col("slot") + 1)).alias("slot"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), "slot")
    within = (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("INTERVAL 5 MINUTES")) & (F.col("a") != F.col("b"))
    return a.join(b, ["user_id", "slot"]).filter(within).select("a", "b")


def events_hourly(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events", "ts", "event_type")
    return e.groupBy(F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:00").alias("hour"), "event_type").agg(F.count("*").alias("n"))


def events_props(spark: SparkSession, d: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    return load(spark, d, "events", "event_type", "props").groupBy("event_type").agg(F.sum(k).cast("long").alias("k_sum"), F.min(k).alias("k_min"), F.max(k).alias("k_max"), F.count(k).alias("n"))


def window_lag(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load(spark, d, "events", "event_id", "ts", "user_id")
    return e.select("event_id", F.lag("event_id", 1, -1).over(w).alias("before"), F.lead("event_id", 1, -1).over(w).alias("after"))


def window_ntile(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("n_regionkey").orderBy("n_nationkey")
    return load(spark, d, "nation", "n_nationkey", "n_regionkey").select("n_nationkey", F.ntile(2).over(w).alias("half"), F.percent_rank().over(w).alias("place"))


def window_range(spark: SparkSession, d: str) -> DataFrame:
    """Lines of a part within two units of quantity."""
    w = Window.partitionBy("l_partkey").orderBy("l_quantity").rangeBetween(-2, 2)
    return load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").select("l_orderkey", "l_partkey", "l_quantity", F.count("*").over(w).alias("near"))




TABLE_QUERIES = {
    "filter_project": (filter_project, "SELECT p_partkey, p_brand FROM part WHERE p_partkey BETWEEN 10 AND 500 AND p_brand LIKE 'Brand#1%' AND p_partkey NOT IN (11, 13) AND p_brand IS NOT NULL"),
    "join_semi": (join_semi, "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)"),
    "join_anti": (join_anti, "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 49)"),
    "join_full": (join_full, "SELECT k, customers, suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier GROUP BY 1) USING (k)"),
    "join_range": (join_range, "SELECT CAST(CASE WHEN l_quantity < 10 THEN 0 WHEN l_quantity < 25 THEN 1 ELSE 2 END AS INTEGER) AS band, count(*) AS n FROM lineitem GROUP BY 1"),
    "asof_events": (asof_events, "SELECT event_id, coalesce(last_click, -1) AS last_click FROM (SELECT * FROM events WHERE event_type <> 'click') a ASOF LEFT JOIN (SELECT user_id, ts, event_id AS last_click FROM events WHERE event_type = 'click') b ON a.user_id = b.user_id AND a.ts >= b.ts"),
    "interval_events": (interval_events, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 5 MINUTE AND x.event_id <> y.event_id"),
    "events_hourly": (events_hourly, "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:00') AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
    "events_props": (events_props, "SELECT event_type, CAST(sum(k) AS BIGINT) AS k_sum, min(k) AS k_min, max(k) AS k_max, count(k) AS n FROM (SELECT event_type, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events) GROUP BY 1"),
    "window_lag": (window_lag, "SELECT event_id, lag(event_id, 1, -1) OVER w AS before, lead(event_id, 1, -1) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
    "window_ntile": (window_ntile, "SELECT n_nationkey, CAST(ntile(2) OVER w AS INTEGER) AS half, percent_rank() OVER w AS place FROM nation WINDOW w AS (PARTITION BY n_regionkey ORDER BY n_nationkey)"),
    "window_range": (window_range, "SELECT l_orderkey, l_partkey, l_quantity, count(*) OVER (PARTITION BY l_partkey ORDER BY l_quantity RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM lineitem"),
}


# ---------------------------------------------------------------- over a graph and its cells

def _tagged(g: Graph, cells: DataFrame) -> DataFrame:
    size = cells.groupBy("cell").agg(F.count("*").alias("size"))
    bucket = F.when(F.col("size") == 1, "single").when(F.col("size") < 5, "small").otherwise("large")
    return cells.join(size, "cell").select((F.col("id") % 16).cast("int").alias("tag"), bucket.alias("bucket"), "id")


def _grouped(kind: str):
    def run(g: Graph, cells: DataFrame) -> DataFrame:
        t = _tagged(g, cells)
        by = {"rollup": t.rollup, "cube": t.cube}[kind]("tag", "bucket") if kind != "sets" else t.groupingSets([["tag"], ["bucket"]], "tag", "bucket")
        return by.agg(F.count("*").alias("n")).select(F.coalesce("tag", F.lit(-1)).alias("tag"), F.coalesce("bucket", F.lit("all")).alias("bucket"), "n")

    return run


def window_rank(g: Graph, cells: DataFrame) -> DataFrame:
    size = cells.groupBy("cell").agg(F.count("*").alias("size"))
    w = Window.orderBy(F.desc("size"))  # one row a cell
    return size.select("cell", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"))


def window_cumsum(g: Graph, cells: DataFrame) -> DataFrame:
    size = cells.groupBy("cell").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("cells"))
    return size.select("size", "cells", F.sum("cells").over(Window.orderBy("size").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))


def colour_count(g: Graph, cells: DataFrame) -> DataFrame:
    return cells.agg(F.count_distinct("cell").alias("cells"), F.count("*").alias("vertices"))


def percentiles(g: Graph, cells: DataFrame) -> DataFrame:
    d = g.arcs.groupBy("src").agg(F.count("*").alias("f"))
    return d.agg(F.percentile("f", F.lit(0.9)).alias("p90"), F.percentile("f", F.lit(0.99)).alias("p99"))


_TAGGED = "(SELECT CAST(p.id % 16 AS INTEGER) AS tag, CASE WHEN st.size = 1 THEN 'single' WHEN st.size < 5 THEN 'small' ELSE 'large' END AS bucket FROM p JOIN st ON p.cell = st.cell)"

CELL_QUERIES = {
    "rollup_cells": (_grouped("rollup"), f"SELECT coalesce(tag, -1) AS tag, coalesce(bucket, 'all') AS bucket, n FROM (SELECT tag, bucket, count(*) AS n FROM {_TAGGED} GROUP BY ROLLUP (tag, bucket))"),
    "cube_cells": (_grouped("cube"), f"SELECT coalesce(tag, -1) AS tag, coalesce(bucket, 'all') AS bucket, n FROM (SELECT tag, bucket, count(*) AS n FROM {_TAGGED} GROUP BY CUBE (tag, bucket))"),
    "grouping_sets_cells": (_grouped("sets"), f"SELECT coalesce(tag, -1) AS tag, coalesce(bucket, 'all') AS bucket, n FROM (SELECT tag, bucket, count(*) AS n FROM {_TAGGED} GROUP BY GROUPING SETS ((tag), (bucket)))"),
    "window_rank": (window_rank, "SELECT cell, CAST(rank() OVER (ORDER BY size DESC) AS INTEGER) AS rank, CAST(dense_rank() OVER (ORDER BY size DESC) AS INTEGER) AS dense FROM st"),
    "window_cumsum": (window_cumsum, "SELECT size, count(*) AS cells, CAST(sum(count(*)) OVER (ORDER BY size) AS BIGINT) AS upto FROM st GROUP BY size"),
    "colour_count": (colour_count, "SELECT count(DISTINCT cell) AS cells, count(*) AS vertices FROM p"),
    "degree_percentiles": (percentiles, "SELECT quantile_cont(f, 0.9) AS p90, quantile_cont(f, 0.99) AS p99 FROM dg WHERE f > 0"),
}
