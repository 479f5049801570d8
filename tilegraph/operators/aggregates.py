"""Aggregations, grouping sets, pivots and sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.sources.tables import table as t


def group_agg(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.sum("l_quantity").cast("long").alias("qty"), F.round(F.avg("l_quantity"), 6).alias("avg_qty"), F.min("l_extendedprice").alias("low"),
        F.max("l_extendedprice").alias("high"), F.count("*").alias("n"), F.count_distinct("l_partkey").alias("parts"),
    )


def partial_final(spark: SparkSession, d: str) -> DataFrame:
    """Two explicit levels with a salt, equal to one level."""
    first = t(spark, d, "lineitem").groupBy("l_suppkey", (F.col("l_orderkey") % 16).alias("salt")).agg(F.sum("l_quantity").alias("q"))
    return first.groupBy("l_suppkey").agg(F.sum("q").cast("long").alias("qty"))


def _customers(spark: SparkSession, d: str) -> DataFrame:
    c, n, r = t(spark, d, "customer"), t(spark, d, "nation"), t(spark, d, "region")
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))


def grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    _customers(spark, d).createOrReplaceTempView("gs_customers")
    return spark.sql("select c_mktsegment, r_name, count(*) as n from gs_customers group by grouping sets ((c_mktsegment, r_name), (r_name), ())")


def cube(spark: SparkSession, d: str) -> DataFrame:
    return _customers(spark, d).cube("c_mktsegment", "r_name").agg(F.count("*").alias("n"))


def rollup(spark: SparkSession, d: str) -> DataFrame:
    return _customers(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


def pivot(spark: SparkSession, d: str) -> DataFrame:
    ev = t(spark, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    return ev.groupBy("day").pivot("event_type", ["click", "purchase", "view"]).agg(F.count(F.lit(1))).na.fill(0)


def having(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 15")


def approx_distinct(spark: SparkSession, d: str) -> DataFrame:
    """Whether the sketch is within ten percent of the exact count."""
    a = t(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("e"))
    return a.select("e", (F.abs(F.col("a") - F.col("e")) * 10 <= F.col("e")).alias("close"))


def quantiles(spark: SparkSession, d: str) -> DataFrame:
    """Exact median quantity beside whether the sketch's is within one."""
    a = t(spark, d, "lineitem").agg(F.percentile("l_quantity", 0.5).alias("median"), F.percentile_approx("l_quantity", 0.5, 1000).alias("a"))
    return a.select("median", (F.abs(F.col("a") - F.col("median")) <= 1).alias("close"))
