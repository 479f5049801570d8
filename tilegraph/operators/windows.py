"""Ranks, neighbours in order, frames, sorts, top-k and event-time windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.sources.tables import micros
from tilegraph.sources.tables import table as t


def _by_customer():
    return Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")


def rank(spark: SparkSession, d: str) -> DataFrame:
    o = t(spark, d, "orders").withColumn("r", F.row_number().over(_by_customer())).withColumn("k", F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderstatus")))
    return o.select("o_orderkey", "r", "k")


def ntile(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "orders").select("o_orderkey", F.ntile(4).over(_by_customer()).alias("quarter"))


def lag_lead(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.datediff(F.lead("o_orderdate").over(w), "o_orderdate").cast("long").alias("gap_days"))


def frame_rows(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return t(spark, d, "events").select("event_id", F.count("*").over(w).alias("n"), F.min("event_id").over(w).alias("first_id"))


def frame_range(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy(micros("ts")).rangeBetween(-3_600_000_000, 0)
    return t(spark, d, "events").select("event_id", F.count("*").over(w).alias("n_hour"))


def sort_all(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy("o_totalprice", "o_orderkey")


def topk(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


def topk_group(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(spark, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_custkey", "o_orderkey", "r")


def tumbling(spark: SparkSession, d: str) -> DataFrame:
    return windowed(t(spark, d, "events"), "1 hour")


def windowed(events: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """Counts by event-time window and type; the same call serves batch and stream."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(micros("w.start").alias("start_us"), "event_type", "n")


def sliding(spark: SparkSession, d: str) -> DataFrame:
    return windowed(t(spark, d, "events"), "2 hours", "1 hour")


def session(spark: SparkSession, d: str) -> DataFrame:
    g = t(spark, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", micros("w.start").alias("start_us"), "n")
