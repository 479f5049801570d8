"""Stream forms of the event operators, run to the end of what is there."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.graph import checkpointed
from tilegraph.operators.windows import windowed
from tilegraph.sources.tables import micros

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def shared_folder(spark: SparkSession, name: str) -> str:
    """A fresh folder beside the checkpoints, which all executors share."""
    checkpointed(spark.range(1))
    return f"{spark.sparkContext.getCheckpointDir()}/{name}-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a streaming query over all available input and read back what it wrote.

    Append mode goes to Parquet files; complete and update keep each batch's rows
    under its number and the last value of each batch file is read.
    """
    spark = stream.sparkSession
    root = shared_folder(spark, "stream")
    writer = stream.writeStream.option("checkpointLocation", f"{root}/log").trigger(availableNow=True).outputMode(mode)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{root}/out").start()
    else:
        query = writer.foreachBatch(lambda df, batch: df.write.mode("overwrite").parquet(f"{root}/out" if mode == "complete" else f"{root}/out/batch={batch}")).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out")


def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts by hour and type; complete mode, equal to the batch form."""
    return drained(windowed(event_stream(spark, sf_dir), "1 hour"), "complete")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event once, with state bounded by the watermark."""
    s = event_stream(spark, sf_dir).withWatermark("ts", "30 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(s.select("event_id", "user_id"))


def late_rows(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """Windowed counts that close once the watermark has passed them; later rows are dropped."""
    s = event_stream(spark, sf_dir).withWatermark("ts", delay)
    return drained(s.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(micros("w.start").alias("start_us"), "n"))


def enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream to static join: events with the customer of the same number, where there is one."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    s = event_stream(spark, sf_dir)
    return drained(s.join(c, s.user_id == c.c_custkey, "left").select("event_id", "c_mktsegment"))


def clicks_then_purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream to stream join: a user's purchases within ten minutes after a click."""
    a = event_stream(spark, sf_dir).where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("c")).withWatermark("c", "1 hour")
    b = event_stream(spark, sf_dir).where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"), F.col("ts").alias("p")).withWatermark("p", "1 hour")
    on = (F.col("user_id") == F.col("u2")) & (F.col("p") >= F.col("c")) & (F.col("p") <= F.col("c") + F.expr("interval 10 minutes"))
    return drained(a.join(b, on).select("click", "purchase"))


def running_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per user, events seen and the last type, in state kept between batches."""

    def step(key, batches, state):
        n = state.get[0] if state.exists else 0
        last = state.get[1] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        n, last = n + len(rows), rows["event_type"].iloc[-1] if len(rows) else last
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last_type": [last]})

    s = event_stream(spark, sf_dir).groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, last_type string", "n long, last string", "update", "NoTimeout")
    out = drained(s, "update")
    return out.groupBy("user_id").agg(F.max_by(F.struct("n", "last_type"), "n").alias("x")).select("user_id", "x.n", "x.last_type")
