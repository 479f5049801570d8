"""Edge lists in files: Parquet, ORC, CSV, JSON and plain text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src long, dst long, w double"


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", delimiter: str = "\t", header: bool = False, weighted: bool = False) -> DataFrame:
    """``edges(src, dst, w)``; unweighted lists get weight 1. Lines starting with # are comments in text formats."""
    schema = SCHEMA if weighted else "src long, dst long"
    if fmt == "csv":
        df = spark.read.schema(schema).csv(path, sep=delimiter, header=header, comment="#")
    elif fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#") & (F.length(F.trim("value")) > 0))
        df = rows.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"), *([parts[2].cast("double").alias("w")] if weighted else []))
    elif fmt in ("parquet", "orc", "json"):
        df = spark.read.format(fmt).schema(schema).load(path)
    else:
        raise ValueError(f"unknown edge-list format {fmt!r}")
    return df if weighted else df.withColumn("w", F.lit(1).cast("long"))


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet", delimiter: str = "\t") -> None:
    writer = edges.write.mode("overwrite")
    if fmt == "csv":
        writer.csv(path, sep=delimiter)
    else:
        writer.format(fmt).save(path)


def write_bucketed(edges: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table bucketed and sorted by ``key``, so that joins on it need no shuffle."""
    edges.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
