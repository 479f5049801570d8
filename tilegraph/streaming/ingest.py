"""Tile generations from an edge stream, and their compaction."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.tiling import fill_tiles, pack


def ingest(edges: DataFrame, path: str, log: str, side: int, most: int) -> int:
    """Each micro-batch of ``edges(src, dst, w)`` becomes a packed generation ``path/generation=N``.

    Runs over what is available; a repeated batch overwrites its own generation.
    Returns the number of generations written by this run.
    """
    written = []

    def batch(df: DataFrame, n: int) -> None:
        if df.limit(1).count():
            clean = df.groupBy("src", "dst").agg(F.sum("w").alias("w"))
            pack(fill_tiles(clean, side, most).edges, weight="f64").write.mode("overwrite").parquet(f"{path}/generation={n}")
            written.append(n)

    edges.writeStream.option("checkpointLocation", log).trigger(availableNow=True).foreachBatch(batch).start().awaitTermination()
    return len(written)


def compact(spark: SparkSession, path: str, target: str, side: int, most: int) -> DataFrame:
    """All generations merged into one, repeated edges summed."""
    from tilegraph.tiling import decode

    flat = decode(spark.read.parquet(path).drop("generation")).groupBy("src", "dst").agg(F.sum("w").alias("w"))
    pack(fill_tiles(flat, side, most).edges, weight="f64").write.mode("overwrite").parquet(target)
    return spark.read.parquet(target)
