"""Tile files, their catalog and the source index."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_tiles(tiles: DataFrame, path: str, files: int = 8) -> None:
    """Packed tiles in walk order, so that a tile_id filter prunes files and row groups."""
    tiles.repartitionByRange(files, "tile_id").sortWithinPartitions("tile_id").write.mode("overwrite").parquet(path)


def read_tiles(spark: SparkSession, path: str, only: DataFrame | None = None, first: int | None = None, last: int | None = None) -> DataFrame:
    """Stored tiles; a pushed-down range and a semi-join with active ``only(tile_id)``."""
    tiles = spark.read.parquet(path)
    if first is not None:
        tiles = tiles.where(F.col("tile_id").between(first, last))
    return tiles if only is None else tiles.join(only, "tile_id", "left_semi")


def tile_catalog(tile_edges: DataFrame, index_bytes: int = 8) -> DataFrame:
    """(tile_id, n_edges, n_targets, n_vertices, enc, bytes), by aggregation alone."""
    from tilegraph.tiling.encode import body_bytes, choose

    n = tile_edges.groupBy("tile_id").agg(
        F.count("*").alias("n_edges"), F.count_distinct("lt").alias("n_targets"), (F.greatest(F.max("ls"), F.max("lt")) + 1).cast("long").alias("n_vertices")
    )
    e, t = F.col("n_edges"), F.col("n_targets")
    return n.withColumns({"enc": choose(e, t), "bytes": index_bytes * F.col("n_vertices") + body_bytes(e, t)})


def source_index(index: DataFrame, both: bool = False) -> DataFrame:
    """(id, tile_id) of the tiles a vertex sends from; with ``both`` also where it receives."""
    return (index if both else index.where("is_src")).select("id", "tile_id")
