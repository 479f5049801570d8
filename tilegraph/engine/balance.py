"""Splitting large tiles into parts with separate outputs."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def best_part_edges(min_edges: float, rate_min: float, rate_max: float, buffers: int, workers: int) -> float:
    """Edges of a large tile that take as long as the other buffers' smallest tiles, spread over the workers."""
    return min_edges / rate_min * buffers / workers * rate_max


def n_parts(n_edges: int, best: float) -> int:
    return max(1, math.ceil(n_edges / best))


def parts_column(n_edges: Column, best: float, factor: int = 1) -> Column:
    return F.greatest(F.lit(1), F.ceil(n_edges / F.lit(best)) * factor).cast("long")


def split_tiles(catalog: DataFrame, policy: str = "formula", best: float = 65_536.0, factor: int = 1) -> DataFrame:
    """(tile_id, part, from_edge, to_edge): disjoint edge ranges that cover each tile.

    ``none`` keeps one part; ``factor`` multiplies the formula's parts for the
    over-split comparison, up to one part an edge.
    """
    n = F.lit(1).cast("long") if policy == "none" else F.least(parts_column(F.col("n_edges"), best, factor), F.col("n_edges"))
    parts = catalog.select("tile_id", "n_edges", n.alias("n_parts"))
    rows = parts.select("tile_id", "n_edges", "n_parts", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n_parts") - 1)).alias("part"))
    return rows.select("tile_id", "part", "n_parts", F.expr("part * n_edges div n_parts").alias("from_edge"), F.expr("(part + 1) * n_edges div n_parts").alias("to_edge"))


def with_parts(tile_edges: DataFrame, parts: DataFrame) -> DataFrame:
    """Tile edges with the part that runs them."""
    n = parts.groupBy("tile_id").agg(F.max("n_parts").alias("n_parts"), F.max("to_edge").alias("n_edges"))
    met = tile_edges.join(n, "tile_id")
    return met.withColumn("part", F.expr("((seq + 1) * n_parts - 1) div n_edges")).drop("n_parts", "n_edges")


def sample_rates(tiles: DataFrame, fraction: float = 0.001, seed: int = 1) -> dict[str, float]:
    """Edges a second of small and of large tiles, from a timed decode of a sample."""
    from tilegraph.tiling.encode import unpack_arrays

    def timed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = []
        for b in batches:
            for r in b.to_pylist():
                began = time.perf_counter()
                unpack_arrays(r["enc"], r["src"], r["tgt"], r["cnt"], r["wt"], r["n_edges"], r["wkind"])
                rows.append((r["n_edges"], time.perf_counter() - began))
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.float64())], names=["n", "s"])

    seen = tiles.sample(fraction, seed).mapInArrow(timed, "n long, s double")
    half = seen.agg(F.percentile_approx("n", 0.5)).first()[0] or 1
    small, large = (seen.where(c).agg(F.sum("n") / F.sum("s")).first()[0] or 0.0 for c in (F.col("n") <= half, F.col("n") >= half))
    return {"rate_min": small, "rate_max": large}
