"""Recursive-matrix graphs, generated partition by partition without driver state."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def rmat(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 1, percent: tuple[int, int, int, int] = (57, 19, 19, 5), clean: bool = True) -> DataFrame:
    """``edge_factor * 2**scale`` edges over ``2**scale`` vertices.

    Each level of an edge picks a quadrant by two hex digits' worth of an MD5 of
    (seed, edge, level), so any engine with MD5 can replay the graph. ``clean``
    drops loops and collapses repeated edges into a weight.
    """
    return drawn(spark.range(edge_factor << scale).select(F.col("id").alias("e")), scale, seed, percent, clean)


def drawn(edges: DataFrame, scale: int, seed: int = 1, percent: tuple[int, int, int, int] = (57, 19, 19, 5), clean: bool = True) -> DataFrame:
    """The edge of each row of ``edges(e)``, drawn by its key ``e`` as in ``rmat``; a row without a key is a loop."""
    a, b, c, _ = percent
    ends = [str(level).encode() for level in range(scale)]

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(0).to_pylist()
            begins = [f"{seed}:{e}:".encode() for e in keys]
            src, dst = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
            for level, end in enumerate(ends):
                q = np.fromiter((int.from_bytes(md5(k + end).digest()[:4]) % 100 for k in begins), np.int64, len(keys))
                src += (q >= a + b).astype(np.int64) << level
                dst += (((q >= a) & (q < a + b)) | (q >= a + b + c)).astype(np.int64) << level
            known = batch.column(0).is_valid().to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(src * known), pa.array(dst * known)], ["src", "dst"])

    out = edges.select("e").mapInArrow(draw, "src long, dst long")
    return out.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("w")) if clean else out.withColumn("w", F.lit(1).cast("long"))
