"""Who works on a tile and who owns a vertex."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def round_robin(tile_id: Column, workers: int) -> Column:
    """Tiles are dealt in walk order, so every worker's list keeps the order."""
    return tile_id % workers


def stripe_of(vertex: Column, stripe_len: int, owners: int) -> Column:
    """Interleaved ranges of ids."""
    return F.pmod(F.floor(vertex / stripe_len), F.lit(owners)).cast("int")


def range_of(vertex: Column, max_id: int, owners: int) -> Column:
    """Contiguous ranges of ids, for comparison."""
    return F.least(F.floor(vertex * owners / (max_id + 1)), F.lit(owners - 1))


def by_owner(df: DataFrame, owner: str, owners: int) -> DataFrame:
    """One partition per owner, without hashing two owners together."""
    return df.repartitionById(owners, F.col(owner).cast("int"))
