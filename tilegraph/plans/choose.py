"""Engine choice and capacity figures from catalog totals."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.layout import MOST_BROADCAST_BYTES


@dataclass
class Shape:
    vertices: int
    edges: int
    mirrors: int
    tiles: int

    @classmethod
    def of(cls, vertices: DataFrame, catalog: DataFrame) -> Shape:
        t = catalog.agg(F.sum("n_edges"), F.sum("n_vertices"), F.count("*")).first()
        return cls(vertices.count(), t[0] or 0, t[1] or 0, t[2])


def choose(shape: Shape, state_bytes: int = 16) -> str:
    """``small`` while the state can be broadcast, ``packed`` where a mirror serves several edges, else ``flat``."""
    if shape.vertices * state_bytes <= MOST_BROADCAST_BYTES:
        return "small"
    return "packed" if shape.edges >= 2 * shape.mirrors and shape.edges >= 10_000_000 else "flat"


def explain(shape: Shape, state_bytes: int = 16) -> dict[str, float]:
    """What a superstep moves at most, for each path."""
    return {
        "engine": choose(shape, state_bytes), "edges_per_mirror": shape.edges / max(1, shape.mirrors), "mirrors_per_vertex": shape.mirrors / max(1, shape.vertices),
        "gather_bytes": shape.mirrors * state_bytes, "edge_message_bytes": shape.edges * state_bytes, "broadcast_bytes": shape.vertices * state_bytes,
    }


def capacity(n_edges: float, bytes_per_edge: float, edges_per_vertex: float = 36.0, tile_bytes: float = 1.2e6, most_vertices: int = 65_536) -> dict[str, float]:
    """Figures of a graph too large to run here, by the same formulas."""
    tiles = n_edges * bytes_per_edge / tile_bytes
    return {
        "tile_bytes": n_edges * bytes_per_edge, "tiles": tiles, "vertices": n_edges / edges_per_vertex, "state_bytes": 8 * n_edges / edges_per_vertex,
        "gather_rows_at_most": tiles * most_vertices, "active_bitmap_bytes": tiles / 8,
    }
