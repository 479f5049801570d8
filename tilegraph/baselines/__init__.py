"""Other strategies for the same programs; results are equal, costs are not."""

from tilegraph.baselines.strategies import (
    cached_run,
    edge_stream_run,
    frontier_run,
    grid_run,
    pagerank_minimal,
    single_run,
    sorted_edges,
    spread_run,
    triplets_run,
    vertex_index_run,
)

__all__ = [
    "cached_run", "edge_stream_run", "frontier_run", "grid_run", "pagerank_minimal", "single_run", "sorted_edges", "spread_run", "triplets_run", "vertex_index_run",
]
