"""The seven graph algorithms, their variants and exact counterparts."""

from tilegraph.algorithms.belief import belief_propagation
from tilegraph.algorithms.core import bfs, pagerank, pagerank_exact, spmv, sssp, wcc
from tilegraph.algorithms.triangles import triangles_exact, triangles_minhash

__all__ = ["belief_propagation", "bfs", "pagerank", "pagerank_exact", "spmv", "sssp", "triangles_exact", "triangles_minhash", "wcc"]
