"""Registered variants and sweeps: other executions of the same result, and measures as a parameter moves."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph import baselines as bl
from tilegraph import graph as gr
from tilegraph import measures as ms
from tilegraph.algorithms import belief, core, triangles
from tilegraph.engine import balance
from tilegraph.engine.checkpoint import Snapshots
from tilegraph.engine.layout import StoredTiles
from tilegraph.engine.run import run
from tilegraph.functions.register import register
from tilegraph.graph import Graph, checkpointed, compact_ids, degrees, symmetrise, vertex_meta
from tilegraph.plans.choose import Shape, explain
from tilegraph.sources import derive
from tilegraph.sources.tables import table
from tilegraph.streaming.events import shared_folder
from tilegraph.tiling import build_index, fill_tiles, pack, tile_catalog

SIDE, MOST = 256, 512
#: Edges a part, chosen so that some tiles of the tests split and others do not.
BEST = 209.8
LIMITS = (128, 512, 2048)
ROUNDS = (4, 16, 64)
POTENTIAL = [[0.8, 0.2], [0.3, 0.7]]

Query = Callable[[SparkSession, str], DataFrame]


def _graph(s: SparkSession, d: str, name: str = "part_chain") -> Graph:
    edges = checkpointed(derive.GRAPHS[name](s, d))
    return Graph(edges, checkpointed(vertex_meta(edges)))


def _tiles(s: SparkSession, d: str, name: str = "part_chain", side: int = SIDE, most: int = MOST, **how):
    return fill_tiles(derive.GRAPHS[name](s, d), side, most, **how)


def _named(state: DataFrame, name: str) -> DataFrame:
    return state.select("id", F.col("cur").alias(name))


def _stacked(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


# --- the same results by other executions -----------------------------------------------


def pagerank_unmerged(s, d):
    """Every edge message travels: no merge inside the tile."""
    return _named(core.pagerank_exact(_graph(s, d), 10, tiles=_tiles(s, d), local_merge=False).state, "rank")


def pagerank_resumed(s, d):
    """Stopped after four steps, resumed from the last complete snapshot."""
    g, kept = _graph(s, d), Snapshots(shared_folder(s, "snapshots"))
    core.pagerank_exact(g, 4, snapshots=kept)
    return _named(core.pagerank_exact(g, 10, resume=kept.resume(s)).state, "rank")


def pagerank_unit_k(s, d):
    return _named(core.pagerank(_graph(s, d), iters=5).state, "r").select("id", F.round("r", 6).alias("rank"))


def bfs_all_tiles(s, d):
    """Without selective scheduling: each step reads every tile."""
    g, tiles = _graph(s, d, "supply_web"), _tiles(s, d, "supply_web", side=4096)
    return _named(core.bfs(g, [0], tiles=tiles, selective=False).state, "level")


def bfs_packed(s, d):
    g, tiles = _graph(s, d), _tiles(s, d)
    return _named(core.bfs(g, [0], tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges)), engine="packed", selective=False).state, "level")


def bfs_gather_apply_scatter(s, d):
    """The same search written in the gather-apply-scatter form."""
    at = F.col("id") == 0
    program = core.EdgeProgram.from_gas("bfs_gas", F.when(at, 0), F.col("x") + 1, "min", F.least("cur", "msg"), at, lambda x, w: x + 1)
    return _named(run(_graph(s, d), program, 1000).state, "level")


def wcc_tiles(s, d):
    g, tiles = _graph(s, d, "conv_chain"), _tiles(s, d, "conv_chain", side=4096, most=128)
    return _named(core.wcc(g, tiles=tiles).state, "label")


def wcc_packed(s, d):
    g, tiles = _graph(s, d, "conv_chain"), _tiles(s, d, "conv_chain", side=4096, most=128)
    return _named(core.wcc(g, tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges)), engine="packed", selective=False).state, "label")


def sssp_tiles(s, d):
    return _named(core.sssp(_graph(s, d), 0, tiles=_tiles(s, d)).state, "dist")


def spmv_packed(s, d):
    tiles = _tiles(s, d)
    x = table(s, d, "part").select(F.col("p_partkey").alias("id"), F.round(F.col("p_retailprice") * 100).cast("long").alias("x"))
    return _named(core.spmv(_graph(s, d), x, tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges)), engine="packed").state, "y")


def spmv_normalised(s, d):
    """Three products in doubles, each divided by its largest magnitude."""
    ones = table(s, d, "part").select(F.col("p_partkey").alias("id"), F.lit(1.0).alias("x"))
    return _named(core.spmv(_graph(s, d), ones, 3, normalise=True, kind="double").state, "y").select("id", F.round("y", 6).alias("y"))


def pagerank_split(s, d):
    """Tiles cut into parts of at most 200 edges, each with its own gather and output."""
    return _named(core.pagerank_exact(_graph(s, d), 10, tiles=_tiles(s, d), part_edges=200).state, "rank")


def pagerank_over_split(s, d):
    """Ten times as many parts."""
    return _named(core.pagerank_exact(_graph(s, d), 10, tiles=_tiles(s, d), part_edges=20).state, "rank")


def sssp_split_packed(s, d):
    """Packed parts, with exact long weights."""
    tiles = _tiles(s, d)
    return _named(core.sssp(_graph(s, d), 0, tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges, part_edges=200)), engine="packed", part_edges=200).state, "dist")


def bfs_split(s, d):
    return _named(core.bfs(_graph(s, d), [0], tiles=_tiles(s, d), part_edges=200).state, "level")


def wcc_split(s, d):
    return _named(core.wcc(_graph(s, d, "conv_chain"), tiles=_tiles(s, d, "conv_chain", side=4096, most=128), part_edges=50).state, "label")


def spmv_split(s, d):
    x = table(s, d, "part").select(F.col("p_partkey").alias("id"), F.round(F.col("p_retailprice") * 100).cast("long").alias("x"))
    return _named(core.spmv(_graph(s, d), x, tiles=_tiles(s, d), part_edges=200).state, "y")


def pagerank_striped(s, d):
    """State and index lie by owners of interleaved ranges of 16 ids."""
    return _named(core.pagerank_exact(_graph(s, d), 10, tiles=StoredTiles.of(_tiles(s, d), stripes=(16, 64))).state, "rank")


def bfs_striped(s, d):
    return _named(core.bfs(_graph(s, d), [0], tiles=StoredTiles.of(_tiles(s, d), stripes=(16, 64))).state, "level")


def pagerank_held(s, d):
    """No checkpoint until the end: states are held in executor storage."""
    return _named(core.pagerank_exact(_graph(s, d), 10, checkpoint_every=None).state, "rank")


def bfs_held(s, d):
    return _named(core.bfs(_graph(s, d), [0], checkpoint_every=None).state, "level")


def pagerank_snapshots_beside(s, d):
    """Snapshots are written while the next step runs; resumed from the last."""
    g, kept = _graph(s, d), Snapshots(shared_folder(s, "snapshots"), beside=True)
    core.pagerank_exact(g, 4, snapshots=kept)
    return _named(core.pagerank_exact(g, 10, resume=kept.resume(s)).state, "rank")


def bp_tiles(s, d):
    """The ten-state propagation as an edge program on tiles."""
    e = checkpointed(derive.user_relay(s, d).select("src", "dst", F.lit(0.3).alias("w")))
    v = checkpointed(vertex_meta(e))
    priors = v.select("id", F.expr("transform(sequence(0, 9), i -> if(i = id % 10, 0.55D, 0.05D))").alias("prior"))
    return belief.long_form(belief.belief_on_tiles(Graph(e, v), priors, 10, tiles=fill_tiles(e, SIDE, MOST)), 6)


def triangles_tiles(s, d):
    """The triangle estimate as two supersteps on tiles of the simple undirected graph."""
    e = checkpointed(gr.canonical_undirected(derive.part_chain(s, d)).select(F.col("u").alias("src"), F.col("v").alias("dst"), F.lit(1).cast("long").alias("w")))
    return triangles.triangles_on_tiles(Graph(e, checkpointed(vertex_meta(e))), 4, tiles=fill_tiles(e, SIDE, MOST))


def _walked(walk: str, algorithm: str) -> Query:
    """An algorithm on tiles of one walk."""

    def q(s, d):
        g, tiles = _graph(s, d), _tiles(s, d, walk=walk)
        if algorithm == "pagerank":
            return _named(core.pagerank_exact(g, 10, tiles=tiles).state, "rank")
        if algorithm == "bfs":
            return _named(core.bfs(g, [0], tiles=tiles).state, "level")
        chain = _tiles(s, d, "conv_chain", side=4096, most=128, walk=walk)
        return _named(core.wcc(_graph(s, d, "conv_chain"), tiles=chain).state, "label")

    return q


# --- further programs ---------------------------------------------------------------------


def _in_degrees(g: Graph) -> DataFrame:
    program = core.EdgeProgram("in_degree", F.lit(0), F.lit(1), F.col("x"), "sum", F.coalesce("msg", F.lit(0)), lambda x, w: x, always_active=True)
    return run(g, program, 1, "fixed").state


def in_degree_program(s, d):
    return _named(_in_degrees(_graph(s, d)), "in_deg")


def largest_label(s, d):
    """The largest id from which a path leads to the vertex, itself included."""
    program = core.EdgeProgram("largest", F.col("id"), F.col("cur"), F.col("x"), "max", F.greatest("cur", "msg"), lambda x, w: x)
    return _named(run(_graph(s, d, "conv_chain"), program, 1000).state, "label")


def three_hop_reach(s, d):
    return core.bfs(_graph(s, d, "supply_web"), [0], max_depth=3).state.where("cur is not null").groupBy(F.col("cur").alias("hop")).agg(F.count("*").alias("vertices"))


def bp_matrix(s, d):
    """Two states under a full potential matrix."""
    e = derive.user_relay(s, d)
    prior = F.when(F.col("id") % 2 == 0, F.array(F.lit(0.7), F.lit(0.3))).otherwise(F.array(F.lit(0.4), F.lit(0.6)))
    v = degrees(e).select("id", prior.alias("prior"))
    return belief.long_form(belief.belief_propagation(e, v, 2, POTENTIAL, iters=2), 6)


def bp_without_reverse(s, d):
    """Exact on the conversation paths: a sender leaves out what the receiver told it."""
    e = symmetrise(derive.conv_chain(s, d)).select("src", "dst", F.lit(0.8).alias("w"))
    v = degrees(e).select("id", F.when(F.col("id") % 1000 == 0, F.array(F.lit(0.9), F.lit(0.1))).otherwise(F.array(F.lit(0.5), F.lit(0.5))).alias("prior"))
    return belief.long_form(belief.belief_propagation(e, v, 2, iters=8, exclude_reverse=True), 6)


# --- baselines on components and search --------------------------------------------------


def _wcc_by(call, **how) -> Query:
    return lambda s, d: _named(call(_graph(s, d, "page_link"), core.wcc_program(), **how).state, "label")


def _bfs_by(call, **how) -> Query:
    return lambda s, d: _named(call(_graph(s, d), core.bfs_program([0]), **how).state, "level")


# --- measures as a parameter moves -----------------------------------------------------------


def _sizes(tiles, index_bytes: int = 8) -> DataFrame:
    return ms.size_report(tile_catalog(tiles.edges, index_bytes)).select("tiles", "edges", "mirrors", "bytes", "reduction")


def sizes_by_graph(s, d):
    return _stacked([_sizes(_tiles(s, d, name, side)).withColumn("graph", F.lit(name)) for name, side in (("part_chain", SIDE), ("user_relay", SIDE), ("supply_web", 4096))])


def sizes_by_limit(s, d):
    """More vertices a tile: fewer tiles, fewer mirrors."""
    return _stacked([_sizes(_tiles(s, d, most=most)).withColumn("most", F.lit(most)) for most in LIMITS])


def sizes_short_index(s, d):
    """Four-byte ids in the tile index."""
    return _sizes(_tiles(s, d), 4)


def plain_sizes(s, d):
    """Edge list and compressed rows of the whole graph, without tiles."""
    g = _graph(s, d)
    n = g.edges.agg(F.count("*").alias("edges")).crossJoin(g.vertices.agg(F.count("*").alias("vertices")))
    return n.select("edges", "vertices", F.expr("8 * edges").alias("raw_bytes"), F.expr("8 * edges + 8 * (vertices + 1)").alias("row_bytes"))


def split_partials(s, d):
    """Partial results a step sends under each split policy."""
    tiles = _tiles(s, d)
    cat = tile_catalog(tiles.edges)
    out = []
    for name, policy, factor in (("one", "none", 1), ("formula", "formula", 1), ("ten_fold", "formula", 10)):
        parted = balance.with_parts(tiles.edges, balance.split_tiles(cat, policy, BEST, factor))
        out.append(parted.select("tile_id", "part", "dst").distinct().agg(F.count("*").alias("partials")).withColumn("policy", F.lit(name)))
    return _stacked(out)


def burst_ranges(s, d):
    """Most updates an owner of contiguous ids gets from four consecutive tiles."""
    return ms.burst(build_index(_tiles(s, d).edges), F.expr("id div 500"), 4)


def triangle_error_by_rounds(s, d):
    e = derive.user_relay(s, d)
    return _stacked([triangles.triangles_minhash(e, r).agg(F.expr("sum(estimate) div 3000").alias("estimate")).withColumn("rounds", F.lit(r)) for r in ROUNDS])


def engine_explain(s, d):
    """What a superstep moves at most on each path, and the path chosen."""
    shape = Shape.of(_graph(s, d).vertices, tile_catalog(_tiles(s, d).edges))
    e = explain(shape)
    return s.createDataFrame([(e["engine"], e["gather_bytes"], e["edge_message_bytes"], e["broadcast_bytes"])], "engine string, gather_bytes long, edge_message_bytes long, broadcast_bytes long")


# --- reading results, edge sets, SQL functions ----------------------------------------------


def pagerank_topk(s, d):
    return _named(gr.topk(core.pagerank_exact(_graph(s, d), 10).state, "cur", 10), "rank")


def level_histogram(s, d):
    return gr.histogram(_named(core.bfs(_graph(s, d), [0]).state, "level"), "level")


def rank_with_brand(s, d):
    ranks = _named(core.pagerank_exact(_graph(s, d), 10).state, "rank")
    return gr.join_attributes(ranks, table(s, d, "part").select("p_partkey", "p_brand"), "p_partkey").select("id", "rank", "p_brand")


def _edge_sets(combine) -> Query:
    def q(s, d):
        e = derive.part_chain(s, d)
        return combine(e, gr.reverse(e))

    return q


def symmetrised(s, d):
    return symmetrise(derive.part_chain(s, d))


def reversed_edges(s, d):
    return gr.reverse(derive.part_chain(s, d))


def cleaned_edges(s, d):
    """Loops dropped and repeats summed in a list that has both."""
    return gr.clean_edges(derive.part_steps(s, d), loops="drop")


def compact_mapping(s, d):
    _, mapping = compact_ids(derive.page_link(s, d))
    return mapping.groupBy().agg(F.count("*").alias("ids"))


def curve_by_sql_function(s, d):
    register(s)
    from tilegraph.catalog_queries import chain_blocks

    blocks, order = chain_blocks(s, d)
    return blocks.withColumn("d", F.expr(f"hilbert_index(bi, bj, {order})"))


def queries() -> dict[str, Query]:
    named = (
        pagerank_unmerged, pagerank_resumed, pagerank_unit_k, bfs_all_tiles, bfs_packed, bfs_gather_apply_scatter, wcc_tiles, wcc_packed, sssp_tiles, spmv_packed, spmv_normalised,
        in_degree_program, largest_label, three_hop_reach, bp_matrix, bp_without_reverse, sizes_by_graph, sizes_by_limit, sizes_short_index, plain_sizes, split_partials, burst_ranges,
        triangle_error_by_rounds, engine_explain, pagerank_topk, level_histogram, rank_with_brand, symmetrised, pagerank_split, pagerank_over_split, sssp_split_packed, bfs_split, wcc_split,
        spmv_split, pagerank_striped, bfs_striped, pagerank_held, bfs_held, pagerank_snapshots_beside, bp_tiles, triangles_tiles, reversed_edges, cleaned_edges, compact_mapping, curve_by_sql_function,
    )
    return {f.__name__: f for f in named} | {f"{a}_on_{w}": _walked(w, a) for a in ("pagerank", "bfs", "wcc") for w in ("row", "column")} | {
        "baseline_vertex_index_wcc": _wcc_by(bl.vertex_index_run), "baseline_grid_wcc": _wcc_by(bl.grid_run, side=1 << 40), "baseline_triplets_wcc": _wcc_by(bl.triplets_run),
        "baseline_frontier_wcc": _wcc_by(bl.frontier_run), "baseline_vertex_index_bfs": _bfs_by(bl.vertex_index_run), "baseline_edge_stream_bfs": _bfs_by(bl.edge_stream_run),
        "baseline_spread_bfs": _bfs_by(bl.spread_run), "edges_union": _edge_sets(gr.graph_union), "edges_intersect": _edge_sets(gr.graph_intersect), "edges_minus": _edge_sets(gr.graph_minus),
    }
