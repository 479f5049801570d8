"""Registered graph and operator queries: one entry a method, variant, baseline or measure."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph import baselines as bl
from tilegraph import catalog_variants
from tilegraph import measures as ms
from tilegraph.algorithms import belief, core, triangles
from tilegraph.engine import balance
from tilegraph.engine.run import restrict
from tilegraph.functions.curve import hilbert_index, hilbert_point, walk_position
from tilegraph.graph import Graph, canonical_undirected, checkpointed, compact_ids, degrees, neighbours, subgraph, symmetrise, vertex_meta
from tilegraph.operators import aggregates, joins, scalars, windows
from tilegraph.sources import derive
from tilegraph.sources.rmat import drawn
from tilegraph.sources.tables import table
from tilegraph.streaming import events
from tilegraph.tiling import build_index, decode, fill_tiles, pack, tile_catalog

#: Block side and vertex limit of the tests' tiles, far below production.
SIDE, MOST = 256, 512
ORDER = 8
#: Least scale and edges a vertex of the power-law graph drawn over orders.
RMAT = (10, 8)

Query = Callable[[SparkSession, str], DataFrame]


def _graph(spark: SparkSession, d: str, name: str = "part_chain") -> Graph:
    edges = checkpointed(derive.GRAPHS[name](spark, d))
    return Graph(edges, checkpointed(vertex_meta(edges)))


def _cur(state: DataFrame, name: str) -> DataFrame:
    return state.select("id", F.col("cur").alias(name))


def _tiles(spark: SparkSession, d: str, name: str = "part_chain", side: int = SIDE, most: int = MOST, **how):
    return fill_tiles(derive.GRAPHS[name](spark, d), side, most, **how)


# --- edges, degrees, ids --------------------------------------------------------------


def _edges(name: str) -> Query:
    return lambda s, d: derive.GRAPHS[name](s, d)


def degree_histogram(s, d):
    return degrees(derive.part_chain(s, d)).groupBy("out_deg").agg(F.count("*").alias("n"))


def vertex_meta_isolated(s, d):
    return vertex_meta(derive.part_chain(s, d), table(s, d, "part").select(F.col("p_partkey").alias("id")))


def compact(s, d):
    edges, _ = compact_ids(derive.page_link(s, d))
    return edges.select("src", "dst")


def undirected(s, d):
    return canonical_undirected(derive.part_chain(s, d))


def subgraph_heavy(s, d):
    return subgraph(_graph(s, d), F.col("w") > 25, F.col("out_deg") > F.col("in_deg")).vertices


def two_hops(s, d):
    start = s.range(1).select("id")
    return neighbours(derive.part_chain(s, d), start, 2)


# --- curve and tiles --------------------------------------------------------------------


def chain_blocks(s, d) -> tuple[DataFrame, int]:
    """Blocks of 16 ids of the part chain, and the order of a walk that holds them all, ``ORDER`` at least."""
    e = derive.part_chain(s, d).select(F.expr("src div 16").alias("bi"), F.expr("dst div 16").alias("bj")).distinct()
    top = e.agg(F.max(F.greatest("bi", "bj"))).first()[0] or 0
    return e, max(ORDER, int(top).bit_length())


def _blocks(walk: str) -> Query:
    def q(s, d):
        e, order = chain_blocks(s, d)
        return e.withColumn("d", walk_position(walk, F.col("bi"), F.col("bj"), order))

    return q


def curve_roundtrip(s, d):
    """Whether each block of the part chain comes back from its position."""
    blocks, order = chain_blocks(s, d)
    met = blocks.withColumn("d", hilbert_index(F.col("bi"), F.col("bj"), order)).withColumn("p", hilbert_point(F.col("d"), order))
    return met.select("bi", "bj", (F.col("bi") == F.col("p.bi")).alias("same_i"), (F.col("bj") == F.col("p.bj")).alias("same_j"))


def _fill(walk: str, close: str = "prefix", **how) -> Query:
    def q(s, d):
        compacted, _ = compact_ids(derive.page_link(s, d))
        tiles = fill_tiles(compacted, 64, 128, walk=walk, close=close, **how)
        return tiles.edges.select("tile_id", "seq", "src", "dst", F.col("ls").cast("long").alias("ls"), F.col("lt").cast("long").alias("lt"))

    return q


def tile_index(s, d):
    compacted, _ = compact_ids(derive.page_link(s, d))
    return build_index(fill_tiles(compacted, 64, 128).edges).select("tile_id", F.col("local_id").cast("long").alias("local_id"), "id", "is_src", "is_tgt")


def tile_sizes(s, d):
    return tile_catalog(_tiles(s, d).edges)


def tile_encoding(s, d):
    """Sizes that the packer really wrote, beside the aggregate's."""
    tiles = _tiles(s, d)
    real = pack(tiles.edges, weight=None).select("tile_id", F.col("enc").alias("real_enc"), F.col("bytes").alias("real_bytes"))
    met = tile_catalog(tiles.edges).join(real, "tile_id")
    return met.select("tile_id", (F.col("enc") == F.col("real_enc")).alias("same_enc"), (F.col("bytes") == F.col("real_bytes")).alias("same_bytes"))


def tile_roundtrip(s, d):
    return decode(pack(_tiles(s, d, shards=4).edges), "bigint").select("src", "dst", "w")


def size_report(s, d):
    return ms.size_report(tile_catalog(_tiles(s, d).edges))


def walk_sizes(s, d):
    """Tiles, bytes and mirrors of each walk."""
    edges, out = derive.part_chain(s, d), None
    for walk in ("hilbert", "row", "column", "z"):
        r = ms.size_report(tile_catalog(fill_tiles(edges, SIDE, MOST, walk=walk).edges)).select(F.lit(walk).alias("walk"), "tiles", "bytes", "mirrors")
        out = r if out is None else out.union(r)
    return out


def _power_law(s: SparkSession, d: str) -> DataFrame:
    """One edge drawn for each order by its key; the scale grows with the orders."""
    orders, (scale, factor) = table(s, d, "orders"), RMAT
    return drawn(orders.select(F.col("o_orderkey").alias("e")), max(scale, (max(orders.count() - 1, 0) // factor).bit_length()))


def lru_misses(s, d):
    """Simulated cache misses of each walk on the power-law graph."""
    edges, out = checkpointed(_power_law(s, d)), None
    for walk in ("hilbert", "row", "column"):
        r = ms.lru_miss(fill_tiles(edges, 64, 128, walk=walk).edges, 16, 8).withColumn("walk", F.lit(walk))
        out = r if out is None else out.union(r)
    return out


# --- algorithms ---------------------------------------------------------------------------


def pagerank_exact_k(s, d):
    return _cur(core.pagerank_exact(_graph(s, d), 10).state, "rank")


def pagerank_tiles(s, d):
    g, tiles = _graph(s, d), _tiles(s, d)
    return _cur(core.pagerank_exact(g, 10, tiles=tiles).state, "rank")


def pagerank_packed(s, d):
    g, tiles = _graph(s, d), _tiles(s, d)
    return _cur(core.pagerank_exact(g, 10, tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges)), engine="packed").state, "rank")


def pagerank_small(s, d):
    return _cur(core.pagerank_exact(_graph(s, d), 10, engine="small").state, "rank")


def pagerank_salted(s, d):
    return _cur(core.pagerank_exact(_graph(s, d), 10, n_locks=8, local_merge=False).state, "rank")


def pagerank_prob_k(s, d):
    return _cur(core.pagerank(_graph(s, d), iters=5, norm="prob").state, "r").select("id", F.round("r", 9).alias("rank"))


def pagerank_spread_k(s, d):
    return _cur(core.pagerank(_graph(s, d, "supply_web"), iters=5, norm="prob", dangling="spread").state, "r").select("id", F.round("r", 9).alias("rank"))


def pagerank_weighted_k(s, d):
    return _cur(core.pagerank(_graph(s, d), iters=3, weighted=True).state, "r").select("id", F.round("r", 6).alias("rank"))


def pagerank_tolerance(s, d):
    r = core.pagerank(_graph(s, d), iters=40, tol=0.5)
    return s.createDataFrame([(r.steps < 40, r.metrics[-1]["delta"] <= 0.5)], "stopped boolean, close boolean")


def bfs_levels(s, d):
    return _cur(core.bfs(_graph(s, d), [0]).state, "level")


def bfs_selective_tiles(s, d):
    g, tiles = _graph(s, d, "supply_web"), _tiles(s, d, "supply_web", side=4096, most=512)
    return _cur(core.bfs(g, [0], tiles=tiles).state, "level")


def bfs_multi(s, d):
    return _cur(core.bfs(_graph(s, d), [0, 7, 11]).state, "level")


def bfs_parents(s, d):
    return core.bfs_parents(_graph(s, d), [0])


def wcc_labels(s, d):
    return _cur(core.wcc(_graph(s, d, "page_link"), shortcut=True).state, "label")


def wcc_doc_line(s, d):
    return _cur(core.wcc(_graph(s, d, "doc_line"), shortcut=True).state, "label")


def wcc_sizes(s, d):
    return core.wcc(_graph(s, d, "conv_chain")).state.groupBy(F.col("cur").alias("label")).agg(F.count("*").alias("n"))


def wcc_waves(s, d):
    g, tiles = _graph(s, d, "conv_chain"), _tiles(s, d, "conv_chain", side=4096, most=128)
    return _cur(core.wcc(g, tiles=tiles, waves=2, selective=False).state, "label")


def _price_vector(s, d):
    return table(s, d, "part").select(F.col("p_partkey").alias("id"), F.round(F.col("p_retailprice") * 100).cast("long").alias("x"))


def spmv_once(s, d):
    return _cur(core.spmv(_graph(s, d), _price_vector(s, d)).state, "y")


def spmv_five(s, d):
    ones = table(s, d, "part").select(F.col("p_partkey").alias("id"), F.lit(1).alias("x"))
    return _cur(core.spmv(_graph(s, d), ones, 5, weighted=False).state, "y")


def spmv_transpose(s, d):
    return _cur(core.spmv(_graph(s, d), _price_vector(s, d), transpose=True).state, "y")


def sssp_dist(s, d):
    return _cur(core.sssp(_graph(s, d), 0).state, "dist")


def sssp_packed(s, d):
    g, tiles = _graph(s, d), _tiles(s, d)
    return _cur(core.sssp(g, 0, tiles=tiles, packed_tiles=checkpointed(pack(tiles.edges)), engine="packed").state, "dist")


def widest(s, d):
    return _cur(core.widest_path(_graph(s, d), 0).state, "width")


def triangles_exact(s, d):
    return triangles.triangles_exact(derive.part_chain(s, d))


def triangles_minhash(s, d):
    return triangles.triangles_minhash(derive.part_chain(s, d), 4)


def triangles_minhash_vertex(s, d):
    return triangles.triangles_minhash(derive.part_chain(s, d), 4, counters="vertex")


def triangle_error(s, d):
    """Estimate and exact total on the dense relay graph, in whole triangles."""
    e = derive.user_relay(s, d)
    est = triangles.triangles_minhash(e, 16).agg(F.expr("sum(estimate) div 3000").alias("estimate"))
    return est.crossJoin(triangles.triangles_exact(e).agg(F.expr("sum(triangles) div 3").alias("exact")))


def bp_m2(s, d):
    """Two states: documents labelled good or poor lean that way, lines are undecided."""
    e = symmetrise(derive.doc_line(s, d)).select("src", "dst", F.lit(0.8).alias("w"))
    lab = table(s, d, "labels").groupBy(F.col("doc_id").alias("id")).agg(F.max("quality").alias("q"))
    v = degrees(e).join(lab, "id", "left")
    p = F.when(F.col("q") == 1, 0.9).when(F.col("q") == 0, 0.1).otherwise(0.5)
    return belief.long_form(belief.belief_propagation(e, v.select("id", F.array(p, 1 - p).alias("prior")), 2), 6)


def bp_m10(s, d):
    """Ten states on the relay graph, each user leaning to the last digit of the id."""
    e = derive.user_relay(s, d).select("src", "dst", F.lit(0.3).alias("w"))
    v = degrees(e).select("id", F.expr("transform(sequence(0, 9), i -> if(i = id % 10, 0.55D, 0.05D))").alias("prior"))
    return belief.long_form(belief.belief_propagation(e, v, 10), 6)


# --- activity, balance, placement --------------------------------------------------------


def active_tiles_bfs(s, d):
    """Per tile of the supply web, whether the first two steps of a search read it."""
    tiles = _tiles(s, d, "supply_web", side=4096, most=512)
    index = build_index(tiles.edges)
    level = core.bfs(_graph(s, d, "supply_web"), [0]).state
    out = None
    for step in (0, 1):
        _, live = restrict(tiles.edges, index, level.where(F.col("cur") == step))
        r = live.select(F.lit(step).alias("step"), "tile_id")
        out = r if out is None else out.union(r)
    return out.groupBy("step").agg(F.count("*").alias("tiles"))


def io_saved_bfs(s, d):
    """Tiles and bytes read by each step of a selective search against all tiles."""
    tiles = _tiles(s, d, "supply_web", side=4096, most=512)
    cat, index = tile_catalog(tiles.edges), build_index(tiles.edges)
    state = core.bfs(_graph(s, d, "supply_web"), [0]).state
    hit = index.where("is_src").join(state.where("cur is not null").select("id", F.col("cur").alias("step")), "id").select("step", "tile_id").distinct()
    total = cat.agg(F.sum("bytes").alias("all_bytes"))
    return hit.join(cat, "tile_id").groupBy("step").agg(F.count("*").alias("tiles"), F.sum("bytes").alias("bytes")).join(F.broadcast(total))


def split_parts(s, d):
    best = balance.best_part_edges(100, 50e6, 100e6, 64, 61)
    return balance.split_tiles(tile_catalog(_tiles(s, d).edges), best=best).select("tile_id", "part", "from_edge", "to_edge")


def split_counts(s, d):
    cat, out = tile_catalog(_tiles(s, d).edges), None
    for name, policy, factor in (("one", "none", 1), ("formula", "formula", 1), ("ten_fold", "formula", 10)):
        r = ms.split_report(balance.split_tiles(cat, policy, 209.8, factor)).withColumn("policy", F.lit(name))
        out = r if out is None else out.union(r)
    return out


def round_robin_load(s, d):
    return ms.worker_load(tile_catalog(_tiles(s, d).edges), 4)


def stripe_load(s, d):
    return ms.stripe_load(build_index(_tiles(s, d).edges), 16, 4)


def range_load(s, d):
    """Contiguous owners, for comparison with the stripes."""
    return build_index(_tiles(s, d).edges).where("is_tgt").groupBy(F.expr("id div 500").alias("owner")).agg(F.count("*").alias("updates"))


def contention(s, d):
    return ms.contention(derive.part_chain(s, d).select(F.col("dst").alias("id")), 8)


def neighbour_overlap(s, d):
    return ms.neighbour_overlap(build_index(_tiles(s, d).edges))


def burst(s, d):
    return ms.burst(build_index(_tiles(s, d).edges), F.expr("(id div 16) % 4"), 4)


def traffic(s, d):
    return ms.traffic(tile_catalog(_tiles(s, d).edges))


def tile_histogram(s, d):
    return ms.tile_histogram(tile_catalog(_tiles(s, d).edges), 1024)


# --- baselines ------------------------------------------------------------------------------


def _baseline_pr(call, **how) -> Query:
    return lambda s, d: _cur(call(_graph(s, d), core.pagerank_exact_program(), max_steps=10, until="fixed", **how).state, "rank")


def baseline_pagerank_minimal(s, d):
    return bl.pagerank_minimal(_graph(s, d), 10)


def baseline_edge_stream_wcc(s, d):
    return _cur(bl.edge_stream_run(_graph(s, d, "page_link"), core.wcc_program()).state, "label")


def baseline_grid_bfs(s, d):
    return _cur(bl.grid_run(_graph(s, d), core.bfs_program([0]), SIDE).state, "level")


def baseline_frontier_bfs(s, d):
    return _cur(bl.frontier_run(_graph(s, d), core.bfs_program([0])).state, "level")


def baseline_sorted_edges_size(s, d):
    return bl.sorted_edges(derive.part_chain(s, d), SIDE)


def rmat_edges(s, d):
    return _power_law(s, d)


def rmat_degrees(s, d):
    return _power_law(s, d).groupBy("src").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("vertices"))


def knn_edges(s, d):
    return derive.knn(s, d).select("src", "dst")


def op_udtf(s, d):
    """Packed tiles expanded by a lateral table function."""

    class TileEdges:
        def eval(self, enc: str, src: bytes, tgt: bytes, cnt: bytes):
            from tilegraph.tiling.encode import unpack_arrays

            ls, lt, _ = unpack_arrays(enc, bytes(src), bytes(tgt), cnt and bytes(cnt), None, len(src) // 2)
            yield from zip(ls.tolist(), lt.tolist(), strict=True)

    s.udtf.register("tile_edges", F.udtf(TileEdges, returnType="ls int, lt int", useArrow=False))
    pack(_tiles(s, d).edges).createOrReplaceTempView("packed_tiles")
    return s.sql("select t.tile_id, count(*) as n from packed_tiles t, lateral tile_edges(t.enc, t.src, t.tgt, t.cnt) e group by t.tile_id")


def op_pandas_agg(s, d):
    """A user's own merge as a grouped function: the median weight of a target."""

    @F.pandas_udf("double")
    def median(w: pd.Series) -> float:
        return float(w.median())

    return derive.part_chain(s, d).groupBy("dst").agg(median("w").alias("median_w"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {f"edges_{n}": _edges(n) for n in derive.GRAPHS}
    out |= {
        "degrees": lambda s, d: degrees(derive.part_chain(s, d)), "degree_histogram": degree_histogram, "vertex_meta": vertex_meta_isolated, "compact_ids": compact,
        "canonical_undirected": undirected, "subgraph": subgraph_heavy, "two_hops": two_hops, "knn_edges": knn_edges,
        "curve_blocks_hilbert": _blocks("hilbert"), "curve_blocks_row": _blocks("row"), "curve_blocks_column": _blocks("column"), "curve_blocks_zorder": _blocks("z"),
        "tile_fill": _fill("hilbert"), "tile_fill_row": _fill("row"), "tile_fill_column": _fill("column"), "tile_fill_block": _fill("hilbert", "block"),
        "tile_fill_lookahead": _fill("hilbert", "lookahead"), "tile_encoding_choice": tile_encoding,
        "baseline_vertex_index_pr": _baseline_pr(bl.vertex_index_run), "baseline_edge_stream_pr": _baseline_pr(bl.edge_stream_run), "baseline_triplets_pr": _baseline_pr(bl.triplets_run),
        "baseline_spread_pr": _baseline_pr(bl.spread_run), "baseline_cached_pr": _baseline_pr(bl.cached_run), "baseline_grid_pr": _baseline_pr(bl.grid_run, side=SIDE),
        "split_policies": split_counts,
    }
    named = (
        curve_roundtrip, tile_index, tile_sizes, tile_roundtrip, size_report, walk_sizes, lru_misses, pagerank_exact_k, pagerank_tiles, pagerank_packed, pagerank_small, pagerank_salted,
        pagerank_prob_k, pagerank_spread_k, pagerank_weighted_k, pagerank_tolerance, bfs_levels, bfs_selective_tiles, bfs_multi, bfs_parents, wcc_labels, wcc_doc_line, wcc_sizes, wcc_waves,
        spmv_once, spmv_five, spmv_transpose, sssp_dist, sssp_packed, widest, triangles_exact, triangles_minhash, triangles_minhash_vertex, triangle_error, bp_m2, bp_m10, active_tiles_bfs,
        io_saved_bfs, split_parts, round_robin_load, stripe_load, range_load, contention, neighbour_overlap, burst, traffic, tile_histogram, baseline_pagerank_minimal,
        baseline_edge_stream_wcc, baseline_grid_bfs, baseline_frontier_bfs, baseline_sorted_edges_size, rmat_edges, rmat_degrees, op_udtf, op_pandas_agg,
    )
    out |= {f.__name__: f for f in named}
    ops = {
        joins: {"hash_join": 0, "merge_join": 0, "broadcast_join": 0, "left_join": 0, "full_join": 0, "semi_join": "semi", "anti_join": "anti", "theta_join": 0, "range_join": 0, "as_of_join": "asof",
                "lateral_topk": 0, "self_wedges": 0, "cross_join": "cross", "scalar_subquery": 0, "exists_join": "exists"},
        aggregates: {n: 0 for n in ("group_agg", "partial_final", "grouping_sets", "cube", "rollup", "pivot", "having", "approx_distinct", "quantiles")},
        windows: {"rank": 0, "ntile": 0, "lag_lead": 0, "frame_rows": 0, "frame_range": 0, "sort_all": "sort", "topk": 0, "topk_group": 0, "tumbling": 0, "sliding": 0, "session": 0},
        scalars: {"scan_project": 0, "filter_pred": 0, "edge_filter_time": 0, "union": 0, "union_all": 0, "intersect": 0, "intersect_all": 0, "except_distinct": "except", "except_all": 0, "distinct": 0,
                  "dedupe": 0, "string_funcs": 0, "date_funcs": 0, "math_funcs": 0, "bit_funcs": 0, "array_funcs": 0, "map_funcs": 0, "json_funcs": 0, "explode_links": 0, "recursive_path": 0,
                  "sources_csv_json_orc": 0, "plain_udf": "udf"},
        events: {"tumbling_counts": "stream_tumbling", "deduplicated": "stream_dedupe", "late_rows": "stream_late", "enriched": "stream_static_join", "clicks_then_purchases": "stream_join",
                 "running_totals": "stream_relay"},
    }
    for module, names in ops.items():
        out |= {f"op_{key or name}": getattr(module, name) for name, key in names.items()}
    return out | catalog_variants.queries()
