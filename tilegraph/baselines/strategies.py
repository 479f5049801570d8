"""Runnable counterparts of the strategies a tile engine is compared with."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.program import EdgeProgram
from tilegraph.engine.run import RunResult
from tilegraph.graph import Graph, checkpointed


def _loop(g: Graph, program: EdgeProgram, send: Callable[[DataFrame, DataFrame], DataFrame], max_steps: int, until: str) -> RunResult:
    """Supersteps whose messages come from ``send(offered, state)``; bytes and rows are the caller's to measure."""
    state = checkpointed(g.vertices.select("id", "out_deg", "in_deg", program.init.cast(program.kind).alias("cur"), program.active.alias("active")))
    metrics = []
    for step in range(1, max_steps + 1):
        offered = state.select(F.col("id").alias("offer_id"), program.x.alias("x")).where("x is not null")
        merged = send(offered, state).where("val is not null").groupBy("id").agg(program.merged("val").alias("msg"))
        met = state.join(merged, "id", "left").withColumn("new", program.finish.cast(program.kind))
        state = checkpointed(met.select("id", "out_deg", "in_deg", F.col("new").alias("cur"), (~F.col("new").eqNullSafe(F.col("cur"))).alias("active")))
        row = {"step": step}
        if until == "inactive":
            row["active_vertices"] = state.where("active").count()
        metrics.append(row)
        if until == "inactive" and not row["active_vertices"]:
            break
    return RunResult(state, len(metrics), metrics)


def _ways(edges: DataFrame, program: EdgeProgram) -> DataFrame:
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    return edges.select("src", "dst", "w").unionByName(back) if program.both_ways else edges.select("src", "dst", "w")


def vertex_index_run(g: Graph, program: EdgeProgram, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """Vertex-centric: out-edges lie in an array at their source and are unfolded each step."""
    adjacency = checkpointed(_ways(g.edges, program).groupBy("src").agg(F.collect_list(F.struct("dst", "w")).alias("out")))

    def send(offered, state):
        met = adjacency.join(offered, adjacency.src == offered.offer_id).select("x", F.explode("out").alias("e"))
        return met.select("x", F.col("e.dst").alias("id"), F.col("e.w").alias("w")).select("id", program.emit.alias("val"))

    return _loop(g, program, send, max_steps, until)


def edge_stream_run(g: Graph, program: EdgeProgram, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """Edge-centric: every edge is read in every step, nothing is prepared or skipped."""
    edges = _ways(g.edges, program)

    def send(offered, state):
        return edges.join(offered, edges.src == offered.offer_id).select(F.col("dst").alias("id"), program.emit.alias("val"))

    return _loop(g, program, send, max_steps, until)


def grid_run(g: Graph, program: EdgeProgram, side: int, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """A fixed 2-D grid walked by columns; only blocks whose source range has an active vertex are read."""
    edges = checkpointed(_ways(g.edges, program).withColumns({"bi": F.expr(f"src div {side}"), "bj": F.expr(f"dst div {side}")}).repartition("bj").sortWithinPartitions("bj", "bi"))

    def send(offered, state):
        front = state.where("active") if not program.always_active else state
        live = edges.join(front.select(F.expr(f"id div {side}").alias("bi")).distinct(), "bi", "left_semi")
        return live.join(offered, live.src == offered.offer_id).select(F.col("dst").alias("id"), program.emit.alias("val"))

    return _loop(g, program, send, max_steps, until)


def frontier_run(g: Graph, program: EdgeProgram, dense_share: float = 0.05, max_steps: int = 1000) -> RunResult:
    """Push from the frontier while it is small, pull over all edges while it is large."""
    edges, n = checkpointed(_ways(g.edges, program)), g.vertices.count()

    def send(offered, state):
        front = state.where("active").select("id")
        offers = offered if front.count() > dense_share * n else offered.join(front, offered.offer_id == front.id, "left_semi")
        return edges.join(offers, edges.src == offers.offer_id).select(F.col("dst").alias("id"), program.emit.alias("val"))

    return _loop(g, program, send, max_steps, "inactive")


def triplets_run(g: Graph, program: EdgeProgram, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """Dataflow with triplets: both ends' states are shipped to every edge."""
    edges = _ways(g.edges, program)

    def send(offered, state):
        other = state.select(F.col("id").alias("dst"), F.col("cur").alias("at_dst"))
        met = edges.join(offered, edges.src == offered.offer_id).join(other, "dst")
        return met.select(F.col("dst").alias("id"), program.emit.alias("val"))

    return _loop(g, program, send, max_steps, until)


def spread_run(g: Graph, program: EdgeProgram, parts: int = 8, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """Disk-based spread: edges are dealt at random each step, without locality."""
    edges = _ways(g.edges, program)

    def send(offered, state):
        dealt = edges.repartition(parts)
        return dealt.join(offered, dealt.src == offered.offer_id).select(F.col("dst").alias("id"), program.emit.alias("val"))

    return _loop(g, program, send, max_steps, until)


def cached_run(g: Graph, program: EdgeProgram, max_steps: int = 1000, until: str = "inactive") -> RunResult:
    """In memory: edges stay cached in contiguous target ranges."""
    edges = _ways(g.edges, program).repartitionByRange("dst").persist(StorageLevel.MEMORY_AND_DISK)
    try:
        return _loop(g, program, lambda offered, state: edges.join(offered, edges.src == offered.offer_id).select(F.col("dst").alias("id"), program.emit.alias("val")), max_steps, until)
    finally:
        edges.unpersist()


def pagerank_minimal(g: Graph, iters: int = 10) -> DataFrame:
    """Only PageRank, with the vector pre-divided and no vertex table in the loop."""
    edges = checkpointed(g.edges.join(g.vertices.select(F.col("id").alias("src"), "out_deg"), "src").select("src", "dst", "out_deg"))
    rank = g.vertices.select("id", F.lit(1_000_000_000).cast("long").alias("rank"))
    for _ in range(iters):
        sums = edges.join(rank.select(F.col("id").alias("src"), "rank"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.expr("rank div out_deg")).alias("s"))
        rank = checkpointed(g.vertices.select("id").join(sums, "id", "left").select("id", (150_000_000 + F.expr("85 * coalesce(s, 0) div 100")).cast("long").alias("rank")))
    return rank


def _delta_bytes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    last_d = last = 0
    for b in batches:
        d, at = b.column(0).to_numpy(), b.column(1).to_numpy()
        gaps = np.diff(d, prepend=last_d)
        inner = np.where(gaps == 0, np.diff(at, prepend=last), at)
        size = sum(int(np.maximum(1, (np.ceil(np.log2(np.maximum(np.abs(v) * 2, 1) + 1) / 7))).sum()) for v in (gaps, inner))
        if len(d):
            last_d, last = d[-1], at[-1]
        yield pa.RecordBatch.from_arrays([pa.array([len(d)], pa.int64()), pa.array([size], pa.int64())], names=["edges", "bytes"])


def sorted_edges(edges: DataFrame, side: int) -> DataFrame:
    """(edges, bytes) of all edges sorted along the curve and delta-coded in seven-bit groups: one global sort, decoded at run time."""
    from tilegraph.tiling.fill import assign_blocks

    placed = assign_blocks(edges, side).select("d", (F.col("dst") % side * side + F.col("src") % side).alias("at"))
    ordered = placed.repartitionByRange("d", "at").sortWithinPartitions("d", "at")
    return ordered.mapInArrow(_delta_bytes, "edges long, bytes long").agg(F.sum("edges").alias("edges"), F.sum("bytes").alias("bytes"))


def single_run(edges: np.ndarray, n: int, algorithm: str, iters: int = 10, source: int = 0) -> np.ndarray:
    """A one-thread host program over arrays of (src, dst), for tests and break-even figures."""
    s, t = edges[:, 0], edges[:, 1]
    if algorithm == "pagerank":
        deg, rank = np.bincount(s, minlength=n), np.full(n, 1_000_000_000, np.int64)
        for _ in range(iters):
            share = rank // np.maximum(deg, 1)
            got = np.zeros(n, np.int64)
            np.add.at(got, t, share[s])
            rank = 150_000_000 + 85 * got // 100
        return rank
    far = np.iinfo(np.int64).max // 2
    state = np.full(n, far) if algorithm == "bfs" else np.arange(n)
    if algorithm == "bfs":
        state[source] = 0
    while True:
        new = state.copy()
        if algorithm == "bfs":
            np.minimum.at(new, t, state[s] + 1)
        else:
            np.minimum.at(new, t, state[s])
            np.minimum.at(new, s, state[t])
        if np.array_equal(new, state):
            return state
        state = new
