"""PageRank, breadth-first search, weak components, matrix-vector product, shortest paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.layout import Layout
from tilegraph.engine.program import EdgeProgram
from tilegraph.engine.run import RunResult, run
from tilegraph.graph import Graph, checkpointed, symmetrise

UNIT = 1_000_000_000


def pagerank_exact_program() -> EdgeProgram:
    """Fixed-point ranks in billionths: the sum is the same in every order."""
    return EdgeProgram(
        "pagerank_exact", F.lit(UNIT), F.when(F.col("out_deg") > 0, F.expr("cur div out_deg")), F.col("x"), "sum",
        F.lit(150_000_000) + F.expr("85 * coalesce(msg, 0) div 100"), lambda x, w: x, always_active=True,
    )


def pagerank_exact(g: Graph, iters: int = 10, **how) -> RunResult:
    return run(g, pagerank_exact_program(), iters, "fixed", **how)


def pagerank(g: Graph, alpha: float = 0.85, iters: int = 10, norm: str = "unit", dangling: str = "drop", tol: float | None = None, weighted: bool = False, **how) -> RunResult:
    """Ranks with damping ``alpha``.

    ``unit`` starts at 1 with (1 - alpha) + alpha * sum, ``prob`` at 1/V with
    (1 - alpha)/V + ... ``spread`` shares the mass of vertices without out-edges
    evenly, at one scalar a step; ``drop`` loses it. ``weighted`` sends by w / sum w.
    """
    v = g.vertices.count()
    base, start = ((1 - alpha), 1.0) if norm == "unit" else ((1 - alpha) / v, 1.0 / v)
    if weighted:
        total = g.edges.groupBy("src").agg(F.sum("w").alias("t"))
        g = Graph(checkpointed(g.edges.join(total, "src").select("src", "dst", (F.col("w") / F.col("t")).alias("w"))), g.vertices)
        x, emit, array = F.col("cur"), F.col("x") * F.col("w"), (lambda x, w: x * w)
    else:
        x, emit, array = F.when(F.col("out_deg") > 0, F.col("cur") / F.col("out_deg")), F.col("x"), (lambda x, w: x)

    def program(extra: float) -> EdgeProgram:
        return EdgeProgram("pagerank", F.lit(start), x, emit, "sum", F.lit(base + alpha * extra) + alpha * F.coalesce("msg", F.lit(0.0)), array, kind="double", always_active=True)

    if dangling == "drop":
        return run(g, program(0.0), iters, "delta" if tol is not None else "fixed", tol, **how)
    metrics, layout = [], _layout(g, program(0.0), how)
    state = g.vertices.select("id", "out_deg", "in_deg", F.lit(start).cast("double").alias("cur"), F.lit(True).alias("active"))
    for step in range(iters):
        lost = state.where("out_deg = 0").agg(F.sum("cur")).first()[0] or 0.0
        out = run(g, program(lost / v), step + 1, "fixed" if tol is None else "delta", tol, resume=(state, step), layout=layout, **how)
        state, metrics = out.state, metrics + out.metrics
        if tol is not None and metrics[-1]["delta"] <= tol:
            break
    layout.drop()
    return RunResult(state, len(metrics), metrics)


def _layout(g: Graph, program: EdgeProgram, how: dict) -> Layout:
    """What several runs of one graph read, stored once."""
    given = {k: how[k] for k in ("tiles", "packed_tiles", "engine", "part_edges", "parts") if k in how}
    return how.pop("layout", None) or Layout.of(g, program.both_ways, **given)


def bfs_program(sources: list[int]) -> EdgeProgram:
    at_source = F.col("id").isin(sources)
    return EdgeProgram("bfs", F.when(at_source, 0), F.col("cur"), F.col("x") + 1, "min", F.least("cur", "msg"), lambda x, w: x + 1, active=at_source)


def bfs(g: Graph, sources: list[int], max_depth: int | None = None, **how) -> RunResult:
    """Levels from the nearest source; null where unreached."""
    return run(g, bfs_program(sources), max_depth or 10_000_000, **how)


def bfs_parents(g: Graph, sources: list[int], **how) -> DataFrame:
    """(id, level, parent): the smallest neighbour one level nearer; null at sources and unreached vertices."""
    level = bfs(g, sources, **how).state.select("id", F.col("cur").alias("level"))
    up = level.select(F.col("id").alias("src"), F.col("level").alias("from_level"))
    near = g.edges.join(up, "src").join(level.select(F.col("id").alias("dst"), "level"), "dst").where("level = from_level + 1")
    return level.join(near.groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("parent")), "id", "left").select("id", "level", "parent")


def wcc_program() -> EdgeProgram:
    return EdgeProgram("wcc", F.col("id"), F.col("cur"), F.col("x"), "min", F.least("cur", "msg"), lambda x, w: x, both_ways=True)


def wcc(g: Graph, shortcut: bool = False, **how) -> RunResult:
    """Smallest id of each weakly connected component.

    ``shortcut`` also takes the label of the label each step, so long paths need
    a logarithmic number of steps.
    """
    if not shortcut:
        return run(g, wcc_program(), 10_000_000, **how)
    both = checkpointed(symmetrise(g.edges))
    state = checkpointed(g.vertices.select("id", F.col("id").alias("cur")))
    metrics = []
    while True:
        sent = both.join(state.select(F.col("id").alias("src"), "cur"), "src").groupBy("dst").agg(F.min("cur").alias("msg"))
        met = state.join(sent, state.id == sent.dst, "left").select("id", F.col("cur").alias("old"), F.least("cur", "msg").alias("cur"))
        root = state.select(F.col("id").alias("root"), F.col("cur").alias("up"))
        met = checkpointed(met.join(root, met.cur == root.root, "left").select("id", "old", F.least("cur", F.coalesce("up", "cur")).alias("cur")))
        changed = met.where("cur < old").count()
        metrics.append({"step": len(metrics) + 1, "active_vertices": changed})
        state = met.select("id", "cur")
        if not changed:
            return RunResult(state, len(metrics), metrics)


def spmv(g: Graph, x: DataFrame, iters: int = 1, weighted: bool = True, transpose: bool = False, normalise: bool = False, kind: str = "bigint", **how) -> RunResult:
    """Products along the edges from ``x(id, x)``; missing entries are 0.

    ``iters`` repeats the product, ``normalise`` divides by the largest magnitude
    after each (double only).
    """
    if transpose:
        g = Graph(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), g.vertices)
    emit, array = (F.col("x") * F.col("w"), lambda a, w: a * w) if weighted else (F.col("x"), lambda a, w: a)
    start = g.vertices.join(x.select("id", F.col("x").alias("x0")), "id", "left").select("id", "out_deg", "in_deg", F.coalesce("x0", F.lit(0)).cast(kind).alias("cur"), F.lit(True).alias("active"))
    program = EdgeProgram("spmv", F.lit(0), F.col("cur"), emit, "sum", F.coalesce("msg", F.lit(0)), array, kind=kind, always_active=True)
    if not normalise:
        return run(g, program, iters, "fixed", resume=(start, 0), **how)
    state, done, layout = start, [], _layout(g, program, how)
    for step in range(iters):
        out = run(g, program, step + 1, "fixed", resume=(state, step), layout=layout, **how)
        top = out.state.agg(F.max(F.abs("cur"))).first()[0] or 1
        state, done = out.state.withColumn("cur", (F.col("cur") / top).cast(kind)), done + out.metrics
    layout.drop()
    return RunResult(state, len(done), done)


def sssp_program(source: int, kind: str = "bigint") -> EdgeProgram:
    at = F.col("id") == source
    return EdgeProgram("sssp", F.when(at, 0), F.col("cur"), F.col("x") + F.col("w"), "min", F.least("cur", "msg"), lambda x, w: x + w, active=at, kind=kind)


def sssp(g: Graph, source: int, on_negative: str = "error", kind: str = "bigint", **how) -> RunResult:
    """Shortest distances by relaxing all edges of changed vertices.

    With ``report``, negative weights are allowed for V rounds; the last metrics
    row then says whether a negative cycle is reachable.
    """
    rounds = 10_000_000
    if g.edges.where("w < 0").limit(1).count():
        if on_negative == "error":
            raise ValueError("negative weights")
        rounds = g.vertices.count()
    out = run(g, sssp_program(source, kind), rounds, **how)
    if on_negative == "report" and out.metrics:
        out.metrics[-1]["negative_cycle"] = bool(out.metrics[-1]["active_vertices"])
    return out


def widest_path(g: Graph, source: int, **how) -> RunResult:
    """Largest bottleneck weight from the source: a user program of the same form."""
    at = F.col("id") == source
    import numpy as np

    program = EdgeProgram("widest", F.when(at, (1 << 62)), F.col("cur"), F.least("x", F.col("w").cast("long")), "max", F.greatest("cur", "msg"), lambda x, w: np.minimum(x, w), active=at)
    return run(g, program, 10_000_000, **how)
