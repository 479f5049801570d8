"""Loopy belief propagation over m states."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.program import EdgeProgram
from tilegraph.engine.run import run
from tilegraph.graph import Graph, checkpointed


def agreement_message(b: str, w: str, m: int):
    """Messages of a belief array when an edge keeps the state with weight w, else any other alike."""
    return F.expr(f"transform({b}, p -> {w} * p + (1 - {w}) / {m - 1} * (1 - p))")


def _matrix_message(b: str, potential: list[list[float]]):
    rows = ", ".join(f"array({', '.join(f'cast({v!r} as double)' for v in row)})" for row in zip(*potential, strict=True))
    return F.expr(f"transform(array({rows}), r -> aggregate(zip_with(r, {b}, (f, p) -> f * p), cast(0 as double), (s, x) -> s + x))")


def _normalised(b):
    return F.expr(f"transform({b}, p -> p / aggregate({b}, cast(0 as double), (s, x) -> s + x))")


def belief_propagation(edges: DataFrame, priors: DataFrame, m: int, potential: str | list[list[float]] = "agree", iters: int = 3, exclude_reverse: bool = False) -> DataFrame:
    """(id, belief array<double>) after ``iters`` synchronous steps.

    ``edges(src, dst, w)`` with w in (0, 1) for ``agree``; ``priors(id, prior)`` has
    arrays of length ``m``. A message is the potential applied to the sender's
    belief; messages multiply (as sums of logarithms) and meet the prior. With
    ``exclude_reverse`` the sender leaves out what the receiver told it, which needs
    a state an edge and makes trees exact; edges must then hold both directions.
    """
    message = (lambda b: agreement_message(b, "w", m)) if potential == "agree" else (lambda b: _matrix_message(b, potential))
    sums = [F.sum(F.log(F.col("msg")[i])).alias(f"l{i}") for i in range(m)]
    beliefs = checkpointed(priors.select("id", "prior", F.col("prior").alias("belief")))
    kept = None
    for _ in range(iters):
        offered = beliefs.select(F.col("id").alias("src"), "belief")
        sent = edges.join(offered, "src")
        if exclude_reverse and kept is not None:
            back = kept.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("msg").alias("told"))
            sent = sent.join(back, ["src", "dst"], "left").withColumn("belief", F.expr("if(told is null, belief, zip_with(belief, told, (p, q) -> p / q))"))
            sent = sent.withColumn("belief", _normalised("belief"))
        kept = sent.select("src", "dst", message("belief").alias("msg"))
        if exclude_reverse:
            kept = checkpointed(kept.withColumn("msg", _normalised("msg")))
        logs = kept.groupBy(F.col("dst").alias("id")).agg(*sums)
        met = beliefs.join(logs, "id", "left")
        logs_of = F.array(*(F.coalesce(f"l{i}", F.lit(0.0)) + F.log(F.col("prior")[i]) for i in range(m)))
        met = met.withColumn("logs", logs_of).withColumn("top", F.array_max("logs"))
        met = met.withColumn("raw", F.expr("transform(logs, l -> exp(l - top))"))
        beliefs = checkpointed(met.select("id", "prior", _normalised("raw").alias("belief")))
    return beliefs.select("id", "belief")


def belief_program(m: int, potential: str | list[list[float]] = "agree") -> EdgeProgram:
    """The same step as an edge program over vertices with a ``prior``: messages are logarithms, summed by state."""
    message = agreement_message("x", "w", m) if potential == "agree" else _matrix_message("x", potential)
    logs = F.array(*(F.coalesce(F.col("msg")[i], F.lit(0.0)) + F.log(F.col("prior")[i]) for i in range(m)))
    raw = F.transform(logs, lambda v: F.exp(v - F.array_max(logs)))
    total = F.aggregate(raw, F.lit(0.0), lambda s, v: s + v)
    return EdgeProgram(
        "belief", F.col("prior"), F.col("cur"), F.transform(message, lambda v: F.log(v)), "logsum", F.transform(raw, lambda v: v / total), None, kind="array<double>", always_active=True, width=m
    )


def belief_on_tiles(g: Graph, priors: DataFrame, m: int, potential: str | list[list[float]] = "agree", iters: int = 3, **how) -> DataFrame:
    """``belief_propagation`` by supersteps; ``how`` says on which tiles. Vertices without a prior take no part."""
    vertices = g.vertices.select("id", "out_deg", "in_deg").join(priors.select("id", "prior"), "id")
    out = run(Graph(g.edges, vertices), belief_program(m, potential), iters, "fixed", **how)
    return out.state.select("id", F.col("cur").alias("belief"))


def long_form(beliefs: DataFrame, digits: int = 6) -> DataFrame:
    return beliefs.select("id", F.posexplode("belief").alias("state", "p")).withColumn("p", F.round("p", digits))
