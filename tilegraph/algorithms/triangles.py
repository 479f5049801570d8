"""Triangles: exact, and estimated from equal minima of hashed neighbourhoods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.layout import Layout
from tilegraph.engine.program import EdgeProgram
from tilegraph.engine.run import run
from tilegraph.graph import Graph, canonical_undirected, checkpointed


def triangles_exact(edges: DataFrame) -> DataFrame:
    """(id, triangles) of the simple undirected graph.

    Edges point from the smaller (degree, id), so a vertex has few out-edges; the
    wedges of a vertex are closed by an equi-join.
    """
    u = canonical_undirected(edges)
    deg = u.select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count("*").alias("deg"))
    a, b = deg.select(F.col("id").alias("u"), F.col("deg").alias("du")), deg.select(F.col("id").alias("v"), F.col("deg").alias("dv"))
    up = F.struct("du", "u") < F.struct("dv", "v")
    arcs = checkpointed(u.join(a, "u").join(b, "v").select(F.when(up, F.col("u")).otherwise(F.col("v")).alias("s"), F.when(up, F.col("v")).otherwise(F.col("u")).alias("t")))
    x, y = arcs.select("s", F.col("t").alias("t1")), arcs.select("s", F.col("t").alias("t2"))
    wedges = x.join(y, "s").where("t1 < t2")
    closing = arcs.select(F.least("s", "t").alias("t1"), F.greatest("s", "t").alias("t2"))
    found = wedges.join(closing, ["t1", "t2"])
    return found.select(F.explode(F.array("s", "t1", "t2")).alias("id")).groupBy("id").agg(F.count("*").alias("triangles"))


def _hashes(column: str, rounds: int, seed: int) -> list[Column]:
    return [F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.lit(r), column)), 1, 12), 16, 10).cast("long") for r in range(rounds)]


def _agreeing(one: str, other: str) -> str:
    """Rounds in which two arrays of minima agree."""
    return f"cast(aggregate(zip_with({one}, {other}, (p, q) -> if(p = q, 1, 0)), 0, (s, v) -> s + v) as bigint)"


def triangles_minhash(edges: DataFrame, rounds: int = 16, seed: int = 1, counters: str = "edge") -> DataFrame:
    """(id, estimate) in thousandths of triangles, from ``rounds`` min-hash comparisons.

    Each round gives a vertex the smallest hash of its neighbours; an edge counts
    the rounds where both ends agree, Z. The shared neighbours of u, v are about
    (deg u + deg v) * Z / (Z + rounds); a vertex has half their sum. All rounds run
    in one pass, as an array of minima a vertex. With ``vertex`` counters only the
    sum of Z is kept at a vertex, with its mean neighbour degree: coarser.
    """
    u = canonical_undirected(edges)
    both = checkpointed(u.select(F.col("u").alias("a"), F.col("v").alias("b")).union(u.select(F.col("v").alias("a"), F.col("u").alias("b"))))
    hashes = _hashes("b", rounds, seed)
    low = both.groupBy("a").agg(F.count("*").alias("deg"), *(F.min(h).alias(f"h{r}") for r, h in enumerate(hashes)))
    low = checkpointed(low.select(F.col("a").alias("id"), "deg", F.array(*(f"h{r}" for r in range(rounds))).alias("h")))
    l1, l2 = low.select(F.col("id").alias("a"), F.col("deg").alias("da"), F.col("h").alias("ha")), low.select(F.col("id").alias("b"), F.col("deg").alias("db"), F.col("h").alias("hb"))
    agreed = both.join(l1, "a").join(l2, "b").select("a", "b", "da", "db", F.expr(_agreeing("ha", "hb")).alias("z"))
    if counters == "edge":
        shared = F.expr(f"1000 * (da + db) * z div (z + {rounds})")
        return agreed.groupBy(F.col("a").alias("id")).agg(F.expr("1").alias("one"), F.sum(shared).alias("s")).select("id", F.expr("s div 2").alias("estimate"))
    sums = agreed.groupBy(F.col("a").alias("id"), "da").agg(F.sum("z").alias("zs"), F.sum("db").alias("dbs"))
    return sums.select("id", F.expr(f"(1000 * (da * da + dbs) * zs) div (2 * (zs + {rounds} * da))").alias("estimate"))


def triangles_on_tiles(g: Graph, rounds: int = 16, seed: int = 1, **how) -> DataFrame:
    """``triangles_minhash`` with edge counters as two supersteps over the tiles of ``g``.

    ``g.edges`` must be simple and undirected, each pair once. In the first step
    each end sends its hashes to the other and the smallest stay; in the second an
    edge compares the minima of its ends and sends both the share.
    """
    layout = how.pop("layout", None) or Layout.of(g, True, **how)
    smallest = EdgeProgram(
        "minima", F.lit(None), F.array(*_hashes("id", rounds, seed)), F.col("x"), "min", F.col("msg"), None, kind="array<bigint>", both_ways=True, always_active=True, width=rounds
    )
    low = run(g, smallest, 1, "fixed", layout=layout).state.select("id", "out_deg", "in_deg", F.col("cur").alias("h"))
    z = _agreeing("x.h", "y.h")
    share = F.expr(f"1000 * (x.deg + y.deg) * {z} div ({z} + {rounds})")
    compared = EdgeProgram(
        "shared", F.lit(0), F.struct((F.col("out_deg") + F.col("in_deg")).alias("deg"), "h"), share, "sum", F.coalesce("msg", F.lit(0)), None, both_ways=True, always_active=True, sees_target=True
    )
    sums = run(Graph(g.edges, low), compared, 1, "fixed", layout=layout).state
    layout.drop()
    return sums.select("id", F.expr("cur div 2").alias("estimate"))


def total_estimate(per_vertex: DataFrame) -> float:
    """Triangles of the whole graph from per-vertex estimates in thousandths."""
    return (per_vertex.agg(F.sum("estimate")).first()[0] or 0) / 3000
