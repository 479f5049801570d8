"""Executions of the same superstep: messages of (id, val) from active sources."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.engine.layout import KEYS
from tilegraph.engine.program import MERGES, EdgeProgram
from tilegraph.tiling.encode import unpack_arrays

def plain(edges: DataFrame, offered: DataFrame, program: EdgeProgram, small: bool = False) -> DataFrame:
    """Messages of edges that lie by source; merged by target in the map tasks that follow.

    ``small`` broadcasts the offers, whose size the caller has checked.
    """
    side = F.broadcast(offered) if small else offered
    sent = edges.join(side, edges.src == side.offer_id)
    if program.sees_target:
        sent = sent.join(side.select(F.col("offer_id").alias("__t"), F.col("x").alias("y")), F.col("dst") == F.col("__t"))
    return sent.select(F.col("dst").alias("id"), program.emit.alias("val")).where("val is not null")


def gather(index: DataFrame, offered: DataFrame, program: EdgeProgram) -> DataFrame:
    """What each part of a tile needs of the vertex state: (tile, part, local number, id, x).

    The index lies by vertex as the state does, so only matched rows go on, at most
    one a (part, vertex).
    """
    need = index if program.both_ways or program.sees_target else index.where("is_src")
    met = need.id == offered.offer_id
    if "owner" in index.columns:
        met = (need.owner == offered.owner) & met
    return need.join(offered, met).select(*KEYS, "local_id", "id", "x")


def flat(bodies: DataFrame, gathered: DataFrame, program: EdgeProgram, local_merge: bool = True) -> DataFrame:
    """Tile edges joined where they lie to what was gathered for them, merged in the tile."""

    def one_way(source: str, target: str) -> DataFrame:
        given = gathered.select(*KEYS, F.col("id").alias(source), "x")
        sent = bodies.select(*KEYS, "src", "dst", "w").join(given, [*KEYS, source])
        if program.sees_target:
            sent = sent.join(gathered.select(*KEYS, F.col("id").alias(target), F.col("x").alias("y")), [*KEYS, target])
        return sent.select(*KEYS, F.col(target).alias("id"), program.emit.alias("val")).where("val is not null")

    sent = [one_way("src", "dst")] + ([one_way("dst", "src")] if program.both_ways else [])
    if local_merge:
        sent = [s.groupBy(*KEYS, "id").agg(program.merged("val").alias("val")) for s in sent]
    out = sent[0].select("id", "val")
    return out if len(sent) == 1 else out.unionAll(sent[1].select("id", "val"))


def salted_merge(sent: DataFrame, program: EdgeProgram, n_locks: int) -> DataFrame:
    """Merge in two phases over ``n_locks`` salts of each target, for hub targets."""
    salt = F.pmod(F.monotonically_increasing_id(), F.lit(n_locks))
    first = sent.withColumn("salt", salt).groupBy("id", "salt").agg(program.merged("val").alias("val"))
    return first.groupBy("id").agg(program.merged("val").alias("msg"))


def reads_weight(offered: DataFrame, emit: Column) -> bool:
    """Whether a message depends on the edge's weight: a random one then survives the pruning of columns."""
    plan = offered.select("x", F.rand(1).alias("w")).select(emit)._jdf.queryExecution().optimizedPlan()
    return "rand(" in plan.toString()


def _kernel(program_merge: str, emit_array, both: bool, real: bool, weighted: bool):
    op = MERGES[program_merge][1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = lambda c: b.column(b.schema.get_field_index(c))  # noqa: B023, E731
            bodies = [col(c).to_pylist() for c in ("enc", "src", "tgt", "cnt", "wt", "n_edges", "wkind")]
            index_of, locals_of, xs_of = col("index"), col("locals"), col("xs")
            for k, body in enumerate(zip(*bodies, strict=True)):
                if weighted and body[4] is None:
                    raise ValueError("the program reads edge weights, but the tiles were packed without them")
                ls, lt, w = unpack_arrays(*body)
                index = index_of[k].values.to_numpy()
                x = np.zeros(len(index), np.float64 if real else np.int64)
                known = np.zeros(len(index), bool)
                at = locals_of[k].values.to_numpy()
                x[at], known[at] = xs_of[k].values.to_numpy(), True
                w = w.astype(np.float64 if real else np.int64)
                ways = [(ls, lt)] + ([(lt, ls)] if both else [])
                src, tgt = (np.concatenate(c) for c in zip(*ways, strict=True))
                ww = np.concatenate([w] * len(ways))
                on = known[src]
                src, tgt, ww = src[on], tgt[on], ww[on]
                if not len(tgt):
                    continue
                order = np.argsort(tgt, kind="stable")
                val = emit_array(x[src], ww)[order]
                t = tgt[order]
                cuts = np.flatnonzero(np.r_[True, t[1:] != t[:-1]])
                yield pa.RecordBatch.from_arrays([pa.array(index[t[cuts]]), pa.array(op.reduceat(val, cuts))], names=["id", "val"])

    return run


def packed(bodies: DataFrame, gathered: DataFrame, program: EdgeProgram, weighted: bool) -> DataFrame:
    """Run whole parts of tiles in numpy, one row a touched target; the bodies stay where they lie.

    What is gathered for a part is bounded by the vertex limit of a tile.
    """
    given = gathered.groupBy(*KEYS).agg(F.collect_list(F.struct("local_id", "x")).alias("g"))
    given = given.select(*KEYS, F.col("g.local_id").alias("locals"), F.col("g.x").alias("xs"))
    ready = bodies.join(given, KEYS).select("n_edges", "enc", "index", "src", "tgt", "cnt", "wt", "wkind", "locals", "xs")
    return ready.mapInArrow(_kernel(program.merge, program.emit_array, program.both_ways, program.kind == "double", weighted), f"id long, val {program.kind}")
