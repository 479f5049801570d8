"""The superstep loop: gather, run, merge, finish, checkpoint, repeat."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.engine import paths
from tilegraph.engine.checkpoint import Snapshots
from tilegraph.engine.layout import KEYS, PART_EDGES, Layout, StoredTiles, in_place, laid_out
from tilegraph.engine.placement import stripe_of
from tilegraph.engine.program import EdgeProgram
from tilegraph.graph import Graph, checkpointed, forget
from tilegraph.measures.stages import StageMeter
from tilegraph.tiling.fill import Tiles


@dataclass
class RunResult:
    state: DataFrame
    steps: int
    metrics: list[dict] = field(default_factory=list)


def restrict(tile_edges: DataFrame, index: DataFrame, active: DataFrame, both_ways: bool = False) -> tuple[DataFrame, DataFrame]:
    """Tiles with an active source (or, both ways, an active end), and the edges in them."""
    ends = index if both_ways else index.where("is_src")
    tiles = ends.join(active.select("id"), "id", "left_semi").select("tile_id").distinct()
    return tile_edges.join(tiles, "tile_id", "left_semi"), tiles


@dataclass
class _Step:
    """One superstep over a stored layout, or over plain edges that lie by source."""

    program: EdgeProgram
    layout: Layout
    selective: bool
    local_merge: bool
    n_locks: int | None
    count_tiles: bool
    weighted: bool = False

    def messages(self, front: DataFrame, wave: tuple[int, int] | None, row: dict) -> tuple[DataFrame, DataFrame | None]:
        """(id, val) of the active sources, and a checkpoint to delete after the step."""
        tiles = self.layout.tiles
        owner = ["owner"] if tiles is not None and tiles.stripes else []
        offered = front.select(*owner, F.col("id").alias("offer_id"), self.program.x.alias("x")).where("x is not null")
        if tiles is None:
            return paths.plain(self.layout.edges, offered, self.program, self.layout.small), None
        index, bodies, held = tiles.index.df, tiles.bodies.df, None
        if wave is not None:
            of = F.col("tile_id") % wave[1] == wave[0]
            index, bodies = index.where(of), bodies.where(of)
        gathered = paths.gather(index, offered, self.program)
        if self.selective:
            gathered = held = laid_out(gathered, KEYS, tiles.parts, [*KEYS, "id"])
            active = held.select(F.expr(f"tile_id div {tiles.chunk}").alias("c")).distinct()
            bodies = tiles.only([r["c"] for r in active.collect()])  # at most CHUNKS numbers
            if self.count_tiles:
                row["active_tiles"] = held.select("tile_id").distinct().count()
        if tiles.packed:
            return paths.packed(bodies, gathered, self.program, self.weighted), held
        return paths.flat(bodies, gathered, self.program, self.local_merge), held

    def merged(self, sent: DataFrame) -> DataFrame:
        if self.n_locks:
            return paths.salted_merge(sent, self.program, self.n_locks)
        if self.layout.tiles is not None and self.layout.tiles.stripes:
            dealt = sent.withColumn("owner", stripe_of(F.col("id"), *self.layout.tiles.stripes)).repartition(self.layout.parts, "owner")
            return dealt.groupBy("owner", "id").agg(self.program.merged("val").alias("msg"))
        return sent.groupBy("id").agg(self.program.merged("val").alias("msg"))


def run(
    graph: Graph, program: EdgeProgram, max_steps: int = 100, until: str = "inactive", tol: float | None = None, tiles: Tiles | StoredTiles | None = None, packed_tiles: DataFrame | None = None,
    engine: str = "flat", selective: bool = True, local_merge: bool = True, n_locks: int | None = None, checkpoint_every: int | None = 1, snapshots: Snapshots | None = None,
    waves: int = 1, count_tiles: bool = False, resume: tuple[DataFrame, int] | None = None, part_edges: int | None = PART_EDGES, parts: int | None = None,
    layout: Layout | None = None, meter: StageMeter | None = None,
) -> RunResult:
    """Supersteps of ``program``; ``state(id, out_deg, in_deg, .., cur, active)``.

    ``until``: ``inactive`` stops when no vertex changed, ``delta`` when the summed
    change is at most ``tol``, ``fixed`` after ``max_steps``. ``engine``: ``flat``
    (joins on tile or plain edges), ``packed`` (numpy on packed tiles), ``small``
    (plain edges with broadcast offers; ``flat`` where the state is too large to
    broadcast). Tiles are stored by tile and their index by vertex before the
    first step (pass ``StoredTiles`` to share that between runs), plain edges by
    source (``layout`` shares that); after that a step moves vertex state and merged
    messages only. A
    selective step gathers first and reads only the tiles that got something.
    ``part_edges`` cuts denser tiles into parts. ``waves`` > 1 lets each fraction
    of the tiles see the updates of earlier ones, for min and max programs. Steps
    are cut by a reliable checkpoint every ``checkpoint_every`` of them and held
    in executor storage between; None cuts only the result. ``snapshots`` also
    keeps named steps for recovery; ``meter`` adds what each step's stages read and
    shuffled to its metrics.
    """
    if waves > 1 and (program.merge not in ("min", "max") or tiles is None):
        raise ValueError("waves need tiles and an idempotent merge")
    spark, vertices = graph.vertices.sparkSession, graph.vertices
    extra = [c for c in vertices.columns if c not in ("id", "out_deg", "in_deg", "cur", "active", "owner")]
    fixed = ["id", "out_deg", "in_deg", *extra]
    start = resume[0] if resume else vertices.select(*fixed, program.init.cast(program.kind).alias("cur"), program.active.alias("active"))
    if engine == "packed" and (not program.scalar or program.sees_target):
        raise ValueError("packed tiles carry one number a vertex; use the flat path")
    mine = layout is None
    layout = layout or Layout.of(graph, program.both_ways, tiles, packed_tiles, engine, part_edges, parts)
    parts = layout.parts
    skips = selective and layout.tiles is not None and not program.always_active and waves == 1
    stripes, step = layout.tiles.stripes if layout.tiles is not None else None, resume[1] if resume else 0
    if stripes:
        own = ["owner"]
        state = laid_out(start.withColumn("owner", stripe_of(F.col("id"), *stripes)), own, parts, ["owner", "id"])
    else:
        own, state = [], laid_out(start, ["id"], parts)
    weighted = layout.tiles is not None and layout.tiles.packed and paths.reads_weight(state.select(program.x.alias("x")), program.emit)
    work = _Step(program, layout, skips, local_merge, n_locks, count_tiles, weighted)
    metrics, old = [], []
    if meter is not None:
        meter.read()
    try:
        while step < max_steps:
            began, row, held = time.time(), {"step": step + 1}, []
            cut = bool(checkpoint_every) and (step + 1) % checkpoint_every == 0
            for wave in range(waves):
                front = state if program.always_active or not selective else state.where("active")
                if waves > 1:
                    front = state.where("cur is not null")
                with in_place(spark, parts):
                    sent, more = work.messages(front, (wave, waves) if waves > 1 else None, row)
                    met = state.join(work.merged(sent), [*own, "id"], "left").withColumn("new", program.finish.cast(program.kind))
                    after = met.select(*own, *fixed, F.col("new").alias("cur"), _changed(waves, wave).alias("active"), _delta(program).alias("delta"))
                    if cut or waves > 1:
                        after = checkpointed(after)
                    else:
                        after = after.persist()
                        after.count()
                held += [more] if more is not None else []
                old.append(state)
                state = after
            if until != "fixed" or count_tiles:
                active, delta = state.agg(F.count_if("active"), F.sum("delta")).first()
                row |= {"active_vertices": active or 0, "delta": float(delta or 0)}
            step += 1
            row["seconds"] = time.time() - began
            if meter is not None:
                row |= meter.read()
            metrics.append(row)
            if snapshots is not None:
                if step % snapshots.every == 0:
                    snapshots.save(state.select(*fixed, "cur", "active"), step)  # waits for the one before
                else:
                    snapshots.wait()
            if cut or waves > 1:  # what the steps before left behind is not read again
                for d in (*held, *old):
                    d.unpersist()
                    forget(d)
                old = []
            else:
                for d in old[:-1]:
                    d.unpersist()
            if until == "inactive" and not row["active_vertices"] or until == "delta" and row["delta"] <= (tol or 0):
                break
        if old and metrics:  # the last steps were held in storage
            state = checkpointed(state)
    finally:
        if snapshots is not None:
            snapshots.wait()
        if mine:
            layout.drop()
    return RunResult(state.select(*fixed, "cur", "active"), step, metrics)


def _changed(waves: int, wave: int) -> Column:
    changed = ~F.col("new").eqNullSafe(F.col("cur"))
    return changed if waves == 1 else changed | F.col("active") & F.lit(wave > 0)


def _delta(program: EdgeProgram) -> Column:
    """How far a vertex moved; array states count the places."""
    if program.scalar:
        return F.abs(F.coalesce("new", F.lit(0)).cast("double") - F.coalesce("cur", F.lit(0)).cast("double"))
    places = F.zip_with(F.coalesce("new", F.array().cast(program.kind)), F.coalesce("cur", F.array().cast(program.kind)), lambda a, b: F.abs(F.coalesce(a, F.lit(0.0)) - F.coalesce(b, F.lit(0.0))))
    return F.aggregate(places, F.lit(0.0), lambda s, v: s + v)
