"""The experiment workloads on the given tables, one JSON line a figure.

``python -m tilegraph.experiments [names]`` runs them on ``$BENCH_SF_DIR`` with
``local[$BENCH_CPUS]``. Times are wall seconds of this machine; counts and bytes
are exact and comparable between machines.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph import baselines as bl
from tilegraph import measures as ms
from tilegraph.algorithms import belief, core, triangles
from tilegraph.engine import balance
from tilegraph.engine.checkpoint import Snapshots
from tilegraph.engine.layout import StoredTiles
from tilegraph.graph import Graph, canonical_undirected, checkpointed, compact_ids
from tilegraph.measures.stages import StageMeter
from tilegraph.plans.choose import capacity
from tilegraph.sources import derive
from tilegraph.sources.rmat import rmat
from tilegraph.streaming.events import shared_folder
from tilegraph.tiling import build_index, decode, fill_tiles, pack, tile_catalog

SIDE, MOST = 256, 512
SCALE, FACTOR = 12, 8
STEPS = 3

Rows = Iterator[dict]


def _graph(s: SparkSession, d: str, name: str = "part_chain") -> Graph:
    edges = rmat(s, SCALE, FACTOR) if name == "rmat" else derive.GRAPHS[name](s, d)
    return Graph.of(edges).stored()


def _drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def _seconds(call: Callable) -> float:
    return round(ms.timed(call)[1], 3)


def algorithms(s: SparkSession, d: str) -> Rows:
    """Seven algorithms: seconds a step, or in all for the three that run to their end."""
    for name in ("part_chain", "rmat"):
        g = _graph(s, d, name)
        first = g.vertices.agg(F.min("id")).first()[0]
        ones = g.vertices.select("id", F.lit(1).alias("x"))
        weak = Graph(g.edges.select("src", "dst", F.lit(0.3).alias("w")), g.vertices)
        priors = g.vertices.select("id", F.array(F.lit(0.6), F.lit(0.4)).alias("prior"))
        runs = {
            "pagerank": (STEPS, lambda: _drain(core.pagerank_exact(g, STEPS, engine="small").state)), "spmv": (STEPS, lambda: _drain(core.spmv(g, ones, STEPS, engine="small").state)),
            "bfs": (1, lambda: core.bfs(g, [first], engine="small")), "wcc": (1, lambda: core.wcc(g, engine="small")), "sssp": (1, lambda: core.sssp(g, first, engine="small")),
            "triangles_minhash": (STEPS, lambda: _drain(triangles.triangles_minhash(g.edges, STEPS))), "belief": (STEPS, lambda: _drain(belief.belief_propagation(weak.edges, priors, 2, iters=STEPS))),
        }
        n = g.edges.count()
        for algorithm, (steps, call) in runs.items():
            t = _seconds(call)
            yield {"graph": name, "edges": n, "algorithm": algorithm, "seconds": round(t / steps, 3), "edges_per_second": round(ms.edge_rate(n * steps, t))}


def _every_graph(s: SparkSession, d: str) -> Iterator[tuple[str, Graph, int]]:
    """All derived graphs and the power-law one, with a block side that fits their ids."""
    for name in (*derive.GRAPHS, "rmat"):
        g = _graph(s, d, name)
        if name in ("doc_line", "page_link"):  # keys of 60 bits
            edges, _ = compact_ids(g.edges)
            g = Graph.of(edges).stored()
        yield name, g, 4096 if name in ("supply_web", "conv_chain") else SIDE


def algorithms_on_tiles(s: SparkSession, d: str) -> Rows:
    """Seven algorithms on tiles of every graph: seconds a step, bytes shuffled and read a step, CPU share."""
    meter = StageMeter(s)
    for name, g, side in _every_graph(s, d):
        stored = StoredTiles.of(fill_tiles(g.edges, side, MOST))
        first = g.vertices.agg(F.min("id")).first()[0]
        ones = g.vertices.select("id", F.lit(1).alias("x"))
        weak = Graph(g.edges.select("src", "dst", F.lit(0.3).alias("w")), g.vertices)
        simple = Graph.of(canonical_undirected(g.edges).select(F.col("u").alias("src"), F.col("v").alias("dst"), F.lit(1).cast("long").alias("w"))).stored()
        priors = g.vertices.select("id", F.array(F.lit(0.6), F.lit(0.4)).alias("prior"))
        runs = {
            "pagerank": lambda: core.pagerank_exact(g, STEPS, tiles=stored).steps, "spmv": lambda: core.spmv(g, ones, STEPS, tiles=stored).steps,
            "bfs": lambda: core.bfs(g, [first], 12, tiles=stored).steps, "wcc": lambda: core.run(g, core.wcc_program(), 12, tiles=stored).steps, "sssp": lambda: core.run(g, core.sssp_program(first), 12, tiles=stored).steps,
            "triangles_minhash": lambda: _drain(triangles.triangles_on_tiles(simple, 4, tiles=fill_tiles(simple.edges, side, MOST))) or 2,
            "belief": lambda: _drain(belief.belief_on_tiles(weak, priors, 2, iters=STEPS, tiles=fill_tiles(weak.edges, side, MOST))) or STEPS,
        }
        n = g.edges.count()
        for algorithm, call in runs.items():
            meter.read()
            steps, t = ms.timed(call)
            m = meter.read()
            yield {"graph": name, "edges": n, "algorithm": algorithm, "steps": steps, "seconds_per_step": round(t / steps, 3), "shuffle_bytes_per_step": m["shuffle_bytes"] // steps,
                   "input_bytes_per_step": m["input_bytes"] // steps, "cpu_share": round(m["cpu_ns"] / 1e6 / max(1, m["run_ms"]), 3), "peak_bytes": m["peak_bytes"]}
        stored.drop()


def strategies(s: SparkSession, d: str) -> Rows:
    """PageRank a step and components to the end, tiles against other strategies, with what each step really shuffles."""
    meter = StageMeter(s)
    for name in ("part_chain", "rmat"):
        g = _graph(s, d, name)
        tiles = fill_tiles(g.edges, SIDE, 2048)
        flat, packed = StoredTiles.of(tiles), StoredTiles.of(tiles, pack(tiles.edges))
        program, how = core.pagerank_exact_program(), {"max_steps": STEPS, "until": "fixed"}
        runs = {
            "tiles_packed": lambda: core.pagerank_exact(g, STEPS, tiles=packed).state, "tiles_flat": lambda: core.pagerank_exact(g, STEPS, tiles=flat).state,
            "by_source": lambda: core.pagerank_exact(g, STEPS).state, "broadcast": lambda: core.pagerank_exact(g, STEPS, engine="small").state,
            "vertex_index": lambda: bl.vertex_index_run(g, program, **how).state, "edge_stream": lambda: bl.edge_stream_run(g, program, **how).state,
            "grid": lambda: bl.grid_run(g, program, SIDE, **how).state, "cached": lambda: bl.cached_run(g, program, **how).state, "triplets": lambda: bl.triplets_run(g, program, **how).state,
            "spread": lambda: bl.spread_run(g, program, **how).state, "minimal": lambda: bl.pagerank_minimal(g, STEPS),
        }
        was = s.conf.get("spark.sql.autoBroadcastJoinThreshold")
        s.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as where no state fits a broadcast
        try:
            for strategy, call in runs.items():
                meter.read()
                t = _seconds(lambda call=call: _drain(call()))
                m = meter.read()
                yield {"graph": name, "algorithm": "pagerank", "strategy": strategy, "seconds_per_step": round(t / STEPS, 3), "shuffle_rows_per_step": m["shuffle_rows"] // STEPS,
                       "shuffle_bytes_per_step": m["shuffle_bytes"] // STEPS, "input_bytes_per_step": m["input_bytes"] // STEPS}
        finally:
            s.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    for name in ("page_link", "rmat"):
        w = _graph(s, d, name)
        edges, _ = compact_ids(w.edges)
        w = Graph.of(edges).stored()
        tiles = StoredTiles.of(fill_tiles(w.edges, SIDE, MOST))
        for strategy, call in (
            ("tiles", lambda: core.wcc(w, tiles=tiles)), ("tiles_all", lambda: core.wcc(w, tiles=tiles, selective=False)), ("small", lambda: core.wcc(w, engine="small")), ("shortcut", lambda: core.wcc(w, shortcut=True)),
            ("vertex_index", lambda: bl.vertex_index_run(w, core.wcc_program())), ("edge_stream", lambda: bl.edge_stream_run(w, core.wcc_program())), ("grid", lambda: bl.grid_run(w, core.wcc_program(), SIDE)),
            ("frontier", lambda: bl.frontier_run(w, core.wcc_program())),
        ):
            meter.read()
            out, t = ms.timed(call)
            m = meter.read()
            yield {"graph": name, "algorithm": "wcc", "strategy": strategy, "seconds": round(t, 3), "steps": out.steps, "shuffle_bytes": m["shuffle_bytes"], "input_bytes": m["input_bytes"]}


def conversion(s: SparkSession, d: str) -> Rows:
    """Bytes an edge against the plain list, and the time of each conversion stage."""
    for name, side in (("part_chain", SIDE), ("user_relay", SIDE), ("supply_web", 4096), ("rmat", SIDE)):
        g, n = _graph(s, d, name), 0
        tiles, t = ms.timed(lambda g=g, side=side: fill_tiles(g.edges, side, MOST))
        packing = _seconds(lambda tiles=tiles: _drain(pack(tiles.edges, index_bytes=4)))
        r = ms.size_report(tile_catalog(tiles.edges, 4)).first()
        n = r["edges"]
        yield {"graph": name, "edges": n, "tiles": r["tiles"], "bytes_per_edge": r["bytes"] / n, "saved": 1 - r["bytes"] / (8 * n), "fill_seconds": round(t, 3), "pack_seconds": packing,
               "edges_per_second": round(ms.edge_rate(n, t + packing))}


def walks(s: SparkSession, d: str) -> Rows:
    """Tiles, mirrors, simulated cache misses and neighbour overlap of each walk on the power-law graph."""
    g = _graph(s, d, "rmat")
    base = None
    for walk in ("hilbert", "row", "column", "z"):
        tiles = fill_tiles(g.edges, 64, 256, walk=walk)
        r, m = ms.size_report(tile_catalog(tiles.edges)).first(), ms.lru_miss(tiles.edges, 32, 8).first()
        o = ms.neighbour_overlap(build_index(tiles.edges)).agg((F.sum("shared") / F.sum("all_ids")).alias("o")).first()[0]
        rate = m["misses"] / m["accesses"]
        base = base or rate
        yield {"walk": walk, "tiles": r["tiles"], "mirrors": r["mirrors"], "miss_rate": round(rate, 4), "more_misses": round(ms.relative_excess(rate, base), 4), "overlap": round(o or 0, 4)}


def walk_runs(s: SparkSession, d: str) -> Rows:
    """PageRank, search and components on tiles of each walk: seconds and bytes shuffled a step."""
    g, meter = _graph(s, d, "rmat"), StageMeter(s)
    first = g.edges.groupBy("src").count().orderBy(F.desc("count"), "src").first()[0]
    for walk in ("hilbert", "row", "column", "z"):
        stored = StoredTiles.of(fill_tiles(g.edges, 64, 256, walk=walk))
        for algorithm, call in (
            ("pagerank", lambda: core.pagerank_exact(g, STEPS, tiles=stored)), ("bfs", lambda: core.bfs(g, [first], tiles=stored)), ("wcc", lambda: core.wcc(g, tiles=stored)),
        ):
            meter.read()
            out, t = ms.timed(call)
            yield {"walk": walk, "algorithm": algorithm, "steps": out.steps, "seconds_per_step": round(t / out.steps, 3), "shuffle_bytes_per_step": meter.read()["shuffle_bytes"] // out.steps}
        stored.drop()


def splits(s: SparkSession, d: str) -> Rows:
    """Largest piece of work, partial rows, seconds and bytes shuffled with one part, the formula's parts and ten times as many."""
    g, meter = _graph(s, d, "rmat"), StageMeter(s)
    tiles = fill_tiles(g.edges, 256, 2048)
    cat = checkpointed(tile_catalog(tiles.edges))
    best = balance.best_part_edges(256, 50e6, 100e6, 64, 61)
    for name, policy, factor in (("one", "none", 1), ("formula", "formula", 1), ("ten_fold", "formula", 10)):
        parts = balance.split_tiles(cat, policy, best, factor)
        p = parts.agg(F.count("*").alias("parts"), F.max(F.col("to_edge") - F.col("from_edge")).alias("largest")).first()
        partials = balance.with_parts(tiles.edges, parts).select("tile_id", "part", "dst").distinct().count()
        stored = StoredTiles.of(tiles, part_edges=None if policy == "none" else max(1, int(best / factor)))
        meter.read()
        t = _seconds(lambda stored=stored: core.pagerank_exact(g, STEPS, tiles=stored))
        yield {"policy": name, "parts": p["parts"], "largest_part_edges": p["largest"], "partial_rows": partials, "seconds_per_step": round(t / STEPS, 3), "shuffle_bytes_per_step": meter.read()["shuffle_bytes"] // STEPS}
        stored.drop()


def selective(s: SparkSession, d: str) -> Rows:
    """A search along a long chain beside a power-law graph, with and without skipping: tiles and stored rows really read in each step.

    Rows are those the scans of tiles and index returned; the byte counters of
    local files leave out what Parquet reads on threads of its own.
    """
    chain = s.range(40_000).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))
    web = rmat(s, SCALE, FACTOR).select((F.col("src") + 40_000).alias("src"), (F.col("dst") + 40_000).alias("dst"), F.col("w").cast("long").alias("w"))
    g = Graph.of(chain.unionByName(web)).stored()
    tiles, meter, total = fill_tiles(g.edges, 512, 1024), StageMeter(s), 0
    stored = StoredTiles.of(tiles, row_group_bytes=16 << 10)
    cat = checkpointed(tile_catalog(tiles.edges))
    whole, index_rows = ms.bytes_scanned(cat), stored.index.df.count()
    on = core.bfs(g, [39_990], 6, tiles=stored, count_tiles=True, meter=meter)
    off = core.bfs(g, [39_990], 6, tiles=stored, selective=False, meter=meter)
    for x, y in zip(on.metrics, off.metrics, strict=True):
        total += x["input_rows"]
        yield {"step": x["step"], "active_tiles": x["active_tiles"], "tiles": tiles.n_tiles, "tile_bytes": whole, "index_rows": index_rows, "rows": x["input_rows"], "rows_without": y["input_rows"],
               "seconds": round(x["seconds"], 3), "seconds_without": round(y["seconds"], 3)}
    yield {"saved": round(1 - total / sum(y["input_rows"] for y in off.metrics), 4)}


def ownership(s: SparkSession, d: str) -> Rows:
    """Stripes against contiguous ranges of owners: total load and bursts; contention by number of locks."""
    g = _graph(s, d, "rmat")
    index = checkpointed(build_index(fill_tiles(g.edges, 64, 256).edges))
    for name, owner in (("stripes", "(id div 16) % 4"), ("ranges", f"id div {1 << (SCALE - 2)}")):
        load = index.where("is_tgt").groupBy(F.expr(owner).alias("owner")).agg(F.count("*").alias("updates"))
        most = ms.burst(index, F.expr(owner), 4).agg(F.max("most")).first()[0]
        yield {"owners": name, "imbalance": round(ms.imbalance(load, "updates"), 4), "largest_burst": most}
    for locks in (1, 8, 64):
        top = ms.contention(g.edges.select(F.col("dst").alias("id")), locks).agg(F.max("updates")).first()[0]
        yield {"locks": locks, "most_updates": top}


def updates(s: SparkSession, d: str) -> Rows:
    """PageRank a step by owner layout and by the way updates of one target meet."""
    g = _graph(s, d, "rmat")
    tiles, meter = fill_tiles(g.edges, 64, 256), StageMeter(s)
    flat, striped = StoredTiles.of(tiles), StoredTiles.of(tiles, stripes=(16, 64))
    for name, how in (
        ("hashed_owners", {"tiles": flat}), ("striped_owners", {"tiles": striped}), ("no_local_merge", {"tiles": flat, "local_merge": False}), ("salted_merge", {"tiles": flat, "local_merge": False, "n_locks": 8}),
    ):
        meter.read()
        t = _seconds(lambda how=how: core.pagerank_exact(g, STEPS, **how))
        yield {"update": name, "seconds_per_step": round(t / STEPS, 3), "shuffle_bytes_per_step": meter.read()["shuffle_bytes"] // STEPS}


def recovery(s: SparkSession, d: str) -> Rows:
    """Cost of a snapshot each step, and a resumed run against a straight one."""
    g = _graph(s, d)
    plain = _seconds(lambda: core.pagerank_exact(g, STEPS))
    kept = Snapshots(shared_folder(s, "snapshots"))
    saved = _seconds(lambda: core.pagerank_exact(g, STEPS, snapshots=kept))
    beside = _seconds(lambda: core.pagerank_exact(g, STEPS, snapshots=Snapshots(shared_folder(s, "beside"), beside=True)))
    held = _seconds(lambda: core.pagerank_exact(g, STEPS, checkpoint_every=None))
    again = core.pagerank_exact(g, 2 * STEPS, resume=kept.resume(s)).state
    apart = ms.delta(again, core.pagerank_exact(g, 2 * STEPS).state)
    yield {"seconds": plain, "seconds_with_snapshots": saved, "seconds_with_snapshots_beside": beside, "seconds_without_checkpoints": held, "bytes_per_step": ms.checkpoint_bytes(g.vertices.count(), 8), "resumed_differs_by": apart}


def product_trace(s: SparkSession, d: str) -> Rows:
    """Bytes each step of five products really reads and shuffles, its seconds, CPU share and garbage collection."""
    g, meter = _graph(s, d, "rmat"), StageMeter(s)
    tiles = fill_tiles(g.edges, SIDE, MOST)
    for name, stored in (("flat", StoredTiles.of(tiles)), ("packed", StoredTiles.of(tiles, pack(tiles.edges)))):
        out = core.spmv(g, g.vertices.select("id", F.lit(1).alias("x")), 5, weighted=False, tiles=stored, meter=meter)
        for m in out.metrics:
            yield {"engine": name, "step": m["step"], "bytes": m["input_bytes"], "shuffle_bytes": m["shuffle_bytes"], "seconds": round(m["seconds"], 3), "cpu_share": round(m["cpu_ns"] / 1e6 / max(1, m["run_ms"]), 3), "gc_ms": m["gc_ms"]}


def growth(s: SparkSession, d: str) -> Rows:
    """Packed PageRank on power-law graphs of growing size: edges a second and bytes an edge."""
    for scale in (10, 12, 14):
        g = Graph.of(rmat(s, scale, 16)).stored()
        tiles = fill_tiles(g.edges, 1024, 4096)
        stored, n = StoredTiles.of(tiles, pack(tiles.edges)), g.edges.count()
        t = _seconds(lambda: core.pagerank_exact(g, STEPS, tiles=stored)) / STEPS
        size = tile_catalog(tiles.edges, 4).agg(F.sum("bytes")).first()[0]
        yield {"edges": n, "tiles": tiles.n_tiles, "seconds_per_step": round(t, 3), "edges_per_second": round(n / t), "bytes_per_edge": round(size / n, 2)}
        stored.drop()


def transport(s: SparkSession, d: str) -> Rows:
    """Rows a second through the Arrow exchange by batch size."""
    was = s.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        for size in (16, 256, 4096, 65_536):
            s.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(size))
            t = _seconds(lambda: _drain(s.range(1 << 20).mapInArrow(lambda batches: batches, "id long")))
            yield {"batch_rows": size, "rows_per_second": round((1 << 20) / t), "bytes_per_second": round((8 << 20) / t)}
    finally:
        s.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)


def pay_back(s: SparkSession, d: str) -> Rows:
    """Steps after which conversion has paid off, by seconds and by rows shipped."""
    g = _graph(s, d)
    tiles, prep = ms.timed(lambda: fill_tiles(g.edges, SIDE, MOST))
    ready, more = ms.timed(lambda: checkpointed(pack(tiles.edges)))
    ours = _seconds(lambda: _drain(core.pagerank_exact(g, STEPS, tiles=tiles, packed_tiles=ready, engine="packed").state)) / STEPS
    other = _seconds(lambda: _drain(bl.edge_stream_run(g, core.pagerank_exact_program(), STEPS, "fixed").state)) / STEPS
    yield {"prep_seconds": round(prep + more, 3), "seconds_per_step": round(ours, 3), "edge_stream_seconds_per_step": round(other, 3), "pays_off_after": ms.break_even(prep + more, 0, ours, other)}
    back = _seconds(lambda: _drain(decode(ready)))
    yield {"decode_seconds": back}


def one_thread(s: SparkSession, d: str) -> Rows:
    """A host loop on one thread against the engine."""
    g = _graph(s, d)
    rows = g.edges.select("src", "dst").toPandas().to_numpy(np.int64)
    n = int(rows.max()) + 1
    single = _seconds(lambda: bl.single_run(rows, n, "pagerank", STEPS)) / STEPS
    ours = _seconds(lambda: _drain(core.pagerank_exact(g, STEPS, engine="small").state)) / STEPS
    cores = int(os.environ.get("BENCH_CPUS", "8"))
    yield {"single_seconds": round(single, 4), "engine_seconds": round(ours, 4), "cores": cores, "matched_by": ms.cost_cores({cores: ours}, single)[0]}


def estimator(s: SparkSession, d: str) -> Rows:
    """Relative error of the triangle estimate as rounds grow."""
    e = checkpointed(derive.user_relay(s, d))
    exact = triangles.triangles_exact(e).agg(F.expr("sum(triangles) div 3")).first()[0]
    for rounds in (4, 16, 64):
        est = triangles.triangles_minhash(e, rounds).agg(F.expr("sum(estimate) div 3000")).first()[0]
        yield {"rounds": rounds, "estimate": est, "exact": exact, "relative_error": round(ms.relative_error(est, exact), 4)}


def capacity_model(s: SparkSession, d: str) -> Rows:
    """Sizes of graphs too large to run here, by formula and labelled so."""
    for n, b in ((64.4e9, 2.5), (1e12, 5.2), (1e13, 5.2)):
        yield {"edges": n, "kind": "formula"} | {k: round(v) for k, v in capacity(n, b).items()}


def scaling(s: SparkSession, d: str) -> Rows:
    """PageRank a step by cores, each in a session of its own."""
    times: dict[int, float] = {}
    for cores in (1, 2, 4, 8):
        env = os.environ | {"BENCH_CPUS": str(cores), "BENCH_SF_DIR": d}
        got = subprocess.run([sys.executable, "-m", "tilegraph.experiments", "one_thread"], env=env, cwd=Path(__file__).resolve().parents[1], capture_output=True, text=True, check=True, timeout=600)
        row = json.loads(got.stdout.strip().splitlines()[-1])
        times[cores] = row["engine_seconds"]
        yield {"cores": cores, "seconds_per_step": times[cores], "speed_up": round(times[1] / times[cores], 2)}


WORKLOADS: dict[str, Callable[[SparkSession, str], Rows]] = {
    f.__name__: f
    for f in (algorithms, algorithms_on_tiles, strategies, conversion, walks, walk_runs, splits, selective, ownership, updates, recovery, product_trace, growth, transport, pay_back, one_thread, estimator, capacity_model, scaling)
}


def main(names: list[str]) -> None:
    cores = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cores}]").appName("experiments").config("spark.sql.shuffle.partitions", cores)
        .config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    _drain(spark.range(8).mapInArrow(lambda batches: batches, "id long"))  # starts the session's workers
    for name in names or WORKLOADS:
        for row in WORKLOADS[name](spark, os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.01")):
            print(json.dumps({"workload": name} | row), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
