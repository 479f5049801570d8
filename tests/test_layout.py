"""What a superstep moves, skips and refuses."""

import importlib
import random

import pytest
from pyspark.sql import functions as F

from tests.test_engine import dijkstra, graph_of, state
from tilegraph import baselines as bl
from tilegraph.algorithms import belief_propagation, core, triangles
from tilegraph.algorithms.belief import belief_on_tiles
from tilegraph.engine.layout import Layout, Stored, StoredTiles, in_place, laid_out, ranges
from tilegraph.graph import Graph, symmetrise
from tilegraph.measures.stages import StageMeter
from tilegraph.sources.rmat import rmat
from tilegraph.tiling import fill_tiles, pack

engine_run = importlib.import_module("tilegraph.engine.run")


@pytest.fixture(scope="module")
def dense(spark):
    """A recursive-matrix graph with several edges a (tile, vertex)."""
    return Graph.of(rmat(spark, 11, 16)).stored()


@pytest.fixture
def unbroadcast(spark):
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)


def step_plan(spark, g, layout, program):
    start = g.vertices.select("id", "out_deg", "in_deg", program.init.cast(program.kind).alias("cur"), F.lit(True).alias("active"))
    now = laid_out(start, ["id"], layout.parts)
    work = engine_run._Step(program, layout, False, True, None, False)
    with in_place(spark, layout.parts):
        sent, _ = work.messages(now, None, {})
        met = now.join(work.merged(sent), "id", "left").withColumn("new", program.finish)
        return met._jdf.queryExecution().executedPlan().toString()


def test_a_step_exchanges_state_and_merged_messages_only(spark, dense, unbroadcast):
    tiles, program = fill_tiles(dense.edges, 256, 512), core.pagerank_exact_program()
    packed = StoredTiles.of(tiles, pack(tiles.edges))
    for layout in (Layout.of(dense, tiles=StoredTiles.of(tiles)), Layout.of(dense, tiles=packed)):
        plan = step_plan(spark, dense, layout, program).splitlines()
        moved = [line for line in plan if "Exchange" in line]
        assert len(moved) == 2 and "(tile_id" in moved[1] and "(id" in moved[0], "gathered state in, merged messages out"
        for i, line in enumerate(plan):
            if "Scan" in line:  # nothing stored is moved or sorted: walk up the branch to the join
                depth = len(line) - len(line.lstrip(" :+-"))
                above = [p for p in plan[:i] if len(p) - len(p.lstrip(" :+-")) < depth]
                upto = next(k for k, p in enumerate(reversed(above)) if "Join" in p)
                assert not any("Exchange" in p or "Sort " in p for p in above[len(above) - upto :])
    plain = step_plan(spark, dense, Layout.of(dense), program)
    assert plain.count("Exchange") == 1 and "Exchange hashpartitioning(id" in plain


def test_tiles_shuffle_less_than_edge_streaming(spark, dense, unbroadcast):
    tiles, program, meter = fill_tiles(dense.edges, 256, 2048), core.pagerank_exact_program(), StageMeter(spark)
    ours = {}
    for name, stored in (("flat", StoredTiles.of(tiles)), ("packed", StoredTiles.of(tiles, pack(tiles.edges)))):
        ours[name] = core.pagerank_exact(dense, 2, tiles=stored, meter=meter).metrics[-1]["shuffle_bytes"]
    meter.read()
    bl.edge_stream_run(dense, program, 2, "fixed")
    streamed = meter.read()["shuffle_bytes"] / 2
    assert 0 < max(ours.values()) < streamed / 2


def test_a_selective_search_reads_fewer_rows(spark):
    """Chains of tiles: a search from the end of the first chain activates a tile at a time."""
    rows = [(i, i + 1, 1) for i in range(30_000)]
    g = graph_of(spark, rows).stored()
    tiles = fill_tiles(g.edges, 512, 1024)
    stored, meter = StoredTiles.of(tiles, row_group_bytes=16 << 10), StageMeter(spark)
    on = core.bfs(g, [29_990], tiles=stored, meter=meter, count_tiles=True)
    off = core.bfs(g, [29_990], tiles=stored, meter=meter, selective=False)
    assert state(on) == state(off) and all(m["active_tiles"] <= 2 for m in on.metrics[:-1])
    index = stored.index.df.count()
    read = [m["input_rows"] - index for m in on.metrics[:-1]]
    assert max(read) < 0.2 * min(m["input_rows"] - index for m in off.metrics)


def test_ranges_cover_the_chunks_and_close_the_smallest_gaps():
    assert ranges([5], 3) == [(15, 17)]
    assert ranges([1, 2, 3, 9, 20, 21], 10, 2) == [(10, 99), (200, 219)]
    rng = random.Random(1)
    for _ in range(50):
        chunks = rng.sample(range(400), rng.randint(1, 60))
        got = ranges(chunks, 7, 8)
        assert len(got) <= 8 and all(any(a <= 7 * c and 7 * c + 6 <= b for a, b in got) for c in chunks)


def test_default_packing_keeps_weights_and_refuses_to_guess_them(spark):
    rng = random.Random(5)
    rows = [(rng.randint(0, 40), rng.randint(0, 40), rng.randint(1, 9)) for _ in range(150)]
    big = (1 << 53) + 1
    rows = [(s, t, w) for s, t, w in dict(((s, t), (s, t, w)) for s, t, w in rows).values() if s != t] + [(0, 99, big)]
    g = graph_of(spark, rows)
    for part_edges in (None, 10):
        tiles = fill_tiles(g.edges, 16, 16)
        got = state(core.sssp(g, 0, tiles=tiles, packed_tiles=pack(tiles.edges, part_edges=part_edges), engine="packed", part_edges=part_edges))
        assert {i: d for i, d in got.items() if d is not None} == dijkstra(rows, 0)
        assert state(core.sssp(g, 0, tiles=tiles, part_edges=part_edges)) == got
    bare = pack(tiles.edges, weight=None)
    with pytest.raises(Exception, match="packed without them"):
        core.sssp(g, 0, tiles=tiles, packed_tiles=bare, engine="packed")
    assert state(core.bfs(g, [0], tiles=tiles, packed_tiles=bare, engine="packed")) == state(core.bfs(g, [0]))
    with pytest.raises(ValueError, match="part_edges"):
        core.bfs(g, [0], tiles=tiles, packed_tiles=bare, engine="packed", part_edges=2)


def test_stripes_parts_storage_and_resumed_layouts_agree(spark, dense):
    tiles = fill_tiles(dense.edges, 256, 512)
    want = state(core.pagerank_exact(dense, 3))
    stripes = StoredTiles.of(tiles, stripes=(8, 32))
    assert state(core.pagerank_exact(dense, 3, tiles=stripes)) == want
    assert state(core.pagerank_exact(dense, 3, tiles=tiles, part_edges=100)) == want
    assert state(core.pagerank_exact(dense, 3, checkpoint_every=None)) == want
    assert state(core.pagerank_exact(dense, 3, checkpoint_every=2)) == want


def test_array_programs_on_tiles(spark):
    rng = random.Random(3)
    pairs = sorted({tuple(sorted((rng.randint(0, 40), rng.randint(0, 40)))) for _ in range(160)})
    g = graph_of(spark, [(a, b, 1) for a, b in pairs if a != b])
    tiles = fill_tiles(g.edges, 16, 16)
    on_tiles = {r["id"]: r["estimate"] for r in triangles.triangles_on_tiles(g, 8, tiles=tiles).collect()}
    assert on_tiles == {r["id"]: r["estimate"] for r in triangles.triangles_minhash(g.edges, 8).collect()}
    e = symmetrise(g.edges).select("src", "dst", F.lit(0.7).alias("w"))
    both = Graph.of(e)
    priors = both.vertices.select("id", F.array(F.lit(0.6), F.lit(0.4)).alias("prior"))
    want = {r["id"]: r["belief"] for r in belief_propagation(e, priors, 2).collect()}
    got = {r["id"]: r["belief"] for r in belief_on_tiles(both, priors, 2, tiles=fill_tiles(e, 16, 16)).collect()}
    assert all(abs(got[i][0] - want[i][0]) < 1e-9 for i in want)
    with pytest.raises(ValueError):
        belief_on_tiles(both, priors, 2, tiles=fill_tiles(e, 16, 16), packed_tiles=pack(tiles.edges), engine="packed")


def test_stored_tables_go_and_settings_return(spark, tmp_path):
    was = spark.conf.get("spark.sql.adaptive.enabled")
    kept = Stored.write(spark.range(9).selectExpr("id", "id * 2 as v"), ["id"], 3, ["id"])
    assert kept.df.count() == 9 and spark.conf.get("spark.sql.adaptive.enabled") == was
    kept.drop()
    assert kept.name not in {t.name for t in spark.catalog.listTables()}
