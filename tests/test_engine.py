"""Algorithms against plain Python, and every execution against every other."""

import heapq
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilegraph import baselines as bl
from tilegraph import measures as ms
from tilegraph.algorithms import belief_propagation, core, triangles
from tilegraph.engine import EdgeProgram, balance
from tilegraph.engine.checkpoint import Snapshots
from tilegraph.graph import Graph, check_schema, compact_ids, neighbours, subgraph, symmetrise
from tilegraph.plans.choose import Shape, capacity, choose, explain
from tilegraph.tiling import build_index, fill_tiles, pack, tile_catalog
from tests.test_tiles import TINY9


def graph_of(spark, rows):
    return Graph.of(spark.createDataFrame([(s, t, w) for s, t, w in rows], "src long, dst long, w long"))


@pytest.fixture(scope="module")
def tiny(spark):
    return graph_of(spark, [(s, t, 1) for _, s, t in TINY9])


@pytest.fixture(scope="module")
def medium(spark):
    rng = random.Random(2)
    rows = {(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(200)} | {(i, i + 1) for i in range(100, 120)}
    rows = [(s, t, rng.randint(1, 9)) for s, t in sorted(rows) if s != t]
    return rows, graph_of(spark, rows)


def state(result):
    return {r["id"]: r["cur"] for r in result.state.collect()}


def test_tiny_pagerank_matches_the_given_values(tiny):
    assert state(core.pagerank_exact(tiny, 1)) == {1: 150000000, 2: 575000000, 3: 1566666666, 4: 433333333, 5: 858333333, 6: 716666666}
    assert state(core.pagerank_exact(tiny, 10)) == {1: 150000000, 2: 213750000, 3: 543581962, 4: 228948228, 5: 278619136, 6: 293817365}


def test_tiny_others(spark, tiny):
    assert state(core.bfs(tiny, [1])) == {1: 0, 2: 1, 5: 1, 4: 2, 6: 2, 3: 2}
    assert set(state(core.wcc(tiny)).values()) == {1}
    x = spark.createDataFrame([(i, i) for i in range(1, 7)], "id long, x long")
    assert state(core.spmv(tiny, x)) == {1: 0, 2: 1, 5: 5, 4: 5, 6: 9, 3: 15}
    assert sum(r["triangles"] for r in triangles.triangles_exact(tiny.edges).collect()) == 3 * 4
    tiles = fill_tiles(tiny.edges.withColumn("seq_in", F.monotonically_increasing_id()), 3, 4, first_id=1)
    out = core.bfs(tiny, [1], tiles=tiles, count_tiles=True)
    assert out.metrics[0]["active_tiles"] == 1


def test_pagerank_norms_and_dangling(medium):
    rows, g = medium
    ids = sorted({v for r in rows for v in r[:2]})
    deg = {i: sum(s == i for s, *_ in rows) for i in ids}
    for norm, spread in (("unit", "drop"), ("prob", "drop"), ("prob", "spread")):
        n = len(ids)
        rank = dict.fromkeys(ids, 1.0 if norm == "unit" else 1 / n)
        for _ in range(3):
            lost = sum(rank[i] for i in ids if not deg[i]) / n if spread == "spread" else 0
            new = {i: (0.15 if norm == "unit" else 0.15 / n) + 0.85 * lost for i in ids}
            for s, t, _ in rows:
                new[t] += 0.85 * rank[s] / deg[s]
            rank = new
        got = state(core.pagerank(g, iters=3, norm=norm, dangling=spread))
        assert all(math.isclose(got[i], rank[i], rel_tol=1e-9) for i in ids)
        if spread == "spread":
            assert math.isclose(sum(got.values()), 1, rel_tol=1e-9)


def dijkstra(rows, source):
    out, heap, best = {}, [(0, source)], {}
    for s, t, w in rows:
        best.setdefault(s, []).append((t, w))
    while heap:
        d, v = heapq.heappop(heap)
        if v not in out:
            out[v] = d
            for t, w in best.get(v, []):
                heapq.heappush(heap, (d + w, t))
    return out


def test_paths_equal_on_every_engine(medium):
    rows, g = medium
    want = dijkstra(rows, 0)
    for shards, most, side in ((1, 16, 16), (3, 8, 32)):
        tiles = fill_tiles(g.edges, side, most, shards=shards)
        packed = pack(tiles.edges, weight="f64")
        for how in ({}, {"tiles": tiles}, {"tiles": tiles, "selective": False, "local_merge": False}, {"engine": "small"}, {"tiles": tiles, "packed_tiles": packed, "engine": "packed"}, {"n_locks": 4}):
            got = state(core.sssp(g, 0, **how))
            assert {i: d for i, d in got.items() if d is not None} == want, how


def test_components_and_ranks_equal_on_every_engine(medium):
    rows, g = medium
    tiles = fill_tiles(g.edges, 16, 16)
    packed = pack(tiles.edges)
    label = {v: v for r in rows for v in r[:2]}
    for _ in range(len(label)):
        for s, t, _ in rows:
            label[s] = label[t] = min(label[s], label[t])
    for how in ({}, {"shortcut": True}, {"tiles": tiles}, {"tiles": tiles, "waves": 2, "selective": False}, {"tiles": tiles, "packed_tiles": packed, "engine": "packed"}):
        assert state(core.wcc(g, **how)) == label, how
    exact = state(core.pagerank_exact(g, 3))
    assert state(core.pagerank_exact(g, 3, tiles=tiles, packed_tiles=packed, engine="packed")) == exact
    order, mapping = compact_ids(g.edges)
    dense = {r["id"]: r["dense"] for r in mapping.collect()}
    assert [dense[i] for i in sorted(dense)] == list(range(len(dense)))
    single = bl.single_run(np.array([(r["src"], r["dst"]) for r in order.collect()]), len(dense), "pagerank", 3)
    assert {i: int(single[dense[i]]) for i in dense} == exact


def test_components_of_wide_ids_do_not_overflow(spark):
    top = 1 << 60
    rows = [(k, top - k, 1) for k in range(40)]
    assert state(core.wcc(graph_of(spark, rows))) == {v: k for k, t, _ in rows for v in (k, t)}


def test_strategies_equal_the_engine(medium):
    _, g = medium
    program = core.bfs_program([0])
    want = state(core.bfs(g, [0]))
    for call in (bl.vertex_index_run, bl.edge_stream_run, bl.triplets_run, bl.spread_run, bl.cached_run, bl.frontier_run, lambda g, p: bl.grid_run(g, p, 16)):
        assert state(call(g, program)) == want
    assert {r["id"]: r["rank"] for r in bl.pagerank_minimal(g, 2).collect()} == state(core.pagerank_exact(g, 2))


def test_resume_equals_a_straight_run(spark, medium, tmp_path):
    _, g = medium
    snaps = Snapshots(f"{tmp_path}/snaps")
    assert snaps.resume(spark) is None
    core.pagerank_exact(g, 3, snapshots=snaps)
    (tmp_path / "snaps" / "step=9").mkdir()  # a step that was being written
    kept, step = snaps.resume(spark)
    assert step == 3
    assert state(core.pagerank_exact(g, 6, resume=(kept, step))) == state(core.pagerank_exact(g, 6))


def test_programs_are_checked(medium):
    _, g = medium
    core.wcc_program().assert_mergeable([3, 1, 2])
    with pytest.raises(ValueError):
        EdgeProgram("median", F.lit(0), F.col("cur"), F.col("x"), "median", F.col("msg"), lambda x, w: x)
    with pytest.raises(ValueError):
        core.sssp(Graph(g.edges.withColumn("w", -F.col("w")), g.vertices), 0)
    with pytest.raises(ValueError):
        core.pagerank_exact(g, 1, waves=2)
    with pytest.raises(ValueError):
        check_schema(g.edges, {"src": "string"})
    report = core.sssp(graph_of(g.edges.sparkSession, [(0, 1, -1), (1, 0, -1)]), 0, on_negative="report")
    assert report.metrics[-1]["negative_cycle"]


def test_triangle_estimates_get_closer(spark):
    rows = [(i, j, 1) for i in range(24) for j in range(i)] + [(100 + i, 101 + i, 1) for i in range(30)]
    e = spark.createDataFrame(rows, "src long, dst long, w long")
    exact = sum(r["triangles"] for r in triangles.triangles_exact(e).collect()) / 3
    assert exact == 24 * 23 * 22 / 6
    errors = [ms.relative_error(triangles.total_estimate(triangles.triangles_minhash(e, k)), exact) for k in (2, 64)]
    assert errors[1] < 0.15 and errors[1] <= errors[0]


def test_belief_is_exact_on_a_tree(spark):
    arcs, m, w = [(0, 1), (1, 2), (1, 3), (3, 4)], 2, 0.8
    prior = {0: [0.9, 0.1], 1: [0.5, 0.5], 2: [0.3, 0.7], 3: [0.6, 0.4], 4: [0.2, 0.8]}
    joint = {}
    for code in range(m**5):
        x = [code >> i & 1 for i in range(5)]
        p = math.prod(prior[i][x[i]] for i in range(5)) * math.prod(w if x[a] == x[b] else 1 - w for a, b in arcs)
        joint[tuple(x)] = p
    total = sum(joint.values())
    e = symmetrise(spark.createDataFrame([(a, b, w) for a, b in arcs], "src long, dst long, w double"))
    priors = spark.createDataFrame([(i, p) for i, p in prior.items()], "id long, prior array<double>")
    for potential in ("agree", [[0.8, 0.2], [0.2, 0.8]]):
        got = {r["id"]: r["belief"] for r in belief_propagation(e, priors, m, potential, 6, exclude_reverse=True).collect()}
        for i in range(5):
            assert math.isclose(got[i][0], sum(p for x, p in joint.items() if x[i] == 0) / total, rel_tol=1e-6)
    loose = belief_propagation(e, priors, m, "agree", 2).collect()
    assert all(math.isclose(sum(r["belief"]), 1, rel_tol=1e-9) for r in loose)


def test_split_formula():
    best = balance.best_part_edges(65_536, 50e6, 100e6, 64, 61)
    assert round(best) == 137_518 and balance.n_parts(1_000_000, best) == 8 and balance.n_parts(1, best) == 1


def test_split_parts_cover_and_sum_to_the_same(spark, medium):
    rows, g = medium
    tiles = fill_tiles(g.edges, 16, 16)
    cat = tile_catalog(tiles.edges)
    for policy, factor in (("none", 1), ("formula", 1), ("formula", 10)):
        parts = balance.split_tiles(cat, policy, 7.0, factor)
        spans = sorted((r["tile_id"], r["from_edge"], r["to_edge"]) for r in parts.collect())
        edges_of = {r["tile_id"]: r["n_edges"] for r in cat.collect()}
        for t, n in edges_of.items():
            mine = [(a, b) for x, a, b in spans if x == t]
            assert mine[0][0] == 0 and mine[-1][1] == n and all(p[1] == q[0] for p, q in zip(mine, mine[1:], strict=False))
        dealt = balance.with_parts(tiles.edges, parts)
        got = {(r["tile_id"], r["part"]): r["n"] for r in dealt.groupBy("tile_id", "part").agg(F.count("*").alias("n")).collect()}
        assert got == {(r["tile_id"], r["part"]): r["to_edge"] - r["from_edge"] for r in parts.collect()}
    assert set(balance.sample_rates(pack(tiles.edges), 1.0)) == {"rate_min", "rate_max"}


def test_measures(spark, medium):
    _, g = medium
    tiles = fill_tiles(g.edges, 16, 16)
    cat, index = tile_catalog(tiles.edges), build_index(tiles.edges)
    n = g.edges.count()
    report = ms.size_report(cat).first()
    assert report["edges"] == n and report["raw_bytes"] == ms.raw_bytes(n)
    assert ms.imbalance(ms.worker_load(cat, 2)) >= 0
    assert ms.contention(g.edges.select(F.col("dst").alias("id")), 4).agg(F.sum("updates")).first()[0] == n
    assert sum(r["shared"] for r in ms.neighbour_overlap(index).collect()) > 0
    assert ms.break_even(144, 48.6, 1.87, 5.99) == 24 and ms.break_even(10, 0, 2, 1) is None
    assert ms.cost_cores({1: 9.0, 2: 5.0, 4: 3.0}, 6.0) == (2, 2.0)
    assert round(ms.relative_excess(47.49, 26.12), 3) == 0.818
    assert ms.bytes_scanned(cat) == report["bytes"]
    assert ms.topk_overlap(g.vertices, g.vertices, 5, "in_deg") == 1.0 and ms.delta(g.vertices, g.vertices, "in_deg") == 0
    shape = Shape.of(g.vertices, cat)
    assert choose(shape) == "small" and explain(shape)["edges_per_mirror"] > 0
    assert choose(Shape(10**9, 10**11, 10**10, 10**5)) == "packed" and choose(Shape(10**9, 10**9, 10**9, 10**5)) == "flat"
    assert 25e6 < capacity(12.5e12, 2.5)["tiles"] < 60e6


def test_graph_utilities(spark, medium):
    rows, g = medium
    start = spark.createDataFrame([(0,)], "id long")
    want, front = {0: 0}, {0}
    for hop in (1, 2):
        front = {t for s, t, _ in rows if s in front} - want.keys()
        want |= dict.fromkeys(front, hop)
    assert {r["id"]: r["hop"] for r in neighbours(g.edges, start, 2).collect()} == want
    part = subgraph(g, F.col("w") > 4, F.col("id") % 2 == 0)
    assert sorted((r["src"], r["dst"]) for r in part.edges.collect()) == sorted((s, t) for s, t, w in rows if w > 4 and s % 2 == 0 and t % 2 == 0)
    assert all(r["src"] is not None for r in symmetrise(g.edges).collect())
