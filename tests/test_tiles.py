"""Curve, tile filling, encoding: the worked example and properties."""

import random

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tilegraph import measures as ms
from tilegraph.functions.curve import AFTER, DIGIT, hilbert_index, hilbert_point, start_state
from tilegraph.tiling import build_index, decode, fill_tiles, pack, read_tiles, tile_catalog, write_tiles
from tilegraph.tiling.encode import _pack_one, unpack_arrays
from tilegraph.tiling.fill import PrefixFiller, fill_rows

TINY9 = [(1, 1, 2), (2, 1, 5), (3, 4, 5), (4, 5, 4), (5, 4, 6), (6, 5, 6), (7, 4, 3), (8, 5, 3), (9, 6, 3)]


@pytest.fixture(scope="module")
def tiny9(spark):
    df = spark.createDataFrame(TINY9, "seq_in long, src long, dst long")
    return df.selectExpr("*", "cast(1 as bigint) as w")


def position(i, j, k):
    s, d = int(start_state(k)), 0
    for level in range(k - 1, -1, -1):
        at = 4 * s + 2 * (i >> level & 1) + (j >> level & 1)
        d, s = d + (DIGIT[at] << 2 * level), AFTER[at]
    return d


@pytest.mark.parametrize("k", [1, 2, 3, 4, 5])
def test_curve_is_a_walk_over_neighbours(k):
    cell = {position(i, j, k): (i, j) for i in range(1 << k) for j in range(1 << k)}
    assert sorted(cell) == list(range(4**k))
    assert all(abs(cell[d][0] - cell[d + 1][0]) + abs(cell[d][1] - cell[d + 1][1]) == 1 for d in range(4**k - 1))
    assert [cell[d] for d in range(3)] == [(0, 0), (0, 1), (1, 1)]


def test_curve_columns_match_and_invert(spark):
    from pyspark.sql import functions as F

    rows = spark.range(1024).selectExpr("id div 32 as i", "id % 32 as j").withColumn("d", hilbert_index(F.col("i"), F.col("j"), 5)).withColumn("p", hilbert_point(F.col("d"), 5)).collect()
    assert all(r["d"] == position(r["i"], r["j"], 5) and (r["p"]["bi"], r["p"]["bj"]) == (r["i"], r["j"]) for r in rows)
    wide = spark.range(64).selectExpr("id * 1048577 as i", "id * 2097143 as j").withColumn("d", hilbert_index(F.col("i"), F.col("j"), 28)).collect()
    assert all(r["d"] == position(r["i"], r["j"], 28) for r in wide)


def test_worked_example(tiny9):
    tiles = fill_tiles(tiny9, side=3, most=4, edge_order="arrival", first_id=1) if "seq_in" in tiny9.columns else None
    rows = {(r["src"], r["dst"]): (r["tile_id"] + 1, r["ls"] + 1, r["lt"] + 1) for r in tiles.edges.collect()}
    assert tiles.n_tiles == 2
    assert rows == {(1, 2): (1, 1, 2), (1, 5): (1, 1, 3), (4, 5): (1, 4, 3), (5, 4): (1, 3, 4), (4, 6): (2, 1, 2), (5, 6): (2, 3, 2), (4, 3): (2, 1, 4), (5, 3): (2, 3, 4), (6, 3): (2, 2, 4)}
    index = sorted((r["tile_id"], r["local_id"], r["id"]) for r in build_index(tiles.edges).collect())
    assert [i for t, _, i in index if t == 0] == [1, 2, 5, 4] and [i for t, _, i in index if t == 1] == [4, 6, 5, 3]
    cat = {r["tile_id"]: (r["n_edges"], r["n_targets"], r["enc"], r["bytes"]) for r in tile_catalog(tiles.edges, index_bytes=4).collect()}
    assert cat == {0: (4, 3, "list", 32), 1: (5, 2, "rows", 34)}
    assert {r["tile_id"]: r["bytes"] for r in pack(tiles.edges, index_bytes=4, weight=None).collect()} == {0: 32, 1: 34}


edges = st.lists(st.tuples(st.integers(0, 3), st.integers(0, 12), st.integers(0, 12), st.integers(1, 9)), max_size=60)


@settings(max_examples=60, deadline=None)
@given(edges, st.integers(2, 8), st.sampled_from(["prefix", "block", "lookahead"]))
def test_filling_keeps_edges_and_limit(rows, most, close):
    rows = sorted(rows)
    out = list(fill_rows(iter(rows), most, close))
    assert sorted((s, t, w) for _, _, s, t, w, *_ in out) == sorted(r[1:] for r in rows)
    seen: dict[int, dict[int, int]] = {}
    for tile, _, s, t, _, ls, lt in out:
        local = seen.setdefault(tile, {})
        assert local.setdefault(s, ls) == ls and local.setdefault(t, lt) == lt
    assert all(len(v) <= most and sorted(v.values()) == list(range(len(v))) for v in seen.values())
    assert sorted(seen) == list(range(len(seen)))
    if close == "prefix":
        firsts = {}
        for tile, _, s, t, *_ in out:
            firsts.setdefault(tile, {s, t})
        assert all(len(seen[k].keys() | firsts[k + 1]) > most for k in range(len(seen) - 1))


@settings(max_examples=200, deadline=None)
@given(edges, st.integers(2, 8), st.integers(1, 20), st.integers(1, 9))
def test_filling_by_arrays_equals_filling_by_rows(rows, most, batch, step):
    rows = sorted(rows)
    filler, out = PrefixFiller(most), []
    filler.step = step
    for at in range(0, len(rows), batch):
        part = rows[at : at + batch]
        s, t = np.array([r[1] for r in part], np.int64), np.array([r[2] for r in part], np.int64)
        for lo, hi, tile, seq, ls, lt in filler.take(s, t):
            out += [(tile, seq + k, *part[lo + k][1:], int(ls[k]), int(lt[k])) for k in range(hi - lo)]
    assert out == list(fill_rows(iter(rows), most, "prefix"))


def test_edges_without_an_end_are_in_no_tile(spark):
    df = spark.createDataFrame([(1, 2, 1), (None, 2, 1), (3, None, 1)], "src long, dst long, w long")
    assert [(r["src"], r["dst"]) for r in fill_tiles(df, 4, 4).edges.collect()] == [(1, 2)]


def test_a_tile_needs_two_places():
    with pytest.raises(ValueError):
        list(fill_rows(iter([(0, 1, 2, 1)]), 1, "prefix"))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 9), st.integers(0, 9)), min_size=1, max_size=80), st.sampled_from([None, "f32", "f64"]), st.sampled_from([None, "list", "rows"]))
def test_packing_round_trip_and_choice(pairs, weight, force):
    ids = sorted({v for p in pairs for v in p})
    rows = pd.DataFrame([(0, k, 10 * s, 10 * t, k + 1, ids.index(s), ids.index(t)) for k, (s, t) in enumerate(pairs)], columns=["tile_id", "seq", "src", "dst", "w", "ls", "lt"])
    p = _pack_one(rows, 8, weight, force).iloc[0]
    ls, lt, w = unpack_arrays(p["enc"], p["src"], p["tgt"], p["cnt"], p["wt"], p["n_edges"])
    assert (pd.Series(lt).diff().fillna(0) >= 0).all()
    back = sorted((p["index"][a], p["index"][b]) for a, b in zip(ls, lt, strict=True))
    assert back == sorted((10 * s, 10 * t) for s, t in pairs)
    if weight:
        assert sorted(w) == list(range(1, len(pairs) + 1))
    if force is None:
        e, t = p["n_edges"], p["n_targets"]
        assert (p["enc"] == "rows") == (e > 2 * t)
        assert len(p["src"]) + len(p["tgt"]) + len(p["cnt"] or b"") == min(4 * e, 2 * e + 4 * t)


def test_hub_counts_need_wide_rows():
    n = 70_000
    rows = pd.DataFrame({"tile_id": 0, "seq": range(n), "src": [1 + k % 60_000 for k in range(n)], "dst": 0, "w": 1, "ls": [1 + k % 60_000 for k in range(n)], "lt": 0})
    p = _pack_one(rows, 8, None, None).iloc[0]
    assert p["enc"] == "rows4" and len(unpack_arrays(p["enc"], p["src"], p["tgt"], p["cnt"], None, n)[1]) == n


def test_shards_walks_and_store(spark, tmp_path):
    rng = random.Random(1)
    rows = list({(rng.randint(0, 300), rng.randint(0, 300)) for _ in range(2500)}) + [(1 << 33, 5)]
    df = spark.createDataFrame([(*r, 2) for r in rows], "src long, dst long, w long")
    for walk in ("hilbert", "row", "column", "z"):
        tiles = fill_tiles(df, 32, 40, walk=walk, shards=3)
        flat = tiles.edges.collect()
        assert sorted((r["src"], r["dst"]) for r in flat) == sorted(rows)
        assert {r["tile_id"] for r in flat} == set(range(tiles.n_tiles))
        assert max(r["n_vertices"] for r in tile_catalog(tiles.edges).collect()) <= 40
    packed = pack(tiles.edges, weight="f32")
    write_tiles(packed, f"{tmp_path}/tiles", 3)
    assert sorted((r["src"], r["dst"], r["w"]) for r in decode(read_tiles(spark, f"{tmp_path}/tiles")).collect()) == sorted((*r, 2.0) for r in rows)
    assert read_tiles(spark, f"{tmp_path}/tiles", first=2, last=4).count() == 3
    only = spark.createDataFrame([(1,), (5,)], "tile_id long")
    assert read_tiles(spark, f"{tmp_path}/tiles", only).count() == 2
    from tilegraph.sources import tile_source

    tile_source.register(spark)
    source = spark.read.format("curve_tiles").option("path", f"{tmp_path}/tiles").load()
    assert source.count() == tiles.n_tiles and source.where("tile_id = 3").count() == 1


@pytest.mark.parametrize("close", ["prefix", "block", "lookahead"])
def test_tiles_of_any_number_of_shards_are_those_of_one_walk(spark, close):
    rng = random.Random(2)
    mixed = [(rng.randint(0, 90), rng.randint(0, 90)) for _ in range(900)]
    apart = [(2 * k, 2 * k + 1) for k in range(300)]  # no vertex twice: walks from different starts never meet
    hub = [(k, 7) for k in range(400)]
    for pairs, most in ((mixed, 24), (apart, 7), (hub, 1000)):
        df = spark.createDataFrame([(*p, k) for k, p in enumerate(sorted(set(pairs)))], "src long, dst long, w long")
        want, *got = [fill_tiles(df, 16, most, close=close, shards=n) for n in (1, 3, 8)]
        assert [t.n_tiles for t in got] == [want.n_tiles] * 2
        assert all(sorted(t.edges.collect()) == sorted(want.edges.collect()) for t in got)


def test_graphs_over_the_edges_of_a_shard_are_filled_as_one_walk(spark, monkeypatch):
    rows = [(k * 37 % 401, k * 91 % 397, 1) for k in range(3000)]
    df = spark.createDataFrame(rows, "src long, dst long, w long")
    want = fill_tiles(df, 32, 40, shards=1)
    monkeypatch.setattr("tilegraph.tiling.fill.SHARD_EDGES", 500)
    monkeypatch.setattr("tilegraph.tiling.fill.EDGES_A_VERTEX", 1, raising=False)
    assert sorted(fill_tiles(df, 32, 40).edges.collect()) == sorted(want.edges.collect())


def test_empty_and_tiny_graphs(spark):
    none = spark.createDataFrame([], "src long, dst long, w long")
    assert fill_tiles(none, 4, 4).n_tiles == 0
    loop = spark.createDataFrame([(3, 3, 1)], "src long, dst long, w long")
    t = fill_tiles(loop, 4, 4)
    assert t.n_tiles == 1 and tile_catalog(t.edges).first()["n_vertices"] == 1


def test_curve_locality_beats_rows_on_a_power_law(spark):
    """The curve's walk misses the simulated cache less than the row walk."""
    from tilegraph.sources.rmat import rmat

    e = rmat(spark, 9, 8)
    miss = {w: ms.lru_miss(fill_tiles(e, 32, 64, walk=w).edges, 16, 8).first()["misses"] for w in ("hilbert", "row")}
    assert miss["hilbert"] < miss["row"]
