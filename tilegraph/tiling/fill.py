"""Blocks, greedy tile filling along a walk, and tile indexes."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import accumulate, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.functions.curve import walk_position
from tilegraph.graph import checkpointed, forget

I_MAX = 65_536
SIDE = 65_536
#: Edges of a shard unless told otherwise: a few seconds of the filling kernel, and at
#: least so many a vertex of a full tile, so that open tiles are small beside shards.
SHARD_EDGES, EDGES_A_VERTEX = 2_000_000, 256


@dataclass
class Tiles:
    """``edges(tile_id, seq, src, dst, w, ls, lt)`` with dense tile ids in walk order."""

    edges: DataFrame
    n_tiles: int


def curve_order(max_id: int, side: int) -> int:
    """Levels of the smallest square of blocks that covers ids 0..max_id."""
    return max(1, (max_id // side).bit_length())


def assign_blocks(edges: DataFrame, side: int = SIDE, walk: str = "hilbert", order: int | None = None, first_id: int = 0) -> DataFrame:
    """Add block row ``bi``, block column ``bj`` and walk position ``d``; a narrow step once the order is known."""
    if order is None:
        top = edges.agg(F.max(F.greatest("src", "dst"))).first()[0] or 0
        order = curve_order(top - first_id, side)
    placed = edges.withColumns({"bi": F.expr(f"(src - {first_id}) div {side}"), "bj": F.expr(f"(dst - {first_id}) div {side}")})
    return placed.withColumn("d", walk_position(walk, F.col("bi"), F.col("bj"), order))


def order_edges(blocks: DataFrame, shards: int, edge_order: str = "target", whole_blocks: bool = False) -> DataFrame:
    """Edges in walk order within ``shards`` range partitions.

    The range key has the target too, so a heavy block may span shards, unless ``whole_blocks``.
    """
    keys = ["d", "dst", "src"] if edge_order == "target" else ["d", "seq_in"]
    dealt = blocks.repartition(1) if shards == 1 else blocks.repartitionByRange(shards, *keys[: 1 if whole_blocks else 2])
    return dealt.sortWithinPartitions(*keys)


class _Open:
    """The tile being filled: its vertices by first appearance, from ``seq`` edges on with ``ids``."""

    def __init__(self, most: int, seq: int = 0, ids: Iterable[int] = ()):
        self.most, self.local, self.tile, self.seq = most, {v: k for k, v in enumerate(ids)}, 0, seq

    def ids(self) -> np.ndarray:
        return np.fromiter(self.local, np.int64, len(self.local))

    def fits(self, s: int, t: int) -> bool:
        return len(self.local) + (s not in self.local) + (t != s and t not in self.local) <= self.most

    def close(self):
        self.local, self.tile, self.seq = {}, self.tile + bool(self.seq), 0

    def put(self, s: int, t: int, w):
        a = self.local.setdefault(s, len(self.local))
        b = self.local.setdefault(t, len(self.local))
        self.seq += 1
        return self.tile, self.seq - 1, s, t, w, a, b


def fill_rows(rows: Iterator[tuple], most: int, close: str, tile: _Open | None = None) -> Iterator[tuple]:
    """Tiles of (d, src, dst, w) rows in order: (tile, seq, src, dst, w, ls, lt).

    ``prefix`` closes before the first edge that does not fit, ``block`` before a
    block that does not fit as a whole (one too large alone is cut by the prefix
    rule), ``lookahead`` lets later edges of the same block fill the gap first.
    ``tile`` is one left open by the rows before, and stays open behind the last row.
    """
    if most < 2:
        raise ValueError("a tile needs room for two vertices")
    tile = tile or _Open(most)

    def block_rows():
        held, at = [], None
        for r in rows:
            if held and r[0] != at:
                yield held
                held = []
            at = r[0]
            held.append(r)
        if held:
            yield held

    if close == "prefix":
        for _, s, t, w in rows:
            if not tile.fits(s, t):
                tile.close()
            yield tile.put(s, t, w)
        return
    for held in block_rows():
        if close == "block":
            fresh = {v for _, s, t, _ in held for v in (s, t)} - tile.local.keys()
            if tile.seq and len(tile.local) + len(fresh) > most:
                tile.close()
            for _, s, t, w in held:
                if not tile.fits(s, t):
                    tile.close()
                yield tile.put(s, t, w)
        else:
            while held:
                rest = []
                for r in held:
                    if tile.fits(r[1], r[2]):
                        yield tile.put(*r[1:])
                    else:
                        rest.append(r)
                held = rest
                if held:
                    tile.close()


class PrefixFiller:
    """The prefix rule over arrays: the same tiles as ``fill_rows``, many edges a step.

    Holds only the open tile's vertex set, sorted, with their local numbers; it may
    start from one left open after ``seq`` edges with ``ids`` by first appearance.
    """

    def __init__(self, most: int, seq: int = 0, ids: np.ndarray | None = None):
        if most < 2:
            raise ValueError("a tile needs room for two vertices")
        self.most, self.step, self.tile, self.seq = most, max(256, 2 * most), 0, seq
        opened = np.zeros(0, np.int64) if ids is None else ids
        self.local = np.argsort(opened).astype(np.int32)
        self.known = opened[self.local]

    def ids(self) -> np.ndarray:
        return self.known[np.argsort(self.local)]

    def take(self, src: np.ndarray, dst: np.ndarray) -> Iterator[tuple[int, int, int, int, np.ndarray, np.ndarray]]:
        """Runs (first edge, end edge, tile, first seq, local sources, local targets) that cover the arrays."""
        at = 0
        while at < len(src):
            ends = np.stack([src[at : at + self.step], dst[at : at + self.step]], axis=1).ravel()
            ids, first, inverse = np.unique(ends, return_index=True, return_inverse=True)
            pos = np.searchsorted(self.known, ids)
            old = np.zeros(len(ids), bool)
            if len(self.known):
                old = self.known[np.minimum(pos, len(self.known) - 1)] == ids
            fresh = np.flatnonzero(~old)
            fresh = fresh[np.argsort(first[fresh])]
            room = self.most - len(self.known)
            n = len(ends) // 2 if len(fresh) <= room else int(first[fresh[room]]) // 2
            number = np.full(len(ids), -1, np.int32)
            number[old] = self.local[pos[old]]
            number[fresh] = np.arange(len(self.known), len(self.known) + len(fresh), dtype=np.int32)
            if n:
                of = number[inverse[: 2 * n]]
                yield at, at + n, self.tile, self.seq, of[0::2], of[1::2]
            if 2 * n < len(ends):
                self.tile, self.seq = self.tile + bool(self.seq + n), 0
                self.known, self.local = self.known[:0], self.local[:0]
            else:
                new = ~old
                self.local = np.insert(self.local, pos[new], number[new])
                self.known = np.insert(self.known, pos[new], ids[new])
                self.seq += n
            at += n


#: A tile open at a shard's border: its edges so far and its vertices by first appearance, as bytes.
Opened = tuple[int, bytes]
NOTHING: Opened = (0, b"")


def _kernel(most: int, close: str, weight_type: pa.DataType, opened: dict[int, Opened], firsts: list[int] | None):
    """Filled edges of (d, src, dst, w) batches, with tile ids from the shard's number in ``firsts`` on.

    Without ``firsts`` one row a shard instead: tiles closed in it and the tile open at its end.
    """
    from pyspark import TaskContext

    kinds = [("tile_id", pa.int64()), ("seq", pa.int64()), ("src", pa.int64()), ("dst", pa.int64()), ("w", weight_type), ("ls", pa.int32()), ("lt", pa.int32())]
    schema = pa.schema(kinds if firsts is not None else [("shard", pa.int32()), ("closed", pa.int64()), ("seq", pa.int64()), ("ids", pa.binary())])

    def by_arrays(filler: PrefixFiller, batches: Iterator[pa.RecordBatch]) -> Iterator[list]:
        for b in batches:
            src, dst = b.column(1), b.column(2)
            tiles, seqs = np.empty((2, b.num_rows), np.int64)
            local = np.empty((2, b.num_rows), np.int32)
            for lo, hi, tile, seq, ls, lt in filler.take(src.to_numpy(), dst.to_numpy()):
                tiles[lo:hi], seqs[lo:hi], local[0, lo:hi], local[1, lo:hi] = tile, np.arange(seq, seq + hi - lo), ls, lt
            yield [tiles, seqs, src, dst, b.column(3), *local]

    def by_rows(tile: _Open, batches: Iterator[pa.RecordBatch]) -> Iterator[list]:
        rows = (r for b in batches for r in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True))
        filled = fill_rows(rows, most, close, tile)
        while held := list(islice(filled, 8192)):
            columns = [pa.array(c) for c in zip(*held, strict=True)]
            yield [columns[0].to_numpy(), *columns[1:]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = TaskContext.get().partitionId()
        seq, ids = opened.get(shard, NOTHING)
        tile = (PrefixFiller if close == "prefix" else _Open)(most, seq, np.frombuffer(ids, np.int64))
        for numbers, *columns in (by_arrays if close == "prefix" else by_rows)(tile, batches):
            if firsts is not None:
                columns = [numbers + firsts[shard], *columns]
                yield pa.RecordBatch.from_arrays([(c if isinstance(c, pa.Array) else pa.array(c)).cast(f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)
        if firsts is None:
            yield pa.RecordBatch.from_arrays([pa.array([v], type=f.type) for v, f in zip((shard, tile.tile, tile.seq, tile.ids().tobytes()), schema, strict=True)], schema=schema)

    return run


def settle_borders(ordered: DataFrame, shards: int, most: int, close: str) -> tuple[dict[int, Opened], list[int]]:
    """The tile each shard takes over open from the one before, and the number of that tile.

    All shards are walked from nothing first, then those again whose start turns out
    to be another one, until none does; walks from different starts soon cut at the
    same edges, so the second round is nearly always the last one, and after as many
    rounds as shards all are settled. Only open tiles go to the driver.
    """
    opened: dict[int, Opened] = {}
    ends: dict[int, tuple[int, Opened]] = {}
    asked = list(range(shards))
    while asked:
        again, some = set(asked), ordered.where(F.spark_partition_id().isin(asked))
        walk = _kernel(most, close, pa.int64(), {k: opened[k] for k in asked if k in opened}, None)
        for r in some.mapInArrow(walk, "shard int, closed long, seq long, ids binary").collect():
            if r["shard"] in again:  # a shard not asked for answers too, as if it had no rows
                ends[r["shard"]] = r["closed"], (r["seq"], bytes(r["ids"]))
        asked, at = [], NOTHING
        for k in range(shards):
            if opened.get(k, NOTHING) != at:
                opened[k] = at
                asked.append(k)
            at = ends.get(k, (0, at))[1]  # a shard without rows passes the tile on
    closed = [ends.get(k, (0, NOTHING))[0] for k in range(shards)]
    return opened, list(accumulate(closed[:-1], initial=0))


def fill_tiles(
    edges: DataFrame, side: int = SIDE, most: int = I_MAX, walk: str = "hilbert", close: str = "prefix", shards: int | None = None, edge_order: str = "target", order: int | None = None, first_id: int = 0
) -> Tiles:
    """Cut ``edges(src, dst, w)`` into tiles of at most ``most`` distinct vertices.

    An edge without a source or a target carries no message and is in no tile.
    Tiles are those of one walk over all edges, whatever the number of ``shards`` that
    are filled at once, by default one for ``SHARD_EDGES`` edges or more: a shard goes on
    with the tile that the one before leaves open. The filled edges are checkpointed, so tile
    ids never change between uses. ``arrival`` order needs a column ``seq_in``.
    """
    kind = dict(edges.dtypes)["w"]
    given = checkpointed(edges.where("src is not null and dst is not null"))  # counted, ranged and read once each
    n, top = given.agg(F.count("*"), F.max(F.greatest("src", "dst"))).first()
    if shards is None:
        shards = 1 + n // max(SHARD_EDGES, EDGES_A_VERTEX * most)
    if order is None:
        order = curve_order((top or 0) - first_id, side)
    blocks = assign_blocks(given, side, walk, order, first_id)
    if shards > 1:  # ranges are sampled first, which would place all edges twice
        blocks = checkpointed(blocks)
    ordered = order_edges(blocks, shards, edge_order, close != "prefix").select("d", "src", "dst", "w")
    opened, firsts = {}, [0]
    if shards > 1:
        ordered = checkpointed(ordered)
        opened, firsts = settle_borders(ordered, shards, most, close)
    fill = _kernel(most, close, pa.float64() if kind == "double" else pa.int64(), opened, firsts)
    filled = checkpointed(ordered.mapInArrow(fill, f"tile_id long, seq long, src long, dst long, w {kind}, ls int, lt int"))
    for done in [given, blocks, ordered] if shards > 1 else [given]:
        forget(done)
    return Tiles(filled, (filled.agg(F.max("tile_id")).first()[0] + 1) if n else 0)


def build_index(tile_edges: DataFrame, local_ids: str = "first_seen") -> DataFrame:
    """(tile_id, local_id, id, is_src, is_tgt): what each local number stands for.

    Edges with a ``part`` have an index of each (tile_id, part).
    """
    keys = ["tile_id"] + (["part"] if "part" in tile_edges.columns else [])
    ends = tile_edges.select(*keys, F.explode(F.array(
        F.struct(F.col("src").alias("id"), F.col("ls").alias("l"), F.lit(True).alias("s"), F.lit(False).alias("t")),
        F.struct(F.col("dst").alias("id"), F.col("lt").alias("l"), F.lit(False).alias("s"), F.lit(True).alias("t")),
    )).alias("e"))
    index = ends.groupBy(*keys, F.col("e.id").alias("id")).agg(F.min("e.l").alias("local_id"), F.bool_or("e.s").alias("is_src"), F.bool_or("e.t").alias("is_tgt"))
    if local_ids == "sorted":
        from pyspark.sql import Window

        index = index.withColumn("local_id", (F.row_number().over(Window.partitionBy(*keys).orderBy("id")) - 1).cast("int"))
    return index.select(*keys, "local_id", "id", "is_src", "is_tgt")
