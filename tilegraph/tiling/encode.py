"""Packed tiles: 16-bit local numbers as an edge list or as target rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PACKED = (
    "tile_id long, part int, n_edges long, n_vertices long, n_targets long, enc string, index array<long>, src binary, tgt binary, cnt binary, wt binary, wkind string, bytes long"
)
#: Edges of one part of a tile; a denser tile is packed, and run, as several parts.
PART_EDGES = 4 << 20
#: Stored weights: number type by name.
WEIGHTS = {"f32": "<f4", "f64": "<f8", "i64": "<i8"}
BATCH_BYTES = 16 << 20


def choose(n_edges: Column, n_targets: Column) -> Column:
    """``rows`` where 2 bytes an edge and 4 a target beat 4 bytes an edge."""
    return F.when(n_edges > 2 * n_targets, F.lit("rows")).otherwise(F.lit("list"))


def body_bytes(n_edges: Column, n_targets: Column) -> Column:
    return F.least(4 * n_edges, 2 * n_edges + 4 * n_targets)


def with_part(tile_edges: DataFrame, part_edges: int | None) -> DataFrame:
    """Add ``part``: edges of a tile are cut every ``part_edges``, in their order."""
    return tile_edges.withColumn("part", F.lit(0) if part_edges is None else F.expr(f"cast(seq div {part_edges} as int)"))


def encode_part(src: np.ndarray, dst: np.ndarray, ls: np.ndarray, lt: np.ndarray, w: np.ndarray, index_bytes: int, weight: str | None, force: str | None) -> tuple:
    """Fields of a packed row behind its (tile_id, part); edges come sorted by (lt, ls)."""
    index = np.zeros(int(max(ls.max(), lt.max())) + 1, np.int64)
    index[ls], index[lt] = src, dst
    heads = np.flatnonzero(np.r_[True, lt[1:] != lt[:-1]])
    counts = np.diff(np.r_[heads, len(lt)])
    n, t = len(ls), len(heads)
    enc = force or ("rows" if n > 2 * t else "list")
    wide = enc == "rows" and counts.max() > 65_535
    wt = w.astype(WEIGHTS[weight]).tobytes() if weight else None
    body = 4 * n if enc == "list" else 2 * n + (2 + (4 if wide else 2)) * t
    return (
        n, len(index), t, enc + ("4" if wide else ""), index, ls.astype("<u2").tobytes(), (lt if enc == "list" else lt[heads]).astype("<u2").tobytes(),
        None if enc == "list" else counts.astype("<u4" if wide else "<u2").tobytes(), wt, weight, index_bytes * len(index) + body + (len(wt) if wt else 0),
    )


_SCHEMA = pa.schema(
    [
        ("tile_id", pa.int64()), ("part", pa.int32()), ("n_edges", pa.int64()), ("n_vertices", pa.int64()), ("n_targets", pa.int64()), ("enc", pa.string()), ("index", pa.list_(pa.int64())),
        ("src", pa.binary()), ("tgt", pa.binary()), ("cnt", pa.binary()), ("wt", pa.binary()), ("wkind", pa.string()), ("bytes", pa.int64()),
    ]
)


def _pack_one(rows: pd.DataFrame, index_bytes: int, weight: str | None, force: str | None) -> pd.DataFrame:
    rows = rows.sort_values(["lt", "ls", "seq"])
    fields = encode_part(*(rows[c].to_numpy() for c in ("src", "dst", "ls", "lt", "w")), index_bytes, weight, force)
    return pd.DataFrame([dict(zip(_SCHEMA.names, (rows["tile_id"].iloc[0], 0, *fields), strict=True))])


def _packer(index_bytes: int, weight: str | None, force: str | None):
    """Rows come sorted by (tile_id, part, lt, ls); one part is held at a time."""

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows, strict=True), _SCHEMA, strict=True)], schema=_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, out, size = None, [], [], 0

        def packed() -> tuple:
            columns = (np.concatenate([c[i] for c in held]) for i in range(5))
            return (*key, *encode_part(*columns, index_bytes, weight, force))

        for b in batches:
            tile, part, *columns = (b.column(i).to_numpy(zero_copy_only=False) for i in range(7))
            cuts = np.flatnonzero((tile[1:] != tile[:-1]) | (part[1:] != part[:-1])) + 1
            for lo, hi in zip(np.r_[0, cuts], np.r_[cuts, len(tile)], strict=True):
                if lo == hi:
                    continue
                at = (int(tile[lo]), int(part[lo]))
                if held and at != key:
                    out.append(packed())
                    held, size = [], size + out[-1][-1]
                    if size > BATCH_BYTES or len(out) >= 512:
                        yield batch(out)
                        out, size = [], 0
                key = at
                held.append([c[lo:hi] for c in columns])
        if held:
            out.append(packed())
        if out:
            yield batch(out)

    return run


def pack(tile_edges: DataFrame, index_bytes: int = 8, weight: str | None = "keep", force: str | None = None, part_edges: int | None = PART_EDGES) -> DataFrame:
    """One row a part of a tile; tiles of up to ``part_edges`` edges have one part.

    Weights are kept as they are (long or double); ``f32`` and ``f64`` change their
    type and None drops them, which programs that read weights then refuse.
    ``force`` keeps one encoding (``list`` or ``rows``) for comparison.
    """
    if weight == "keep":
        weight = "f64" if dict(tile_edges.dtypes)["w"] == "double" else "i64"
    cut = with_part(tile_edges, part_edges)
    ordered = cut.repartition("tile_id", "part").sortWithinPartitions("tile_id", "part", "lt", "ls", "seq").select("tile_id", "part", "src", "dst", "ls", "lt", "w")
    return ordered.mapInArrow(_packer(index_bytes, weight, force), PACKED)


def unpack_arrays(enc: str, src: bytes, tgt: bytes, cnt: bytes | None, wt: bytes | None, n: int, wkind: str | None = None):
    """Local sources, local targets and weights of a packed body; 1 where no weights are stored."""
    ls = np.frombuffer(src, "<u2").astype(np.int64)
    lt = np.frombuffer(tgt, "<u2").astype(np.int64)
    if enc != "list":
        lt = np.repeat(lt, np.frombuffer(cnt, "<u4" if enc.endswith("4") else "<u2"))
    if wt is None:
        return ls, lt, np.ones(n)
    return ls, lt, np.frombuffer(wt, WEIGHTS[wkind or ("f32" if len(wt) == 4 * n else "f64")])


def _decoder(number: type):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.select(["tile_id", "n_edges", "enc", "index", "src", "tgt", "cnt", "wt", "wkind"]).to_pylist():
                ls, lt, w = unpack_arrays(r["enc"], r["src"], r["tgt"], r["cnt"], r["wt"], r["n_edges"], r["wkind"])
                index = np.array(r["index"], np.int64)
                columns = (np.full(len(ls), r["tile_id"]), index[ls], index[lt], w.astype(number))
                yield pa.RecordBatch.from_arrays([*map(pa.array, columns)], names=["tile_id", "src", "dst", "w"])

    return run


def decode(tiles: DataFrame, weight: str = "double") -> DataFrame:
    """Flat ``(tile_id, src, dst, w)`` of packed tiles, in global ids; ``weight`` is double or bigint."""
    return tiles.mapInArrow(_decoder(np.float64 if weight == "double" else np.int64), f"tile_id long, src long, dst long, w {weight}")
