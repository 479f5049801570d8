"""Sizes, locality, balance, traffic, quality and pay-back of tiles and runs."""

from __future__ import annotations

import math
import time
from collections import OrderedDict
from collections.abc import Callable, Iterable, Iterator
from itertools import islice

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(call: Callable) -> tuple[object, float]:
    began = time.perf_counter()
    out = call()
    return out, time.perf_counter() - began


def edge_rate(n_edges: int, seconds: float) -> float:
    return n_edges / seconds if seconds else math.inf


def raw_bytes(n_edges: int, weight_bytes: int = 0) -> int:
    """A plain edge list: two 4-byte ids and the weight."""
    return n_edges * (8 + weight_bytes)


def csr_bytes(n_edges: int, n_vertices: int, id_bytes: int = 8) -> int:
    return n_edges * id_bytes + (n_vertices + 1) * 8


def size_report(catalog: DataFrame) -> DataFrame:
    """One row: tiles, edges, bytes, raw bytes, reduction in hundredths of a percent, bytes an edge in thousandths."""
    s = catalog.agg(F.count("*").alias("tiles"), F.sum("n_edges").alias("edges"), F.sum("n_vertices").alias("mirrors"), F.sum("bytes").alias("bytes"))
    return s.withColumns({"raw_bytes": 8 * F.col("edges"), "reduction": F.expr("10000 * (8 * edges - bytes) div (8 * edges)"), "bytes_per_edge": F.expr("1000 * bytes div edges")})


def tile_histogram(catalog: DataFrame, width: int) -> DataFrame:
    """(bucket, tiles, bytes) of tile sizes in steps of ``width`` bytes."""
    return catalog.groupBy(F.expr(f"bytes div {width}").alias("bucket")).agg(F.count("*").alias("tiles"), F.sum("bytes").alias("bytes"))


def worker_load(catalog: DataFrame, workers: int) -> DataFrame:
    return catalog.groupBy((F.col("tile_id") % workers).alias("worker")).agg(F.count("*").alias("tiles"), F.sum("bytes").alias("bytes"), F.sum("n_edges").alias("edges"))


def imbalance(load: DataFrame, column: str = "bytes") -> float:
    """Largest over smallest load, less one."""
    low, high = load.agg(F.min(column), F.max(column)).first()
    return high / low - 1 if low else math.inf


def traffic(catalog: DataFrame) -> DataFrame:
    """Rows gathered and returned at most a step, against edges."""
    return catalog.agg(F.sum("n_vertices").alias("mirrors"), F.sum("n_targets").alias("partials"), F.sum("n_edges").alias("edges"))


def contention(targets: DataFrame, n_locks: int) -> DataFrame:
    """(bucket, updates) of ``targets(id)`` hashed onto locks, by id modulo."""
    return targets.groupBy((F.col("id") % n_locks).alias("bucket")).agg(F.count("*").alias("updates"))


def stripe_load(index: DataFrame, stripe_len: int, owners: int) -> DataFrame:
    return index.where("is_tgt").groupBy(F.expr(f"(id div {stripe_len}) % {owners}").alias("owner")).agg(F.count("*").alias("updates"))


def burst(index: DataFrame, owner, window: int) -> DataFrame:
    """(owner, most): most updates an owner gets from ``window`` consecutive tiles."""
    per = index.where("is_tgt").groupBy("tile_id", owner.alias("owner")).agg(F.count("*").alias("n"))
    seen = per.select("owner", "n", F.explode(F.sequence(F.col("tile_id"), F.col("tile_id") + (window - 1))).alias("last"))
    return seen.groupBy("owner", "last").agg(F.sum("n").alias("s")).groupBy("owner").agg(F.max("s").alias("most"))


def neighbour_overlap(index: DataFrame) -> DataFrame:
    """(tile_id, shared, all_ids) of each tile and the next one in the walk."""
    a = index.select("tile_id", "id")
    b = index.select((F.col("tile_id") - 1).alias("tile_id"), "id")
    shared = a.join(b, ["tile_id", "id"]).groupBy("tile_id").agg(F.count("*").alias("shared"))
    sizes = a.groupBy("tile_id").agg(F.count("*").alias("n"))
    after = sizes.select((F.col("tile_id") - 1).alias("tile_id"), F.col("n").alias("m"))
    both = sizes.join(after, "tile_id").join(shared, "tile_id", "left")
    return both.select("tile_id", F.coalesce("shared", F.lit(0)).alias("shared"), (F.col("n") + F.col("m") - F.coalesce("shared", F.lit(0))).alias("all_ids"))


def lru_miss(tile_edges: DataFrame, lines: int, ids_per_line: int, chunk: int = 64) -> DataFrame:
    """(accesses, misses) of vertex states in a simulated least-recently-used cache.

    The whole walk is replayed in order, source read then target write, in chunks of
    ``chunk`` tiles at once: a chunk starts from the last ``lines`` lines used
    before it, which follow from the last ones of each chunk alone.
    """

    def walked(rows: pd.DataFrame) -> list[int]:
        rows = rows.sort_values(["tile_id", "seq"])
        return (rows[["src", "dst"]].to_numpy() // ids_per_line).ravel().tolist()

    def used(walk: Iterable[int], cache: OrderedDict[int, None]) -> int:
        misses = 0
        for line in walk:
            if line in cache:
                cache.move_to_end(line)
            else:
                misses += 1
                cache[line] = None
                if len(cache) > lines:
                    cache.popitem(last=False)
        return misses

    def tail(rows: pd.DataFrame) -> pd.DataFrame:
        last = list(islice(dict.fromkeys(reversed(walked(rows))), lines))
        return pd.DataFrame({"chunk": [rows["chunk"].iloc[0]], "last": [last[::-1]]})

    def starts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache: OrderedDict[int, None] = OrderedDict()
        for b in batches:
            held = []
            for last in b["last"]:
                held.append(list(cache))
                used(last, cache)
            yield pd.DataFrame({"chunk": b["chunk"], "cache": held})

    def replay(rows: pd.DataFrame, start: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"accesses": [2 * len(rows)], "misses": [used(walked(rows), OrderedDict.fromkeys(start["cache"].iloc[0]))]})

    part = tile_edges.select(F.expr(f"tile_id div {chunk}").alias("chunk"), "tile_id", "seq", "src", "dst")
    ends = part.groupBy("chunk").applyInPandas(tail, "chunk long, last array<long>")  # at most ``lines`` numbers a chunk
    begun = ends.repartition(1).sortWithinPartitions("chunk").mapInPandas(starts, "chunk long, cache array<long>")
    counts = part.groupBy("chunk").cogroup(begun.groupBy("chunk")).applyInPandas(replay, "accesses long, misses long")
    return counts.agg(F.sum("accesses").alias("accesses"), F.sum("misses").alias("misses"))


def bytes_scanned(catalog: DataFrame, active_tiles: DataFrame | None = None) -> int:
    live = catalog if active_tiles is None else catalog.join(active_tiles, "tile_id", "left_semi")
    return live.agg(F.sum("bytes")).first()[0] or 0


def split_report(parts: DataFrame) -> DataFrame:
    return parts.agg(F.count("*").alias("parts"), F.count_distinct("tile_id").alias("tiles"))


def checkpoint_bytes(n_vertices: int, state_bytes: int = 4) -> int:
    return n_vertices * state_bytes


def relative_excess(alternative: float, base: float) -> float:
    return alternative / base - 1


def break_even(prep_a: float, prep_b: float, step_a: float, step_b: float) -> int | None:
    """First number of iterations at which a's longer preparation has paid off against b; None if it never does."""
    gain = step_b - step_a
    return None if gain <= 0 else max(0, math.ceil((prep_a - prep_b) / gain))


def cost_cores(times: dict[int, float], single: float) -> tuple[int | None, float]:
    """Fewest cores that match one thread, and the largest speed-up over it."""
    fit = [c for c, t in sorted(times.items()) if t <= single]
    return (fit[0] if fit else None), max((single / t for t in times.values()), default=0.0)


def relative_error(estimate: float, exact: float) -> float:
    return abs(estimate - exact) / exact if exact else float(estimate != 0)


def delta(a: DataFrame, b: DataFrame, column: str = "cur") -> float:
    """Summed absolute difference of two states."""
    met = a.select("id", F.col(column).alias("x")).join(b.select("id", F.col(column).alias("y")), "id", "full")
    return float(met.agg(F.sum(F.abs(F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))))).first()[0] or 0)


def topk_overlap(a: DataFrame, b: DataFrame, k: int, column: str = "cur") -> float:
    top = lambda s: {r["id"] for r in s.orderBy(F.desc(column), "id").limit(k).collect()}
    x, y = top(a), top(b)
    return len(x & y) / max(1, min(k, len(x), len(y)))


def prep_report(stages: list[tuple[str, Callable]]) -> dict[str, float]:
    """Seconds of each named conversion stage."""
    return {name: timed(call)[1] for name, call in stages}
