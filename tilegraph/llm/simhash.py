"""SimHash near-duplicates with a hierarchical index over Gray-ordered fingerprints.

Distinct fingerprints are cut into ranges of their Gray rank, where neighbours
differ in few bits. Every range, and every run of ranges above it, is a node
that knows the bits all its members share. A query walks the nodes from the top;
a node whose shared bits already differ in more than ``radius`` places is left
out with everything below it. Ranges are searched against the fingerprints that
reach them, in tasks that hold one range at a time.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import ascii_words, checkpointed, shuffle_parts
from tilegraph.llm.components import components, link_forest

FAN = 16
#: Pairs of queries and nodes looked at together.
WORKING_PAIRS = 1 << 20


def fingerprint(text: str | None, width: int = 3) -> int:
    """64-bit SimHash of the lower-cased ``width``-word shingles; 0 without words."""
    words = ascii_words(text.translate(_LOWER) if text else None)
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= width:
        hashes = [xxhash.xxh64_intdigest(joined, 42)]
    else:
        ends = np.cumsum([len(w) + 1 for w in words])
        starts = np.concatenate(([0], ends[: -width])).tolist()
        stops = (ends[width - 1 :] - 1).tolist()
        digest = xxhash.xxh64_intdigest
        hashes = [digest(joined[a:b], 42) for a, b in zip(starts, stops, strict=True)]
    ones = np.zeros(64, np.int64)
    packed = np.array(hashes, dtype=">u8").view(np.uint8)
    for lo in range(0, len(packed), 8 << 16):  # long texts in slices
        ones += np.unpackbits(packed[lo : lo + (8 << 16)]).reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes)).tobytes(), "big")


_LOWER = {i: i + 32 for i in range(65, 91)}


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        prints = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], dtype=np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints)], names=["doc_id", "fp"])


def gray_rank(fp: np.ndarray) -> np.ndarray:
    """Position of each 64-bit value (uint64) in the reflected Gray sequence."""
    rank = fp.copy()
    for step in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(step)
    return rank


def _gray_column():
    rank = F.col("fp")
    for step in (1, 2, 4, 8, 16, 32):
        rank = rank.bitwiseXOR(F.shiftrightunsigned(rank, step))
    return rank.bitwiseXOR(F.lit(-(1 << 63)))  # signed order as unsigned order


class _Tree:
    """Shared-bit patterns of consecutive groups of groups, down to the members.

    A node has the AND and the OR of its members; where those agree is what they
    share. The top level has at most ``FAN`` nodes.
    """

    def __init__(self, all_and: np.ndarray, all_or: np.ndarray):
        self.levels = [(all_and, ~(all_and ^ all_or))]
        while len(all_and) > FAN:
            cuts = np.arange(0, len(all_and), FAN)
            all_and, all_or = np.bitwise_and.reduceat(all_and, cuts), np.bitwise_or.reduceat(all_or, cuts)
            self.levels.append((all_and, ~(all_and ^ all_or)))

    def within(self, q: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(query, lowest node) positions whose differences on shared bits stay within ``radius``, in bounded pieces."""
        top = len(self.levels[-1][0])
        todo = [(len(self.levels) - 1, np.repeat(np.arange(len(q)), top), np.tile(np.arange(top), len(q)))] if top else []
        while todo:
            level, who, node = todo.pop()
            if len(who) > WORKING_PAIRS:
                todo += [(level, who[at : at + WORKING_PAIRS], node[at : at + WORKING_PAIRS]) for at in range(0, len(who), WORKING_PAIRS)]
                continue
            pattern, mask = self.levels[level]
            near = np.bitwise_count((q[who] ^ pattern[node]) & mask[node]) <= radius
            who, node = who[near], node[near]
            if not len(who):
                continue
            if not level:
                yield who, node
                continue
            under = len(self.levels[level - 1][0])
            child = (node[:, None] * FAN + np.arange(FAN)[None, :]).ravel()
            who = np.repeat(who, FAN)
            inside = child < under
            todo.append((level - 1, who[inside], child[inside]))


def _route(bounds: np.ndarray, ands: np.ndarray, ors: np.ndarray, radius: int):
    """Send each fingerprint to its own range and to later ranges it can reach."""
    tree = _Tree(ands, ors)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp_all, rep_all = batch.column(0).to_numpy().view(np.uint64), batch.column(1).to_numpy(zero_copy_only=False)
            for lo in range(0, len(fp_all), 2048):
                fp, rep = fp_all[lo : lo + 2048], rep_all[lo : lo + 2048]
                own = np.searchsorted(bounds, gray_rank(fp), side="right")
                met = list(tree.within(fp, radius))
                who, node = (np.concatenate([m[k] for m in met] or [np.zeros(0, np.int64)]) for k in (0, 1))
                later = node > own[who]
                who, node = who[later], node[later]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate([own, node]).astype(np.int64)),
                        pa.array(np.concatenate([np.zeros(len(own), np.int32), np.ones(len(node), np.int32)])),
                        pa.array(np.concatenate([fp, fp[who]]).view(np.int64)), pa.array(np.concatenate([rep, rep[who]]).astype(np.int64)),
                    ],
                    names=["block", "asks", "fp", "rep"],
                )

    return run


def _range_search(radius: int):
    """Rows come sorted by (block, asks): first a range's members, then its visitors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, held, index = None, [], None

        def asked(fp, rep):
            members, tree = index
            for lo in range(0, len(fp), 1024):
                for who, at in tree.within(fp[lo : lo + 1024], radius):
                    a, b = rep[lo + who], members[at]
                    differ = a != b
                    if differ.any():
                        a, b = link_forest(a[differ], b[differ])
                        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        def opened():
            nonlocal index
            fp, rep = (np.concatenate([h[k] for h in held]) for k in (0, 1))
            order = np.argsort(gray_rank(fp), kind="stable")
            index = rep[order], _Tree(fp[order], fp[order])
            yield from asked(fp[order], rep[order])

        for batch in batches:
            blocks, asks = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            fp, rep = batch.column(2).to_numpy().view(np.uint64), batch.column(3).to_numpy()
            cuts = np.flatnonzero(np.diff(blocks) | np.diff(asks)) + 1
            for lo, hi in zip(np.r_[0, cuts], np.r_[cuts, len(blocks)], strict=True):
                if lo == hi:
                    continue
                if blocks[lo] != block:
                    if held and index is None:
                        yield from opened()
                    block, held, index = blocks[lo], [], None
                if not asks[lo]:
                    held.append((fp[lo:hi], rep[lo:hi]))
                    continue
                if index is None:
                    yield from opened()
                yield from asked(fp[lo:hi], rep[lo:hi])
        if held and index is None:
            yield from opened()

    return run


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp long) of every row; a null or blank text has fingerprint 0."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_fingerprints, "doc_id long, fp long")


def ranges_of(count: int, range_size: int = 65_536, least: int = 64, most: int = 4096) -> int:
    """Ranges for ``count`` fingerprints: ``least`` of them while they are small, at most ``most``.

    A fingerprint reaches about half of the ranges whose leading bits differ from
    its own in two or fewer places, a number that grows with the square of the
    logarithm of the ranges.
    """
    return max(1, min(most, count // 512, max(least, count // range_size)))


def near_copies(docs: DataFrame, radius: int = 2, n_ranges: int | None = None) -> DataFrame:
    """(doc_id, fingerprint, component_id), one row per row of ``docs``.

    Fingerprints differing in at most ``radius`` bits link; component_id is the
    smallest doc_id reachable. There are at most 4,096 ranges, since the shared bits
    of all ranges are the only thing gathered and broadcast (16 bytes a range); a
    task holds one range's fingerprints (16 bytes each) and walks them as a tree.
    Equal fingerprints are one node, whatever their number. Rows with a null
    doc_id get the component of their fingerprint (null if nobody else has an
    id). Further columns are ignored; empty tables give empty results.
    """
    spark = docs.sparkSession
    prints = checkpointed(fingerprints(docs))
    nodes = checkpointed(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    known = nodes.where("rep is not null")
    count = known.count()
    parts = shuffle_parts(docs)
    if count:
        n_ranges = n_ranges or ranges_of(count)
        bounds = np.zeros(0, np.uint64)
        if n_ranges > 1:
            cuts = [i / n_ranges for i in range(1, n_ranges)]
            found = known.agg(F.percentile_approx(_gray_column(), cuts, 10 * n_ranges)).first()[0]
            bounds = np.unique((np.array(found, np.int64) ^ np.int64(-(1 << 63))).view(np.uint64))
        ranked = known.select("fp", _gray_column().alias("rank"))
        edges = (bounds.view(np.int64) ^ np.int64(-(1 << 63))).tolist()
        shared = _shared_bits(ranked, edges)
        routed = known.select("fp", "rep").mapInArrow(_route(bounds, *shared, radius), "block long, asks int, fp long, rep long")
        dealt = routed.repartition(parts, "block").sortWithinPartitions("block", "asks", "fp")
        stars = dealt.mapInArrow(_range_search(radius), "a long, b long")
        joined = components(stars)
    else:
        joined = spark.createDataFrame([], "id long, component_id long")
    whole = nodes.join(joined, nodes.rep == joined.id, "left").select(
        F.col("fp").alias("of"), F.coalesce("component_id", "rep").alias("component_id")
    )
    return prints.join(whole, prints.fp == whole.of).select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def _shared_bits(ranked: DataFrame, edges: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """AND and OR of each range's fingerprints, by partial aggregation."""

    cuts = np.array(edges, np.int64)

    def number(batches):
        for batch in batches:
            at = np.searchsorted(cuts, batch.column(1).to_numpy(), side="right").astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(at), batch.column(0)], names=["block", "fp"])

    rows = (
        ranked.mapInArrow(number, "block long, fp long").groupBy("block")
        .agg(F.bit_and("fp").alias("a"), F.bit_or("fp").alias("o")).collect()
    )
    n = len(edges) + 1
    all_and, all_or = np.full(n, -1, np.int64), np.zeros(n, np.int64)
    for r in rows:
        all_and[r["block"]], all_or[r["block"]] = r["a"], r["o"]
    return all_and.view(np.uint64), all_or.view(np.uint64)


def drop_near_copies(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each near-copy group: the one whose doc_id names it.

    Rows with a null doc_id cannot be named and stay.
    """
    kept = near_copies(docs).where("doc_id = component_id").select(F.col("doc_id").alias("__keep"))
    return docs.join(kept, docs["doc_id"] == kept["__keep"], "left_semi").unionByName(docs.where("doc_id is null"))


def op8_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_copies(spark.read.parquet(f"{sf_dir}/documents.parquet"))
