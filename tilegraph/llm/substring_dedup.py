"""Duplicate passages by a global join of window fingerprints over reference blocks.

The corpus is dealt into reference blocks of whole documents. A block's index
holds the fingerprints of its 13-word windows with the smallest document that has
them. A window is marked if some block has it from a smaller doc_id, and runs of
marked windows, whose references may differ, are merged into duplicate spans.
This stands in for relative Lempel-Ziv parsing: no document is factored against a
phrase index, so there are no factor boundaries to test again.

Blocks are not compared pair by pair. Equal windows have the same anchor, the
smallest of the 4-word hashes inside them, so a first exchange of one hash per
anchor finds the anchors that two documents share, and only windows around those
are exchanged. Both exchanges carry each block's distinct values once and answer
with one bit per value, so a passage held by a third of all documents costs one
entry a block.
"""

from __future__ import annotations

import hashlib
from array import array

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import ascii_words

WINDOW, GRAM = 13, 4
BLOCK_BYTES, SHARD_BYTES, MOST_SHARDS = 4 << 20, 16 << 20, 16_384

_ODD = [int(xxhash.xxh64_intdigest(b"multiplier %d" % i)) | 1 for i in range(64)]


class _Words(dict):
    """Numbers of words, with two independent 64-bit hashes of each."""

    def __init__(self):
        super().__init__()
        self.low, self.high = array("Q"), array("Q")

    def __missing__(self, word: bytes) -> int:
        h = xxhash.xxh3_128_intdigest(word, 1)
        self.low.append(h & 0xFFFF_FFFF_FFFF_FFFF)
        self.high.append(h >> 64)
        self[word] = n = len(self.low) - 1
        return n

    def hashed(self, texts: list[list[bytes]], n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self) > MOST_WORDS:
            self.__init__()
            self.clear()
        at = np.fromiter((i for w in texts for i in map(self.__getitem__, w)), np.int64, n)
        low, high = np.array(self.low, np.uint64), np.array(self.high, np.uint64)
        return low[at], high[at]


MOST_WORDS = 400_000
_WORDS = _Words()


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(_ODD[0])
    return x ^ (x >> np.uint64(29))


def _gram_hash(words: np.ndarray, width: int, salt: int) -> np.ndarray:
    n = len(words) - width + 1
    total = np.zeros(n, np.uint64)
    for j in range(width):
        total += words[j : j + n] * np.uint64(_ODD[salt + j])
    return _mixed(total)


class Block:
    """One reference block: its documents' words and the windows that lie inside one document."""

    def __init__(self, ids: list, texts: list, window: int = WINDOW):
        self.ids, self.window = ids, window
        self.words = [ascii_words(t) for t in texts]
        sizes = np.array([len(w) for w in self.words], np.int64)
        hashes, others = _WORDS.hashed(self.words, int(sizes.sum()))
        self.starts = np.cumsum(sizes) - sizes
        gram, n = min(GRAM, window), len(hashes) - window + 1
        self.at = self.doc = np.zeros(0, np.int64)
        self.anchor = self.print_a = self.print_b = np.zeros(0, np.uint64)
        if n <= 0:
            return
        known = np.array([i is not None for i in ids])
        owner = np.repeat(np.arange(len(ids)), sizes)
        inside = (owner[:n] == owner[window - 1 :]) & known[owner[:n]]
        grams = _gram_hash(hashes, gram, 1)
        lowest = np.lib.stride_tricks.sliding_window_view(grams, window - gram + 1).min(axis=1)
        self.at = np.flatnonzero(inside)
        value = np.array([i if i is not None else 0 for i in ids], np.int64)
        self.doc = value[owner[self.at]]
        self.anchor = lowest[self.at]
        self.print_a = _gram_hash(hashes, window, 8)[self.at]
        self.print_b = _gram_hash(others, window, 32)[self.at] >> np.uint64(32)

    def anchors(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct anchors in order, and whether several documents of the block have each."""
        fresh = np.r_[True, (self.anchor[1:] != self.anchor[:-1]) | (self.doc[1:] != self.doc[:-1])] if len(self.anchor) else np.zeros(0, bool)
        a, d = self.anchor[fresh], self.doc[fresh]
        order = np.argsort(a, kind="stable")
        a, d = a[order], d[order]
        cuts = np.flatnonzero(np.r_[True, a[1:] != a[:-1]]) if len(a) else np.zeros(0, np.int64)
        if not len(cuts):
            return a, np.zeros(0, bool)
        return a[cuts], np.minimum.reduceat(d, cuts) != np.maximum.reduceat(d, cuts)

    def narrow(self, shared: np.ndarray):
        """Keep the windows whose anchor (a position in ``anchors()``) is shared."""
        values, _ = self.anchors()
        keep = shared[np.searchsorted(values, self.anchor)] if len(values) else np.zeros(0, bool)
        self.at, self.doc, self.print_a, self.print_b = (x[keep] for x in (self.at, self.doc, self.print_a, self.print_b))

    def prints(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct window fingerprints in order with their smallest document, and each window's position among them."""
        order = np.lexsort((self.print_b, self.print_a))
        a, b, d = self.print_a[order], self.print_b[order], self.doc[order]
        new = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])] if len(a) else np.zeros(0, bool)
        cuts = np.flatnonzero(new)
        where = np.empty(len(a), np.int64)
        where[order] = np.cumsum(new) - 1
        low = np.minimum.reduceat(d, cuts) if len(cuts) else np.zeros(0, np.int64)
        return a[cuts], b[cuts], low, where

    def spans(self, smaller_elsewhere: np.ndarray) -> list[list[tuple[int, int]]]:
        """Duplicate factors (start word, end word) of each document, in order."""
        _, _, low, where = self.prints()
        copied = self.at[smaller_elsewhere[where] | (self.doc > low[where])] if len(where) else self.at
        out: list[list[tuple[int, int]]] = [[] for _ in self.ids]
        if not len(copied):
            return out
        heads = np.flatnonzero(np.r_[True, copied[1:] > copied[:-1] + 1])
        owners = np.searchsorted(self.starts, copied, side="right") - 1
        heads = np.union1d(heads, np.flatnonzero(np.r_[True, owners[1:] != owners[:-1]]))
        tails = np.r_[heads[1:], len(copied)] - 1
        for o, lo, hi in zip(owners[heads], copied[heads], copied[tails], strict=True):
            start, end = int(lo - self.starts[o]), int(hi - self.starts[o]) + self.window
            if out[o] and start <= out[o][-1][1]:  # factors that touch or overlap
                out[o][-1] = (out[o][-1][0], max(end, out[o][-1][1]))
            else:
                out[o].append((start, end))
        return out


def _shard(values: np.ndarray, n: int) -> np.ndarray:
    """Bounds of each shard's slice of sorted 64-bit values; shards are equal value ranges."""
    edges = np.array([((i << 64) // n) for i in range(1, n)], np.uint64)
    return np.r_[0, np.searchsorted(values, edges), len(values)]


def _bits(rows: list, n: int, values_of, stage: int) -> np.ndarray:
    """Answers of one stage for a block, in the order its values were sent."""
    answer = np.zeros(n, bool)
    bounds = values_of
    for s, shard, bits in rows:
        if s == stage:
            lo, hi = bounds[shard], bounds[shard + 1]
            answer[lo:hi] = np.unpackbits(np.frombuffer(bits, np.uint8), count=hi - lo).astype(bool)
    return answer


def _block_of(table: pa.Table, window: int) -> Block:
    return Block(table.column("doc_id").to_pylist(), table.column("text").to_pylist(), window)


_SENT = "block long, shard int, payload binary"
_SENT_SCHEMA = pa.schema([("block", pa.int64()), ("shard", pa.int32()), ("payload", pa.binary())])
_ANSWER = "block long, stage int, shard int, bits binary"
_ANSWER_SCHEMA = pa.schema([("block", pa.int64()), ("stage", pa.int32()), ("shard", pa.int32()), ("bits", pa.binary())])


def _send_anchors(window: int, shards: int):
    def run(table: pa.Table) -> pa.Table:
        values, several = _block_of(table, window).anchors()
        at, bounds, rows = table.column("block")[0].as_py(), _shard(values, shards), []
        for s in range(shards):
            lo, hi = bounds[s], bounds[s + 1]
            if lo < hi:
                rows.append((at, s, values[lo:hi].tobytes() + np.packbits(several[lo:hi]).tobytes()))
        return _table(rows, _SENT_SCHEMA)

    return run


def _table(rows: list, schema: pa.Schema) -> pa.Table:
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], type=f.type) for i, f in enumerate(schema)], schema=schema)


def _answer(stage: int, judge, entry: int):
    """Per shard: judge all blocks' values together, answer each block with its bits."""

    def run(table: pa.Table) -> pa.Table:
        shard, blocks, loads = table.column("shard")[0].as_py(), table.column("block").to_pylist(), table.column("payload").to_pylist()
        counts = [len(x) * 8 // (8 * entry + (stage == 0)) for x in loads]
        flags = judge(loads, counts)
        ends = np.cumsum(counts)
        return _table([(b, stage, shard, np.packbits(flags[e - n : e]).tobytes()) for b, n, e in zip(blocks, counts, ends, strict=True)], _ANSWER_SCHEMA)

    return run


def _judge_anchors(loads: list[bytes], counts: list[int]) -> np.ndarray:
    values = np.concatenate([np.frombuffer(x, np.uint64, n) for x, n in zip(loads, counts, strict=True)])
    several = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8, offset=8 * n), count=n) for x, n in zip(loads, counts, strict=True)])
    order = np.argsort(values, kind="stable")
    v = values[order]
    cuts = np.flatnonzero(np.r_[True, v[1:] != v[:-1]])
    shared = (np.diff(np.r_[cuts, len(v)]) > 1) | (np.maximum.reduceat(several[order], cuts) > 0)
    out = np.empty(len(v), bool)
    out[order] = np.repeat(shared, np.diff(np.r_[cuts, len(v)]))
    return out


_PRINT = np.dtype([("a", "<u8"), ("b", "<u4"), ("doc", "<i8")])


def _judge_prints(loads: list[bytes], counts: list[int]) -> np.ndarray:
    rows = np.concatenate([np.frombuffer(x, _PRINT) for x in loads])
    order = np.lexsort((rows["b"], rows["a"]))
    a, b, doc = rows["a"][order], rows["b"][order], rows["doc"][order]
    cuts = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
    low = np.repeat(np.minimum.reduceat(doc, cuts), np.diff(np.r_[cuts, len(a)]))
    out = np.empty(len(a), bool)
    out[order] = low < doc
    return out


def _with_answers(block: Block, answers: pa.Table, shards: int, both: bool):
    rows = list(zip(answers.column("stage").to_pylist(), answers.column("shard").to_pylist(), answers.column("bits").to_pylist(), strict=True))
    values, _ = block.anchors()
    block.narrow(_bits(rows, len(values), _shard(values, shards), 0))
    if not both:
        return None
    a, *_ = block.prints()
    return _bits(rows, len(a), _shard(a, shards), 1)


def _send_prints(window: int, shards: int):
    def run(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _table([], _SENT_SCHEMA)
        block = _block_of(table, window)
        _with_answers(block, answers, shards, False)
        a, b, low, _ = block.prints()
        rows = np.empty(len(a), _PRINT)
        rows["a"], rows["b"], rows["doc"] = a, b, low
        at, bounds = table.column("block")[0].as_py(), _shard(a, shards)
        return _table([(at, s, rows[bounds[s] : bounds[s + 1]].tobytes()) for s in range(shards) if bounds[s] < bounds[s + 1]], _SENT_SCHEMA)

    return run


_OUT = "doc_id long, n_words long, n_removed long, kept_sha256 string, n_spans long, spans array<struct<start:long,end:long>>"
_OUT_SCHEMA = pa.schema(
    [
        ("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("n_spans", pa.int64()),
        ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
    ]
)


def _parse(window: int, shards: int):
    def run(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _table([], _OUT_SCHEMA)
        block = _block_of(table, window)
        rows = []
        for i, words, spans in zip(block.ids, block.words, block.spans(_with_answers(block, answers, shards, True)), strict=True):
            kept, at = [], 0
            for lo, hi in spans:
                kept += words[at:lo]
                at = hi
            kept += words[at:]
            rows.append((i, len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest(), len(spans), [{"start": a, "end": b} for a, b in spans]))
        return _table(rows, _OUT_SCHEMA)

    return run


def duplicate_spans(docs: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256, n_spans, spans), one row per row of ``docs``.

    A word goes if a window of ``window`` words that covers it also starts in a
    document with a smaller doc_id, as the input stands. Spans count words from 0,
    end exclusive. Null and blank texts have no words. Rows with the same doc_id do
    not remove from each other, and a row without a doc_id neither gives nor loses
    words. Further columns are ignored; an empty table gives an empty result.

    The texts are shuffled once and read by all three passes. A block has about
    ``block_bytes`` of text, an index shard about ``shard_bytes``; beyond
    ``MOST_SHARDS`` shards both grow, so that the pieces exchanged stay large.
    Fingerprints have 96 bits, 64 and 32 of them from independent hashes of the
    words, so windows that differ anywhere are told apart by all of them.
    """
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    total = base.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shards = int(max(8, min(MOST_SHARDS, total // (3 * shard_bytes))))
    blocks = int(max(1, total // max(block_bytes, total // (64 * MOST_SHARDS))))
    dealt = base.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).alias("block"), "doc_id", "text")
    first = dealt.groupBy("block").applyInArrow(_send_anchors(window, shards), _SENT)
    shared = first.groupBy("shard").applyInArrow(_answer(0, _judge_anchors, 8), _ANSWER)
    second = dealt.groupBy("block").cogroup(shared.groupBy("block")).applyInArrow(_send_prints(window, shards), _SENT)
    smaller = second.groupBy("shard").applyInArrow(_answer(1, _judge_prints, _PRINT.itemsize), _ANSWER)
    answers = shared.unionByName(smaller)
    return dealt.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_parse(window, shards), _OUT)


def op3_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return duplicate_spans(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_words", "n_removed", "kept_sha256")


OP3_SQL = r"""
with w as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as ws from documents),
win as (select doc_id, i, array_to_string(ws[i:i + 12], ' ') as s from w, lateral (select unnest(range(1, len(ws) - 11)) as i)),
low as (select s, min(doc_id) as m from win group by s),
gone as (select distinct doc_id, i + k as p from win join low using (s), range(13) t(k) where m < doc_id),
pos as (select doc_id, p, ws[p] as word from w, lateral (select unnest(range(1, len(ws) + 1)) as p)),
kept as (select doc_id, count(*) as n, string_agg(word, ' ' order by p) as text from pos anti join gone using (doc_id, p) group by doc_id)
select w.doc_id, len(ws)::bigint as n_words, len(ws) - coalesce(n, 0) as n_removed, sha256(coalesce(kept.text, '')) as kept_sha256
from w left join kept using (doc_id)
"""
