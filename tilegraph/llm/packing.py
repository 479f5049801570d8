"""Sequence packing by minimum bin slack.

Whole windows are cut from long documents; what remains of each document is one
length of a multiset. For every window the longest remainder is placed and a
subset-sum over the others, kept as a bitset of reachable fillings, tells the
filling closest to capacity; walking the stored bitsets back gives how many of
each length it takes. What no filling completes waits for more remainders; at
the end of a task the last ones are cut to fill windows, and the tail becomes
sequences of a power of two, which need no padding.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.bpe import byte_bpe

WINDOW, END_ID = 2048, 1


def best_filling(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """Counts by length of the multiset whose sum is closest to ``capacity`` from below.

    Lengths enter from the longest down, multiplicities by binary splitting; the
    search stops once the capacity itself is reachable.
    """
    full = (1 << (capacity + 1)) - 1
    reach, steps = 1, []
    for length in sorted((x for x in counts if 0 < x <= capacity), reverse=True):
        left, take = min(counts[length], capacity // length), 1
        while left:
            take = min(take, left)
            left -= take
            before = reach
            reach = (reach | (reach << (length * take))) & full
            if reach != before:
                steps.append((before, length, take))
            take *= 2
        if reach >> capacity & 1:
            break
    total, used = reach.bit_length() - 1, {}
    for before, length, take in reversed(steps):
        if not before >> total & 1:
            used[length] = used.get(length, 0) + take
            total -= length * take
    return used


class Packer:
    """Packs one task's documents; emits (doc_id, start, length, crc, doc_tokens, sequence, offset)."""

    def __init__(self, first_sequence: int, window: int = WINDOW, pool: int = 4096):
        self.window, self.pool_size, self.sequence = window, pool, first_sequence
        self.pool: dict[int, list] = {}
        self.waiting = 0

    def _emit(self, pieces: list) -> list[tuple]:
        rows, offset = [], 0
        for doc_id, start, ids, total in pieces:
            rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, self.sequence, offset))
            offset += len(ids)
        self.sequence += 1
        return rows

    def add(self, doc_id: int | None, ids: np.ndarray) -> list[tuple]:
        rows, total = [], len(ids)
        whole = total - total % self.window
        for at in range(0, whole, self.window):
            rows += self._emit([(doc_id, at, ids[at : at + self.window], total)])
        if whole < total:
            self.pool.setdefault(total - whole, []).append((doc_id, whole, ids[whole:], total))
            self.waiting += 1
        if self.waiting >= self.pool_size:
            rows += self._fill(self.pool_size // 4)
        return rows

    def _take(self, used: dict[int, int]) -> list:
        out = []
        for length, n in used.items():
            out += [self.pool[length].pop() for _ in range(n)]
            if not self.pool[length]:
                del self.pool[length]
        self.waiting -= len(out)
        return out

    def _fill(self, leave: int) -> list[tuple]:
        rows, stuck = [], []
        while self.waiting > leave and self.pool:
            longest = max(self.pool)
            counts = {k: len(v) for k, v in self.pool.items()}
            counts[longest] -= 1
            used = best_filling(counts, self.window - longest)
            used[longest] = used.get(longest, 0) + 1
            pieces = self._take(used)
            if sum(k * n for k, n in used.items()) == self.window:
                rows += self._emit(pieces)
            else:
                stuck += pieces
        for piece in stuck:
            self.pool.setdefault(len(piece[2]), []).append(piece)
        self.waiting += len(stuck)
        if self.waiting >= self.pool_size:  # no exact filling among so many: cut some
            rows += self._cut(self.waiting - leave, False)
        return rows

    def _cut(self, n: int, last: bool) -> list[tuple]:
        rows, bin_, room = [], [], self.window
        queue = [p for k in sorted(self.pool, reverse=True) for p in self.pool[k]]
        taken, queue = queue[:n], queue[n:]
        self.pool, self.waiting = {}, 0
        for doc_id, start, ids, total in taken:
            while len(ids):
                part, ids = ids[:room], ids[room:]
                bin_.append((doc_id, start, part, total))
                start += len(part)
                room -= len(part)
                if not room:
                    rows += self._emit(bin_)
                    bin_, room = [], self.window
        queue += bin_
        if not last:
            for piece in queue:
                self.pool.setdefault(len(piece[2]), []).append(piece)
            self.waiting = len(queue)
            return rows
        size = sum(len(p[2]) for p in queue)
        for bit in range(size.bit_length() - 1, -1, -1):
            room, bin_ = size & 1 << bit, []
            while room:
                doc_id, start, ids, total = queue.pop(0)
                part, rest = ids[:room], ids[room:]
                bin_.append((doc_id, start, part, total))
                room -= len(part)
                if len(rest):
                    queue.insert(0, (doc_id, start + len(part), rest, total))
            if bin_:
                rows += self._emit(bin_)
        return rows

    def close(self) -> list[tuple]:
        return self._fill(0) + self._cut(self.waiting, True)


_SCHEMA = pa.schema([(n, pa.int64()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def _pack(window: int, pool: int, ranks_path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        packer = Packer(TaskContext.get().partitionId() << 40, window, pool)
        bpe = byte_bpe(ranks_path)

        def out(rows):
            for lo in range(0, len(rows), 8192):
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, pa.int64()) for c in zip(*rows[lo : lo + 8192], strict=True)], schema=_SCHEMA
                )

        for batch in batches:
            ids_of, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            at = 0
            while at < len(texts):  # some MB of text at once
                end, held = at, 0
                while end < len(texts) and held < 4 << 20:
                    held += len(texts[end] or "")
                    end += 1
                rows = []
                for i, ids in zip(ids_of[at:end], bpe.encode(texts[at:end], added=True), strict=True):
                    rows += packer.add(i, np.append(ids, np.uint32(END_ID)))
                yield from out(rows)
                at = end
        yield from out(packer.close())

    return run


def packed(docs: DataFrame, window: int = WINDOW, pool: int = 4096, ranks_path: str | None = None) -> DataFrame:
    """Pieces (doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset) of all rows.

    Each row's ids end with id 1, so a null or empty text is one id. Strings of
    special tokens in a text are ordinary text. Every task packs its own rows
    without a shuffle and holds at most ``pool`` remainders; sequence ids carry
    the task's number. Repeated rows are packed each; an empty table gives no
    piece; further columns are ignored.
    """
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _pack(window, pool, ranks_path), ", ".join(f"`{n}` long" for n in _SCHEMA.names)
    )


def op6_packing(spark, sf_dir: str) -> DataFrame:
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet"))
