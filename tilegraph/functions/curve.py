"""Walks over the blocks of an adjacency matrix, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _tables() -> tuple[list[int], list[int], list[int]]:
    """Digit, next state and inverse of the four-state Hilbert machine.

    A state says whether the two bits are swapped and whether both are flipped;
    entry 4 * state + 2 * bit_i + bit_j.
    """
    digit, after, inverse = [0] * 16, [0] * 16, [0] * 16
    for state in range(4):
        swap, flip = state & 1, state >> 1
        for i in (0, 1):
            for j in (0, 1):
                x, y = (j, i) if swap else (i, j)
                x, y = x ^ flip, y ^ flip
                d = (3 * x) ^ y
                s, f = (swap ^ 1, flip ^ x) if y == 0 else (swap, flip)
                digit[4 * state + 2 * i + j] = d
                after[4 * state + 2 * i + j] = 2 * f + s
                inverse[4 * state + d] = 2 * i + j
    return digit, after, inverse


DIGIT, AFTER, INVERSE = _tables()
UNROLLED = 8


def _pick(values: list[int], at: Column) -> Column:
    return F.element_at(F.array(*(F.lit(v) for v in values)), (at + 1).cast("int"))


def start_state(order: int, first_move: str = "target") -> int:
    """The finest first move alternates with the order's parity; a swapped start keeps it."""
    return (order % 2 == 0) ^ (first_move != "target")


def hilbert_index(bi: Column, bj: Column, order: int, first_move: str = "target") -> Column:
    """Position of block (source row bi, target column bj) on the curve of ``2**order`` blocks a side.

    One table lookup a level. Up to ``UNROLLED`` levels it is a flat expression,
    whose size grows with the square of the order; beyond that a fold over the levels.
    """
    if order > UNROLLED:
        return _folded(bi, bj, order, int(start_state(order, first_move)))
    state, d = F.lit(int(start_state(order, first_move))), F.lit(0).cast("long")
    for level in range(order - 1, -1, -1):
        at = state * 4 + F.shiftright(bi, level).bitwiseAND(1) * 2 + F.shiftright(bj, level).bitwiseAND(1)
        d = d + F.shiftleft(_pick(DIGIT, at).cast("long"), 2 * level)
        state = _pick(AFTER, at)
    return d


def _folded(bi: Column, bj: Column, order: int, start: int) -> Column:
    def step(at, level):
        bit = lambda v: F.call_function("shiftright", v, level).bitwiseAND(1)
        entry = (at["s"] * 4 + bit(bi) * 2 + bit(bj)).cast("int")
        digit = F.call_function("shiftleft", _pick(DIGIT, entry).cast("long"), level * 2)
        return F.struct((at["d"] + digit).alias("d"), _pick(AFTER, entry).alias("s"))

    levels = F.sequence(F.lit(order - 1), F.lit(0), F.lit(-1))
    return F.aggregate(levels, F.struct(F.lit(0).cast("long").alias("d"), F.lit(start).alias("s")), step, lambda at: at["d"])


def hilbert_point(d: Column, order: int, first_move: str = "target") -> Column:
    """struct(bi, bj) of a curve position; beyond ``UNROLLED`` levels a fold, as in ``hilbert_index``."""
    if order > UNROLLED:
        return _folded_point(d, order, int(start_state(order, first_move)))
    state, bi, bj = F.lit(int(start_state(order, first_move))), F.lit(0).cast("long"), F.lit(0).cast("long")
    for level in range(order - 1, -1, -1):
        bits = _pick(INVERSE, state * 4 + F.shiftright(d, 2 * level).bitwiseAND(3))
        bi = bi + F.shiftleft(F.shiftright(bits, 1).cast("long"), level)
        bj = bj + F.shiftleft(bits.bitwiseAND(1).cast("long"), level)
        state = _pick(AFTER, state * 4 + bits)
    return F.struct(bi.alias("bi"), bj.alias("bj"))


def _folded_point(d: Column, order: int, start: int) -> Column:
    def step(at, level):
        entry = (at["s"] * 4 + F.call_function("shiftright", d, level * 2).bitwiseAND(3)).cast("int")
        bits = _pick(INVERSE, entry)
        put = lambda v, bit: (v + F.call_function("shiftleft", bit.cast("long"), level))
        after = _pick(AFTER, at["s"] * 4 + bits)
        return F.struct(put(at["bi"], F.shiftright(bits, 1)).alias("bi"), put(at["bj"], bits.bitwiseAND(1)).alias("bj"), after.alias("s"))

    zero = F.lit(0).cast("long")
    start_at = F.struct(zero.alias("bi"), zero.alias("bj"), F.lit(start).alias("s"))
    return F.aggregate(F.sequence(F.lit(order - 1), F.lit(0), F.lit(-1)), start_at, step, lambda at: F.struct(at["bi"].alias("bi"), at["bj"].alias("bj")))


def row_first(bi: Column, bj: Column, side: int) -> Column:
    return bi * F.lit(side) + bj


def column_first(bi: Column, bj: Column, side: int) -> Column:
    return bj * F.lit(side) + bi


def z_order(bi: Column, bj: Column, order: int) -> Column:
    d = F.lit(0).cast("long")
    for level in range(order):
        d = d + F.shiftleft(F.shiftright(bi, level).bitwiseAND(1).cast("long"), 2 * level + 1) + F.shiftleft(F.shiftright(bj, level).bitwiseAND(1).cast("long"), 2 * level)
    return d


def walk_position(walk: str, bi: Column, bj: Column, order: int) -> Column:
    """One of the walks ``hilbert``, ``row``, ``column``, ``z`` over ``2**order`` blocks a side."""
    walks = {
        "hilbert": lambda: hilbert_index(bi, bj, order), "row": lambda: row_first(bi, bj, 1 << order),
        "column": lambda: column_first(bi, bj, 1 << order), "z": lambda: z_order(bi, bj, order),
    }
    return walks[walk]().cast("long")
