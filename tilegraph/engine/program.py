"""Edge programs: what an edge sends, how messages merge, how a vertex finishes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import permutations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

MERGES: dict[str, tuple[Callable[[str], Column], np.ufunc]] = {
    "sum": (F.sum, np.add), "min": (F.min, np.minimum), "max": (F.max, np.maximum), "prod": (F.product, np.multiply), "logsum": (F.sum, np.add),
}


@dataclass
class EdgeProgram:
    """Columns over named inputs; nothing here is evaluated on the driver.

    ``init`` and ``active`` see the vertex columns (id, out_deg, in_deg and any
    others of the vertex table); ``x`` (what a source offers, computed once a
    vertex) sees those and cur; ``emit`` sees x and w, and with ``sees_target`` the
    target's offer as y; ``finish`` sees cur, msg (null without messages) and the
    vertex columns. ``emit_array`` is the same message over numpy arrays for packed
    tiles. Messages of ``width`` values are arrays merged place by place.
    """

    name: str
    init: Column
    x: Column
    emit: Column
    merge: str
    finish: Column
    emit_array: Callable[[np.ndarray, np.ndarray], np.ndarray] | None
    active: Column = field(default_factory=lambda: F.lit(True))
    kind: str = "bigint"
    both_ways: bool = False
    always_active: bool = False
    sees_target: bool = False
    width: int | None = None

    def __post_init__(self):
        if self.merge not in MERGES:
            raise ValueError(f"merge {self.merge!r} is not associative and commutative; use one of {sorted(MERGES)}")

    @classmethod
    def from_gas(cls, name: str, init: Column, gather: Column, sum_: str, apply: Column, scatter_if: Column, emit_array, **more) -> EdgeProgram:
        """The gather-apply-scatter form of the same thing; ``scatter_if`` says who starts active."""
        return cls(name, init, F.col("cur"), gather, sum_, apply, emit_array, active=scatter_if, **more)

    @property
    def scalar(self) -> bool:
        return self.width is None and not self.kind.startswith("array")

    def merged(self, column: str) -> Column:
        merge = MERGES[self.merge][0]
        if self.width is None:
            return merge(column).cast(self.kind)
        return F.array(*(merge(F.col(column)[i]) for i in range(self.width)))

    def assert_mergeable(self, samples: list[float]) -> None:
        """Every order and grouping of the samples must merge to the same value."""
        op = MERGES[self.merge][1]
        results = set()
        for p in list(permutations(samples))[:120]:
            results.add(round(float(op.reduce(np.array(p))), 9))
            results.add(round(float(op(op.reduce(np.array(p[:2])), op.reduce(np.array(p[2:])))) if len(p) > 2 else float(op.reduce(np.array(p))), 9))
        if len(results) > 1:
            raise AssertionError(f"{self.name}: merge depends on order: {sorted(results)}")
