"""SQL names of the column functions."""

from __future__ import annotations

from pyspark.sql import SparkSession


def register(spark: SparkSession) -> None:
    """Temporary SQL functions; they inline, so pruning passes through them.

    ``hilbert_index(bi, bj, ord)`` keeps its state in an aggregate over the levels, so
    the order may be a column.
    """
    from tilegraph.functions.curve import AFTER, DIGIT

    digit, after = (f"array({', '.join(map(str, t))})" for t in (DIGIT, AFTER))
    at = "s.s * 4 + (shiftright(bi, l) & 1) * 2 + (shiftright(bj, l) & 1) + 1"
    spark.sql(
        "create or replace temporary function hilbert_index(bi bigint, bj bigint, ord int) returns bigint return "
        "aggregate(if(ord > 0, sequence(ord - 1, 0, -1), cast(array() as array<int>)), "
        "named_struct('d', cast(0 as bigint), 's', cast(if(ord % 2 = 0, 1, 0) as int)), "
        f"(s, l) -> named_struct('d', s.d + shiftleft(cast(element_at({digit}, cast({at} as int)) as bigint), 2 * l), "
        f"'s', element_at({after}, cast({at} as int))), s -> s.d)"
    )
    spark.sql("create or replace temporary function stripe_of(id bigint, len bigint, n bigint) returns bigint return (id div len) % n")
    spark.sql(
        "create or replace temporary function best_part_edges(min_edges double, rate_min double, rate_max double, buffers double, workers double) "
        "returns double return min_edges / rate_min * buffers / workers * rate_max"
    )
