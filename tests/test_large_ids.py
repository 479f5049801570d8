"""Walks and vertex kinds on tables whose ids pass the sizes of the given ones."""

import pytest

from tilegraph import catalog_queries
from tilegraph.sources import derive

BIG = 5_000_000


@pytest.fixture(scope="module")
def big(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("big"))
    parts = [1, 4_097, 19_999, 1, 12_000, 8_193, BIG, 16]
    line = [(1, i, p, p % 7 + 1 if p < BIG else BIG, 1.0, 2.0) for i, p in enumerate(parts)]
    spark.createDataFrame(line, "l_orderkey long, l_linenumber long, l_partkey long, l_suppkey long, l_quantity double, l_extendedprice double").write.parquet(f"{d}/lineitem.parquet")
    spark.createDataFrame([(1, BIG)], "o_orderkey long, o_custkey long").write.parquet(f"{d}/orders.parquet")
    spark.createDataFrame([(BIG, 3), (1, 4)], "s_suppkey long, s_nationkey long").write.parquet(f"{d}/supplier.parquet")
    spark.createDataFrame([(3, 0), (4, 1)], "n_nationkey long, n_regionkey long").write.parquet(f"{d}/nation.parquet")
    return d


@pytest.mark.parametrize("name", ["curve_blocks_hilbert", "curve_blocks_row", "curve_blocks_column", "curve_blocks_zorder", "curve_by_sql_function"])
def test_no_two_blocks_share_a_position(spark, big, name):
    rows = catalog_queries.queries()[name](spark, big).collect()
    order = (BIG // 16).bit_length()
    assert len(rows) == 7 and len({r["d"] for r in rows}) == 7 and all(0 <= r["d"] < 4**order for r in rows)


def test_kinds_of_the_supply_web_never_meet(spark, big):
    edges = [(r["src"], r["dst"]) for r in derive.supply_web(spark, big).collect()]
    sources, targets = {a for a, _ in edges}, {b for _, b in edges}
    # 1 customer, 7 parts, 7 suppliers at most, 2 nations; only regions are targets without edges out beside unlisted suppliers.
    line, orders, supplier, nation = (derive.table(spark, big, n) for n in ("lineitem", "orders", "supplier", "nation"))
    part, supply, country, region = derive._offsets(line, orders, supplier, nation)
    assert BIG < part and part + BIG < supply and supply + BIG < country and country + 4 < region
    assert {(BIG, part + BIG), (part + BIG, supply + BIG), (supply + BIG, country + 3), (country + 3, region)} <= set(edges)
    assert not sources & {b for b in targets if b >= region}
