"""Operators on odd inputs: hot values, missing and unequal keys, letters and floats that round."""

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import functions as F

INF = float("inf")


def test_theta_join_on_hot_prices_and_prices_without_a_distance(spark, tmp_path):
    from tilegraph.operators import joins

    prices = [900.1] * 40 + [902.1] * 3 + [904.1, 902.2, 898.1, 0.0, -1.5, INF, -INF, float("nan"), None]
    parts = pa.table({"p_partkey": pa.array(range(len(prices)), pa.int64()), "p_retailprice": pa.array(prices, pa.float64())})
    pq.write_table(parts, f"{tmp_path}/part.parquet")
    want = sorted((a, b) for a, x in enumerate(prices) for b, y in enumerate(prices) if a < b and None not in (x, y) and abs(x - y) <= 2)
    assert sorted(map(tuple, joins.theta_join(spark, str(tmp_path)).collect())) == want
    small_cells = joins.pairs_within(spark.read.parquet(f"{tmp_path}/part.parquet"), "p_partkey", "p_retailprice", 2.0, cell=7)
    assert sorted(map(tuple, small_cells.collect())) == want


def test_lateral_topk_keeps_customers_that_only_orders_name(spark, tmp_path):
    from tilegraph.operators import joins

    pq.write_table(pa.table({"c_custkey": pa.array([7, 7, 8], pa.int64())}), f"{tmp_path}/customer.parquet")
    rows = [(1, 7, 1), (2, 7, 2), (3, 7, None), (4, 7, 2), (5, 9, 1), (6, None, 1)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderdate int").write.parquet(f"{tmp_path}/orders.parquet")
    found = {tuple(r) for r in joins.lateral_topk(spark, str(tmp_path)).collect()}
    assert found == {(7, 4), (7, 2), (7, 1), (9, 5), (None, 6)}


def test_capitals_stay_one_letter(spark, tmp_path):
    from tilegraph.operators import scalars

    texts = ["erßie a", "\ufb01x", "\u1f80\u0149zzzz", "ab", "", None]
    pq.write_table(pa.table({"item_id": pa.array(range(6), pa.int64()), "text": texts}), f"{tmp_path}/benchmark.parquet")
    heads = [r["head"] for r in scalars.string_funcs(spark, str(tmp_path)).orderBy("item_id").collect()]
    assert heads == ["ERẞIE", "\ufb01X", "\u1f88\u0149ZZZ", "AB", "", None]


def test_array_functions_multiply_floats_and_skip_missing_elements(spark, tmp_path):
    from tilegraph.operators import scalars

    vectors = [[0.3195, 0.0], [0.001, None], [], None]  # 0.3195F * 1000F is 319.5, though 0.3195F is less than 0.3195
    pq.write_table(pa.table({"vec_id": pa.array(range(4), pa.int64()), "embedding": pa.array(vectors, pa.list_(pa.float32()))}), f"{tmp_path}/embeddings.parquet")
    found = scalars.array_funcs(spark, str(tmp_path)).orderBy("vec_id").select(F.struct("total", "top", "positive")).collect()
    assert [tuple(r[0]) for r in found] == [(320, 320, 1), (1, 1, 1), (None, None, 0), (None, None, None)]


def test_power_law_graph_is_drawn_from_the_orders(spark, tmp_path):
    from hashlib import md5

    from tilegraph import catalog_queries as q

    keys = [*range(0, 9000, 3), None]
    pq.write_table(pa.table({"o_orderkey": pa.array(keys, pa.int64())}), f"{tmp_path}/orders.parquet")
    want = {}
    for k in keys[:-1]:
        draws = [int(md5(f"1:{k}:{i}".encode()).hexdigest()[:8], 16) % 100 for i in range(10)]
        src, dst = sum((x >= 76) << i for i, x in enumerate(draws)), sum((57 <= x < 76 or x >= 95) << i for i, x in enumerate(draws))
        if src != dst:
            want[src, dst] = want.get((src, dst), 0) + 1
    assert {(r["src"], r["dst"]): r["w"] for r in q.rmat_edges(spark, str(tmp_path)).collect()} == want
    assert sum(r["n"] * r["vertices"] for r in q.rmat_degrees(spark, str(tmp_path)).collect()) == len(want)


def test_points_of_long_walks_come_back(spark):
    from tilegraph.functions.curve import hilbert_index, hilbert_point

    at = spark.range(400).selectExpr("id * 7919 % 131072 as i", "id * 104729 % 131072 as j").withColumn("p", hilbert_point(hilbert_index(F.col("i"), F.col("j"), 17), 17))
    assert at.where("i <> p.bi or j <> p.bj or p.bi is null").count() == 0


def test_curve_queries_read_the_part_chain(spark):
    from tilegraph import catalog_queries as q

    sf = "/root/testdata/sf0.001"
    blocks = {tuple(r) for r in q.chain_blocks(spark, sf)[0].collect()}
    for query in (q.curve_roundtrip, q.queries()["op_udf"]):
        rows = query(spark, sf).collect()
        assert {(r["bi"], r["bj"]) for r in rows} == blocks and len(rows) == len(blocks)
        assert all(r[c] for r in rows for c in ("same_i", "same_j", "same") if c in r)


def test_cache_misses_of_the_whole_walk_in_chunks(spark):
    from collections import OrderedDict

    from tilegraph import measures as ms

    rows = [(i // 3, i % 3, i * i % 97, i * 31 % 89) for i in range(600)]
    cache, misses = OrderedDict(), 0
    for line in (v // 4 for *_, s, t in rows for v in (s, t)):
        misses += line not in cache
        cache[line] = None
        cache.move_to_end(line)
        if len(cache) > 9:
            cache.popitem(last=False)
    walk = spark.createDataFrame(rows, "tile_id long, seq long, src long, dst long")
    for chunk in (1, 7, 1000):
        assert tuple(ms.lru_miss(walk, 9, 4, chunk=chunk).first()) == (1200, misses)
