"""The driver's entry points, streams and a few registered queries."""

import importlib
import sys

import pytest

SF = "/root/testdata/sf0.001"


def test_entry_and_names(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 200
    q, sql = e.queries(), e.oracle_sql()
    assert len(q) > 120 and set(sql) <= set(q) and len(sql) > 110


def test_the_rest_works_without_the_training_data_operators(monkeypatch):
    for name in [m for m in sys.modules if m.startswith("tilegraph.llm") or m in ("corpus_pipeline", "__spark_entry__")]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    e = importlib.import_module("__spark_entry__")
    assert "pagerank_tiles" in e.queries() and not [n for n in e.queries() if n == "pipeline" or n.startswith("op1_")]
    monkeypatch.delitem(sys.modules, "__spark_entry__")


@pytest.mark.parametrize("name", ["op_stream_late", "op_stream_tumbling", "op_udtf", "op_sources_csv_json_orc"])
def test_queries_without_or_beside_sql(spark, name):
    from tilegraph import catalog_queries

    assert catalog_queries.queries()[name](spark, SF).count() > 0


def test_stream_windows_equal_batch_windows(spark):
    from tilegraph.operators.windows import tumbling
    from tilegraph.streaming.events import tumbling_counts

    assert sorted(map(tuple, tumbling_counts(spark, SF).collect())) == sorted(map(tuple, tumbling(spark, SF).collect()))


def test_edge_stream_generations(spark, tmp_path):
    from tilegraph.streaming.ingest import compact, ingest
    from tilegraph.tiling import decode

    for k in range(3):
        spark.createDataFrame([(i, (i + k) % 9, 1.0) for i in range(9)], "src long, dst long, w double").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("src long, dst long, w double").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    assert ingest(stream, f"{tmp_path}/tiles", f"{tmp_path}/log", 4, 6) == 3
    assert ingest(stream, f"{tmp_path}/tiles", f"{tmp_path}/log", 4, 6) == 0
    merged = decode(compact(spark, f"{tmp_path}/tiles", f"{tmp_path}/merged", 4, 6)).collect()
    assert len(merged) == 27 and sum(r["w"] for r in merged) == 27


def test_rmat_is_skewed_and_repeatable(spark):
    from tilegraph.sources.rmat import rmat

    a, b = (sorted(map(tuple, rmat(spark, 8, 8).collect())) for _ in range(2))
    assert a == b and sum(w for *_, w in a) > 0.8 * 8 * 256
    out = {}
    for s, *_ in a:
        out[s] = out.get(s, 0) + 1
    assert max(out.values()) > 8 * sum(out.values()) / 256
