"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))


def main() -> None:
    from pyspark.sql import SparkSession

    from tilegraph import catalog_queries
    from tilegraph.algorithms import core
    from tilegraph.graph import Graph, checkpointed
    from tilegraph.sources import derive

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.sql.adaptive.enabled", "true")
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    names = [
        "edges_part_chain", "tile_sizes", "tile_roundtrip", "pagerank_exact_k", "pagerank_small", "pagerank_packed", "bfs_levels", "wcc_labels", "spmv_five", "sssp_dist", "triangles_exact",
        "triangles_minhash", "bp_m10", "baseline_edge_stream_pr", "baseline_vertex_index_pr", "baseline_pagerank_minimal", "op_group_agg", "op_hash_join", "op_asof",
    ]
    queries, times = catalog_queries.queries(), {}
    queries["op_group_agg"](spark, sf).count()  # starts the session's workers
    for name in names:
        began = time.perf_counter()
        queries[name](spark, sf).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - began, 3)
    g = Graph.of(checkpointed(derive.part_chain(spark, sf)))
    g = Graph(g.edges, checkpointed(g.vertices))
    n, steps = g.edges.count(), 5
    began = time.perf_counter()
    core.pagerank_exact(g, steps, engine="small").state.count()
    per_step = (time.perf_counter() - began) / steps
    print(
        json.dumps(
            {"metric": "headline graph queries, total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": Path(sf).name.removeprefix("sf"),
             "pagerank_edges": n, "pagerank_sec_per_iteration": round(per_step, 3), "pagerank_edges_per_sec": round(n / per_step)}
        )
    )


if __name__ == "__main__":
    main()
