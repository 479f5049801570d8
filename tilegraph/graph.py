"""Edge-table utilities: cleaning, ids, degrees, subgraphs, neighbourhoods."""

from __future__ import annotations

import tempfile
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_folder(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; a folder of this machine only where none is set and all tasks run here."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="spark-checkpoints-"))
    return sc.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut lineage in the checkpoint folder."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def delete_path(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def forget(df: DataFrame) -> None:
    """Delete the files of a checkpoint that nothing reads any more."""
    plan = df._jdf.queryExecution().logical()
    if plan.getClass().getSimpleName() == "LogicalRDD" and plan.rdd().getCheckpointFile().isDefined():
        delete_path(df.sparkSession, plan.rdd().getCheckpointFile().get())


@dataclass
class Graph:
    """``edges(src, dst, w)`` and ``vertices(id, out_deg, in_deg)``."""

    edges: DataFrame
    vertices: DataFrame

    @classmethod
    def of(cls, edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
        return cls(edges, vertex_meta(edges, vertices))

    def stored(self) -> Graph:
        """Both tables written once to the checkpoint folder, so no superstep derives them again."""
        return Graph(checkpointed(self.edges), checkpointed(self.vertices))


def check_schema(df: DataFrame, needed: dict[str, str]) -> DataFrame:
    have = dict(df.dtypes)
    wrong = {c: (t, have.get(c)) for c, t in needed.items() if have.get(c) != t}
    if wrong:
        raise ValueError(f"columns (expected, found): {wrong}")
    return df


def clean_edges(edges: DataFrame, loops: str = "keep", duplicates: str = "sum") -> DataFrame:
    out = edges.where("src <> dst") if loops == "drop" else edges
    return out.groupBy("src", "dst").agg(F.sum("w").alias("w")) if duplicates == "sum" else out


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def symmetrise(edges: DataFrame) -> DataFrame:
    """Both directions, each pair once."""
    return edges.unionByName(reverse(edges)).groupBy("src", "dst").agg(F.max("w").alias("w"))


def canonical_undirected(edges: DataFrame) -> DataFrame:
    """A simple undirected graph: u < v, no loops, no repeats."""
    return edges.where("src <> dst").select(F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v")).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    """(id, out_deg, in_deg) of all endpoints, in one aggregation."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    return ends.groupBy(F.col("x.id").alias("id")).agg(F.sum("x.o").alias("out_deg"), F.sum("x.i").alias("in_deg"))


def vertex_meta(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """Degrees; isolated vertices are kept when a vertex table is given."""
    d = degrees(edges)
    if vertices is None:
        return d
    return vertices.select("id").distinct().join(d, "id", "full").select("id", *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("out_deg", "in_deg")))


def compact_ids(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Dense ids 0.. in id order, and the mapping (id, dense).

    A range sort, per-partition counts (one number a partition to the driver) and
    a running offset; no global window.
    """
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    ordered = checkpointed(ids.repartitionByRange(F.col("id")).sortWithinPartitions("id").select("id", F.spark_partition_id().alias("part"), (F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)).alias("at")))
    sizes = {r["part"]: r["n"] for r in ordered.groupBy("part").agg(F.count("*").alias("n")).collect()}
    firsts, total = [], 0
    for p in sorted(sizes):
        firsts.append((p, total))
        total += sizes[p]
    base = F.broadcast(edges.sparkSession.createDataFrame(firsts, "part int, first long"))  # one row a partition
    mapping = ordered.join(base, "part").select("id", (F.col("first") + F.col("at")).alias("dense"))
    s, d = mapping.select(F.col("id").alias("src"), F.col("dense").alias("s")), mapping.select(F.col("id").alias("dst"), F.col("dense").alias("d"))
    return edges.join(s, "src").join(d, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "w"), mapping


def subgraph(g: Graph, edge_pred: Column | None = None, vertex_pred: Column | None = None) -> Graph:
    edges, vertices = g.edges, g.vertices
    if edge_pred is not None:
        edges = edges.where(edge_pred)
    if vertex_pred is not None:
        kept = vertices.where(vertex_pred).select("id")
        edges = edges.join(kept.withColumnRenamed("id", "src"), "src", "left_semi").join(kept.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return Graph.of(edges.select("src", "dst", "w"), kept)
    return Graph.of(edges, vertices.select("id"))


def neighbours(edges: DataFrame, start: DataFrame, hops: int = 1) -> DataFrame:
    """(id, hop) of vertices within ``hops`` of ``start(id)``, at their first hop."""
    reached = start.select("id", F.lit(0).alias("hop"))
    front = reached
    for h in range(1, hops + 1):
        step = edges.join(front.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id")).distinct()
        front = checkpointed(step.join(reached, "id", "left_anti").withColumn("hop", F.lit(h)))
        reached = reached.unionByName(front)
    return reached


def topk(state: DataFrame, column: str, k: int) -> DataFrame:
    return state.orderBy(F.desc(column), "id").limit(k)


def histogram(state: DataFrame, column: str) -> DataFrame:
    return state.groupBy(column).agg(F.count("*").alias("n"))


def join_attributes(state: DataFrame, attributes: DataFrame, key: str) -> DataFrame:
    return state.join(attributes, state["id"] == attributes[key], "left")


def graph_union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("src", "dst").union(b.select("src", "dst")).distinct()


def graph_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("src", "dst").intersect(b.select("src", "dst"))


def graph_minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("src", "dst").exceptAll(b.select("src", "dst")).distinct()
