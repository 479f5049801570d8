"""Graphs derived from the given tables, as ``edges(src, dst, w)`` with long columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.sources.tables import table

#: Least id offsets of the vertex kinds of ``supply_web``.
PART, SUPPLIER, NATION, REGION = 2_000_000, 4_000_000, 5_000_000, 6_000_000


def text_key(text: Column) -> Column:
    """60-bit key of a string: the first 15 hex digits of its MD5."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def part_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In each order, from the part of a line to the part of the next line; loops and repeats stay. Weight is the target line's quantity."""
    by_line = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    lines = table(spark, sf_dir, "lineitem").select(
        F.col("l_partkey").alias("src"), F.lead("l_partkey").over(by_line).alias("dst"), F.lead("l_quantity").over(by_line).cast("long").alias("w")
    )
    return lines.where("dst is not null")


def part_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``part_steps`` without loops, each pair once with the sum of its weights."""
    return part_steps(spark, sf_dir).where("src <> dst").groupBy("src", "dst").agg(F.sum("w").alias("w"))


def _offsets(line: DataFrame, orders: DataFrame, supplier: DataFrame, nation: DataFrame) -> tuple[int, int, int, int]:
    """Offsets of parts, suppliers, nations and regions under which no two kinds share an id."""

    def top(*columns: tuple[DataFrame, str]) -> int:
        return max(t.agg(F.max(c)).first()[0] or 0 for t, c in columns)

    part = max(PART, top((orders, "o_custkey")) + 1)
    supply = max(SUPPLIER, part + top((line, "l_partkey")) + 1)
    country = max(NATION, supply + top((line, "l_suppkey"), (supplier, "s_suppkey")) + 1)
    return part, supply, country, max(REGION, country + top((supplier, "s_nationkey"), (nation, "n_nationkey")) + 1)


def supply_web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer -> part -> supplier -> nation -> region, each edge once with weight 1.

    A kind starts at its offset, or behind the largest id of the kind before if that is larger.
    """
    line, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    supplier, nation = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")
    part_at, supplier_at, nation_at, region_at = _offsets(line, orders, supplier, nation)
    pairs = [
        line.join(orders, line.l_orderkey == orders.o_orderkey).select(F.col("o_custkey").alias("src"), (F.col("l_partkey") + part_at).alias("dst")),
        line.select((F.col("l_partkey") + part_at).alias("src"), (F.col("l_suppkey") + supplier_at).alias("dst")),
        supplier.select((F.col("s_suppkey") + supplier_at).alias("src"), (F.col("s_nationkey") + nation_at).cast("long").alias("dst")),
        nation.select((F.col("n_nationkey") + nation_at).cast("long").alias("src"), (F.col("n_regionkey") + region_at).cast("long").alias("dst")),
    ]
    out = pairs[0]
    for p in pairs[1:]:
        out = out.union(p)
    return out.distinct().withColumn("w", F.lit(1).cast("long"))


def user_relay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From the user of an event to the user of the next event; weight is how often.

    The global order is cut into hours: inside an hour a window finds the next
    event, and the last event of an hour meets the first of the next hour that has any.
    """
    ev = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", F.date_trunc("hour", "ts").alias("hour"))
    inside = ev.withColumn("next", F.lead("user_id").over(Window.partitionBy("hour").orderBy("ts", "event_id")))
    key = F.struct("ts", "event_id")
    hours = ev.groupBy("hour").agg(F.max_by("user_id", key).alias("last"), F.min_by("user_id", key).alias("first"))
    borders = hours.select(F.col("last").alias("src"), F.lead("first").over(Window.orderBy("hour")).alias("dst"))
    edges = inside.select(F.col("user_id").alias("src"), F.col("next").alias("dst")).union(borders)
    return edges.where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").alias("w"))


def doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document to each of its lines of at least 20 trimmed characters."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    lines = lines.select(F.col("doc_id").alias("src"), F.trim("line").alias("line")).where(F.length("line") >= 20)
    return lines.select("src", text_key(F.col("line")).alias("dst")).distinct().withColumn("w", F.lit(1).cast("long"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page to the path of each of its links; paths are vertices of their own."""
    links = table(spark, sf_dir, "pages").select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("path"))
    return links.select(F.col("page_id").alias("src"), text_key(F.col("path")).alias("dst")).distinct().withColumn("w", F.lit(1).cast("long"))


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn of a conversation to the next one."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    edges = turns.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), (F.col("conv_id") * 1000 + nxt).alias("dst"))
    return edges.where("dst is not null").withColumn("w", F.lit(1).cast("long"))


def knn(spark: SparkSession, sf_dir: str, k: int = 8) -> DataFrame:
    """Each vector to its ``k`` nearest; weight is the distance in thousandths, ties by id."""
    from tilegraph.operators.joins import nearest_vectors

    near = nearest_vectors(table(spark, sf_dir, "embeddings"), k)
    return near.select("src", "dst", F.round(F.col("distance") * 1000).cast("long").alias("w"))


GRAPHS = {g.__name__: g for g in (part_chain, supply_web, user_relay, doc_line, page_link, conv_chain)}
