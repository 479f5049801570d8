"""Joins: equi, outer, semi, theta, range, as-of, lateral, self and nearest."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.sources.derive import part_chain
from tilegraph.sources.tables import micros
from tilegraph.sources.tables import table as t


def hash_join(spark: SparkSession, d: str) -> DataFrame:
    o, li = t(spark, d, "orders"), t(spark, d, "lineitem")
    return li.join(o.hint("shuffle_hash"), li.l_orderkey == o.o_orderkey).groupBy("o_custkey").agg(F.count("*").alias("n_lines"))


def merge_join(spark: SparkSession, d: str) -> DataFrame:
    o, li = t(spark, d, "orders"), t(spark, d, "lineitem")
    return li.join(o.hint("merge"), li.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.sum("l_quantity").cast("long").alias("qty"))


def broadcast_join(spark: SparkSession, d: str) -> DataFrame:
    s, n = t(spark, d, "supplier"), t(spark, d, "nation")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).select("s_suppkey", "n_name")


def left_join(spark: SparkSession, d: str) -> DataFrame:
    c, o = t(spark, d, "customer"), t(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    return c.join(o, c.c_custkey == o.o_custkey, "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n_orders"))


def full_join(spark: SparkSession, d: str) -> DataFrame:
    """Customers in debt against those with a large order; either side may be missing."""
    c = t(spark, d, "customer").where("c_acctbal < 0").select(F.col("c_custkey").alias("a"))
    o = t(spark, d, "orders").where("o_totalprice > 300000").select(F.col("o_custkey").alias("b")).distinct()
    return c.join(o, c.a == o.b, "full").select("a", "b")


def semi_join(spark: SparkSession, d: str) -> DataFrame:
    p, li = t(spark, d, "part"), t(spark, d, "lineitem").where("l_quantity > 45")
    return p.join(li, p.p_partkey == li.l_partkey, "left_semi").select("p_partkey")


def anti_join(spark: SparkSession, d: str) -> DataFrame:
    p, li = t(spark, d, "part"), t(spark, d, "lineitem").where("l_quantity > 45")
    return p.join(li, p.p_partkey == li.l_partkey, "left_anti").select("p_partkey")


def pairs_within(rows: DataFrame, key: str, value: str, reach: float, cell: int = 4096) -> DataFrame:
    """Pairs (a, b) of keys, a < b, whose values differ by at most ``reach``.

    Values are cut into bands of a 32nd of the reach, so nearly every candidate is a
    pair: a row meets its own band and those above, and lower and higher key change
    places where needed. A band of over ``cell`` rows is dealt into slots, so no task
    holds a whole hot value.
    """
    bands = 32
    placed = rows.where(F.abs(F.col(value)) < float("inf")).select(F.col(key).alias("k1"), F.col(value).alias("v1"), F.floor(F.col(value) / (reach / bands)).alias("band"))
    slots = placed.groupBy("band").agg(F.expr(f"cast(ceil(count(*) / {cell}) as int)").alias("slots"))
    dealt = placed.join(slots, "band").withColumn("slot", F.pmod(F.xxhash64("k1"), F.col("slots").cast("long")).cast("int")).drop("slots")
    # one band more than the reach spans, since a quotient may be rounded
    asked = placed.select(F.col("k1").alias("k2"), F.col("v1").alias("v2"), F.posexplode(F.array(*(F.col("band") + i for i in range(bands + 3)))).alias("up", "band"))
    asked = asked.join(slots, "band").withColumn("slot", F.explode(F.sequence(F.lit(0), F.col("slots") - 1))).drop("slots")
    met = asked.join(dealt.hint("shuffle_hash"), ["band", "slot"])
    once = F.when(F.col("up") == 0, F.col("k1") < F.col("k2")).otherwise(F.col("k1") != F.col("k2"))
    return met.where(once & (F.abs(F.col("v1") - F.col("v2")) <= reach)).select(F.least("k1", "k2").alias("a"), F.greatest("k1", "k2").alias("b"))


def theta_join(spark: SparkSession, d: str) -> DataFrame:
    """All pairs of parts whose prices differ by at most 2."""
    return pairs_within(t(spark, d, "part"), "p_partkey", "p_retailprice", 2.0)


def range_join(spark: SparkSession, d: str) -> DataFrame:
    """Purchases within the ten minutes after a click of the same user."""
    ev = t(spark, d, "events")
    click = ev.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), micros("ts").alias("c"))
    buy = ev.where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"), micros("ts").alias("p"))
    span = 600_000_000
    left = click.withColumn("slot", F.expr(f"c div {span}"))
    right = buy.withColumn("slot2", F.explode(F.array(F.expr(f"p div {span}"), F.expr(f"p div {span} - 1"))))
    met = left.join(right, (left.user_id == right.u2) & (left.slot == right.slot2))
    return met.where(f"p between c and c + {span}").select("click", "purchase")


def as_of_join(spark: SparkSession, d: str) -> DataFrame:
    """For each click, the same user's latest purchase at or before it (ties: larger event_id)."""
    ev = t(spark, d, "events").where("event_type in ('click', 'purchase')").select("event_id", "user_id", "event_type", micros("ts").alias("us"))
    before = Window.partitionBy("user_id").orderBy("us", F.when(F.col("event_type") == "purchase", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(before)
    return ev.withColumn("purchase", last).where("event_type = 'click'").select(F.col("event_id").alias("click"), "purchase")


def nearest_vectors(emb: DataFrame, k: int, block: int = 4096) -> DataFrame:
    """(src, dst, distance): exact k nearest, all rows against blocks of all rows.

    Rows are cut into blocks of ``block``; a task compares one pair of blocks, and
    the k best of each pair are merged by a window over few rows a vertex.
    """
    n = emb.count()
    blocks = max(1, -(-n // block))
    rows = emb.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("v"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("b"))
    others = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = rows.select("id", "v", F.col("b").alias("p"), others.alias("q"))
    right = rows.select(F.col("id").alias("id2"), F.col("v").alias("v2"), others.alias("p2"), F.col("b").cast("int").alias("q2"))

    def best(a, b):
        import pandas as pd

        if a.empty or b.empty:
            return pd.DataFrame({"src": [], "dst": [], "distance": []}).astype({"src": "int64", "dst": "int64"})
        x, y = np.stack(a["v"]), np.stack(b["v2"])
        ids, others = a["id"].to_numpy(), b["id2"].to_numpy()
        d2 = np.maximum((x * x).sum(1)[:, None] - 2 * x @ y.T + (y * y).sum(1)[None, :], 0)
        d2[ids[:, None] == others[None, :]] = np.inf
        m = min(k + 1, d2.shape[1])
        near = np.argpartition(d2, m - 1, axis=1)[:, :m]
        out = pd.DataFrame({"src": np.repeat(ids, m), "dst": others[near].ravel(), "distance": np.sqrt(np.take_along_axis(d2, near, 1)).ravel()})
        return out[np.isfinite(out["distance"])]

    pairs = left.groupBy("p", "q").cogroup(right.groupBy("p2", "q2")).applyInPandas(best, "src long, dst long, distance double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.round("distance", 9), "dst"))
    return pairs.withColumn("r", rank).where(F.col("r") <= k).drop("r")


def lateral_topk(spark: SparkSession, d: str) -> DataFrame:
    """The three latest orders of each customer that orders name, known or not, by a lateral subquery."""
    orders = t(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    orders.createOrReplaceTempView("lateral_orders")
    orders.select(F.col("o_custkey").alias("c_custkey")).distinct().createOrReplaceTempView("lateral_customers")
    return spark.sql(
        "select c.c_custkey, o.o_orderkey from lateral_customers c, lateral (select o_orderkey from lateral_orders where o_custkey <=> c.c_custkey order by o_orderdate desc, o_orderkey desc limit 3) o"
    )


def self_wedges(spark: SparkSession, d: str) -> DataFrame:
    """Number of two-edge paths through each vertex, without making them."""
    e = part_chain(spark, d)
    i, o = e.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("i")), e.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("o"))
    return i.join(o, "id").select("id", (F.col("i") * F.col("o")).alias("wedges"))


def cross_join(spark: SparkSession, d: str) -> DataFrame:
    """Five regions by the market segments: both sides are fixed lists."""
    return t(spark, d, "region").select("r_name").crossJoin(t(spark, d, "customer").select("c_mktsegment").distinct())


def scalar_subquery(spark: SparkSession, d: str) -> DataFrame:
    n = t(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    total = n.agg(F.sum("n").alias("s"), F.count("*").alias("c"))
    return n.join(F.broadcast(total), F.col("n") * F.col("c") > F.col("s")).select("o_custkey", "n")


def exists_join(spark: SparkSession, d: str) -> DataFrame:
    t(spark, d, "customer").createOrReplaceTempView("ex_customer")
    t(spark, d, "orders").createOrReplaceTempView("ex_orders")
    return spark.sql("select c_custkey from ex_customer c where exists (select 1 from ex_orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 400000)")
