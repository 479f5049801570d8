"""Projections, predicates, set operations and scalar functions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.sources.derive import part_chain
from tilegraph.sources.tables import table as t


def scan_project(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"))


def filter_pred(spark: SparkSession, d: str) -> DataFrame:
    li = t(spark, d, "lineitem").where("l_quantity between 10 and 20 and l_returnflag in ('A', 'R') and l_linestatus like 'F%' and l_shipdate is not null")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


def edge_filter_time(spark: SparkSession, d: str) -> DataFrame:
    """Chain edges of the orders of one year."""
    o = t(spark, d, "orders").where("o_orderdate >= timestamp'1996-01-01' and o_orderdate < timestamp'1997-01-01'").select("o_orderkey")
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    li = t(spark, d, "lineitem")
    li = li.join(o, li.l_orderkey == o.o_orderkey, "left_semi").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
    return li.where("dst is not null and src <> dst").distinct()


def _year(spark: SparkSession, d: str, flag: str) -> DataFrame:
    return t(spark, d, "lineitem").where(F.col("l_returnflag") == flag).select(F.col("l_partkey").alias("src"), F.col("l_suppkey").alias("dst"))


def union(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").union(_year(spark, d, "R")).distinct()


def union_all(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").union(_year(spark, d, "R"))


def intersect(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").intersect(_year(spark, d, "R"))


def intersect_all(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").intersectAll(_year(spark, d, "R"))


def except_distinct(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").subtract(_year(spark, d, "R"))


def except_all(spark: SparkSession, d: str) -> DataFrame:
    return _year(spark, d, "A").exceptAll(_year(spark, d, "R"))


def distinct(spark: SparkSession, d: str) -> DataFrame:
    return part_chain(spark, d).select("src").distinct()


def dedupe(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.min("o_orderkey").alias("o_orderkey"))


def _one_letter_capitals() -> dict[str, str]:
    """Capitals of one letter for letters whose full capital has several, such as ß; some have none but themselves."""
    several = (c for c in map(chr, range(0x10000)) if len(c.upper()) > 1)
    return {c: "\u1e9e" if c == "\u00df" else c.title() if len(c.title()) == 1 else c for c in several}


def upper_head(text: Column, n: int) -> Column:
    """The first ``n`` letters, each as its one-letter capital, so that no letter takes the place of two."""
    capitals = F.create_map(*(F.lit(x) for pair in _one_letter_capitals().items() for x in pair))

    def capital(i: Column) -> Column:
        c = F.substring(text, i, F.lit(1))
        return F.coalesce(F.try_element_at(capitals, c), F.upper(c))

    return F.when(text.isNotNull(), F.array_join(F.transform(F.sequence(F.lit(1), F.lit(n)), capital), ""))


def string_funcs(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "benchmark").select(
        "item_id", F.md5("text").alias("h"), F.length("text").cast("long").alias("n"), F.size(F.split("text", " ")).cast("long").alias("words"),
        upper_head(F.col("text"), 5).alias("head"), F.regexp_replace("text", "[aeiou]", "").alias("bare"),
    )


def date_funcs(spark: SparkSession, d: str) -> DataFrame:
    day = F.col("o_orderdate")
    return t(spark, d, "orders").select(
        "o_orderkey", F.year(day).cast("long").alias("y"), F.date_format(F.date_trunc("month", day), "yyyy-MM-dd").alias("month"),
        F.datediff(day, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.add_months(day, 2), "yyyy-MM").alias("later"),
    )


def math_funcs(spark: SparkSession, d: str) -> DataFrame:
    q = F.col("l_quantity")
    return t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.log(q + 1), 6).alias("ln"), F.floor(q / 7).cast("long").alias("f"), F.pmod(F.col("l_partkey"), F.lit(7)).cast("long").alias("m"))


def bit_funcs(spark: SparkSession, d: str) -> DataFrame:
    k = F.col("l_partkey")
    return t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", k.bitwiseAND(255).alias("low"), k.bitwiseXOR(F.col("l_suppkey")).alias("x"), F.shiftright(k, 3).alias("r"))


def array_funcs(spark: SparkSession, d: str) -> DataFrame:
    """Sum, maximum and positive count of thousandths, multiplied as floats; missing elements count for nothing."""
    e = F.expr("transform(embedding, x -> cast(round(cast(x * 1000F as float)) as bigint))")
    found = F.expr("filter(e, x -> x is not null)")
    return t(spark, d, "embeddings").select("vec_id", e.alias("e")).withColumn("e", found).select(
        "vec_id", F.expr("if(size(e) > 0, aggregate(e, 0L, (s, x) -> s + x), null)").alias("total"), F.expr("array_max(e)").alias("top"),
        F.expr("if(e is null, null, cast(size(filter(e, x -> x > 0)) as bigint))").alias("positive"),
    )


def map_funcs(spark: SparkSession, d: str) -> DataFrame:
    """Orders by status as a map, read back as key and value."""
    n = t(spark, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"))
    maps = n.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return maps.select("o_custkey", F.explode("m").alias("status", "n"))


def json_funcs(spark: SparkSession, d: str) -> DataFrame:
    ev = t(spark, d, "events")
    return ev.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2"))


def explode_links(spark: SparkSession, d: str) -> DataFrame:
    links = F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")
    return t(spark, d, "pages").select("page_id", F.posexplode(links).alias("pos", "path")).select("page_id", F.col("pos").cast("long").alias("pos"), "path")


def recursive_path(spark: SparkSession, d: str) -> DataFrame:
    """Reached turns of each conversation from its first, by a recursive query."""
    from tilegraph.sources.derive import conv_chain

    conv_chain(spark, d).createOrReplaceTempView("rp_edges")
    return spark.sql(
        "with recursive walk(root, id, depth) as (select src, src, 0 from rp_edges where src not in (select dst from rp_edges) "
        "union all select w.root, e.dst, w.depth + 1 from walk w join rp_edges e on e.src = w.id) select root, count(*) as reached, max(depth) as depth from walk group by root"
    )


def sources_csv_json_orc(spark: SparkSession, d: str) -> DataFrame:
    """Region and nation keys written in three formats, read back and compared."""
    import uuid

    from tilegraph.graph import checkpointed
    from tilegraph.sources.edgelist import read_edges, write_edges

    n = t(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("src"), F.col("n_regionkey").cast("long").alias("dst"))
    checkpointed(n.limit(1))  # names the shared folder
    root = f"{spark.sparkContext.getCheckpointDir()}/formats-{uuid.uuid4().hex}"
    out = None
    for fmt in ("csv", "json", "orc", "parquet"):
        write_edges(n, f"{root}/{fmt}", fmt)
        back = read_edges(spark, f"{root}/{fmt}", fmt).groupBy().agg(F.count("*").alias("n"), F.sum("src").alias("s"), F.sum("dst").alias("t")).withColumn("fmt", F.lit(fmt))
        out = back if out is None else out.union(back)
    return out


def plain_udf(spark: SparkSession, d: str) -> DataFrame:
    """The curve index of the part chain's blocks as a SQL function, beside an Arrow UDF of the same."""
    from pyspark.sql.functions import arrow_udf

    from tilegraph.catalog_queries import chain_blocks

    from tilegraph.functions.curve import AFTER, DIGIT, start_state
    from tilegraph.functions.register import register

    register(spark)
    blocks, order = chain_blocks(spark, d)
    digit, after, start = np.array(DIGIT), np.array(AFTER), int(start_state(order))

    @arrow_udf("long")
    def curve(bi: pa.Array, bj: pa.Array) -> pa.Array:
        i, j = bi.to_numpy(zero_copy_only=False), bj.to_numpy(zero_copy_only=False)
        s, x = np.full(len(i), start), np.zeros(len(i), np.int64)
        for level in range(order - 1, -1, -1):
            at = 4 * s + 2 * (i >> level & 1) + (j >> level & 1)
            x, s = x + (digit[at] << 2 * level), after[at]
        return pa.array(x, pa.int64())

    met = blocks.select("bi", "bj", F.expr(f"hilbert_index(bi, bj, {order})").alias("d"))
    return met.select("bi", "bj", "d", (F.col("d") == curve("bi", "bj")).alias("same"))
