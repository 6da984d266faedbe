"""Base relations of the cubes on the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import CubeSpec
from . import table

PSC = CubeSpec((("p", "l_partkey"), ("s", "l_suppkey"), ("c", "o_custkey")))
COARSE = CubeSpec((("brand", "p_brand"), ("type", "p_type"), ("seg", "c_mktsegment"), ("nation", "s_nationkey"), ("prio", "o_orderpriority"), ("year", "ship_year")))
FLAGS = CubeSpec((("f", "l_returnflag"), ("l", "l_linestatus"), ("o", "o_orderstatus"), ("n", "l_linenumber")))
DOCS = CubeSpec((("lang", "lang"), ("src", "source"), ("band", "band"), ("q", "quality")))
EVENTS = CubeSpec((("t", "event_type"), ("u", "user_id"), ("d", "day"), ("k", "k")))
CHAT = CubeSpec((("r", "role"), ("t", "turn")))
PAGES = CubeSpec((("lang", "page_lang"), ("host", "host")))
VECTORS = CubeSpec((("label", "label"),))
BENCH = CubeSpec((("band", "band"), ("first", "first_letter")))


def revenue() -> Column:
    """Exact: a product of decimals, so that sums are the same in any order and engine."""
    return F.col("l_extendedprice").cast("decimal(12,2)") * (F.lit(1).cast("decimal(4,2)") - F.col("l_discount").cast("decimal(4,2)"))


def sales_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part, supplier, customer and revenue of every line. The join key is the order; only needed columns are read."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", revenue().alias("measure"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey).select("l_partkey", "l_suppkey", "o_custkey", "measure")


def sales_coarse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six coarse dimensions; dimension tables join by plain equality, so the planner broadcasts those under its threshold."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.year("l_shipdate").alias("ship_year"), revenue().alias("measure"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    parts, suppliers = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type"), table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    got = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    got = got.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
    return got.select(*COARSE.columns, "measure")


def sales_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_returnflag", "l_linestatus", "l_linenumber", revenue().alias("measure"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(*FLAGS.columns, "measure")


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language, source, length band and quality; the last is null for documents without a label."""
    d = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.expr("cast(least(n_chars div 1000, 9) as int)").alias("band"), "n_chars")
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    return d.join(labels, "doc_id", "left").select(*DOCS.columns, F.col("n_chars").alias("measure"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select("event_type", "user_id", F.to_date("ts").alias("day"), F.get_json_object("props", "$.k").cast("int").alias("k"), F.col("value").cast("decimal(18,2)").alias("measure"))


def chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "conversations").select("role", "turn", F.length("text").cast("long").alias("measure"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    host = F.regexp_extract(F.col("url"), r"^[a-z]+://([^/]+)", 1)
    return p.select(F.regexp_extract("html", r'<html[^>]*lang="([a-z]+)"', 1).alias("page_lang"), F.substring_index(host, ".", -2).alias("host"), F.lit(1).cast("long").alias("measure"))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select("label", F.lit(1).cast("long").alias("measure"))


def bench(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = table(spark, sf_dir, "benchmark")
    return b.select(F.expr("cast(length(text) div 100 as int)").alias("band"), F.substring("text", 1, 1).alias("first_letter"), F.lit(1).cast("long").alias("measure"))


#: name: (cube, base relation)
CUBES = {
    "sales_psc": (PSC, sales_psc), "sales_coarse": (COARSE, sales_coarse), "sales_flags": (FLAGS, sales_flags), "docs": (DOCS, docs), "events": (EVENTS, events),
    "chat": (CHAT, chat), "pages": (PAGES, pages), "vectors": (VECTORS, vectors), "bench": (BENCH, bench),
}
