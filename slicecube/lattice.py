"""Views, slice queries, indexes and what can be computed from what, as DataFrames of bit masks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import CubeSpec


def subset(a: str | Column, b: str | Column) -> Column:
    """Mask a lies within mask b."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return a.bitwiseAND(b) == a


def views(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """view_mask, n_dims, attrs of every subset of the dimensions."""
    names = F.array(*[F.lit(n) for n in spec.names])
    attrs = F.expr(f"filter(transform(sequence(0, {spec.n - 1}), i -> if(shiftright(view_mask, i) & 1 = 1, i, -1)), i -> i >= 0)")
    got = spark.range(1 << spec.n).select(F.col("id").cast("int").alias("view_mask"))
    return got.select("view_mask", F.bit_count("view_mask").alias("n_dims"), F.transform(attrs, lambda i: F.get(names, i)).alias("attrs"))


def dependence(views_df: DataFrame, covering: bool = False) -> DataFrame:
    """(lower, upper) with lower's attributes within upper's; covering: those one attribute apart."""
    low, up = views_df.select(F.col("view_mask").alias("lower")), views_df.select(F.col("view_mask").alias("upper"))
    pairs = low.join(F.broadcast(up), subset("lower", "upper"))  # 2**n masks
    return pairs.where(F.bit_count("upper") == F.bit_count("lower") + 1) if covering else pairs


def slice_queries(spark: SparkSession, spec: CubeSpec, kind: str = "all") -> DataFrame:
    """query_id, group_mask, select_mask: each dimension absent, grouped by or fixed. kind "subcube": none fixed."""
    digit = lambda i, d: F.when(F.expr(f"(query_id div {3**i}) % 3 = {d}"), F.lit(1 << i)).otherwise(F.lit(0))
    total = lambda d: sum((digit(i, d) for i in range(spec.n)), F.lit(0)).cast("int")
    got = spark.range(3**spec.n).withColumnRenamed("id", "query_id").select("query_id", total(1).alias("group_mask"), total(2).alias("select_mask"))
    return got.where("select_mask = 0") if kind == "subcube" else got


def queries_of_view(queries: DataFrame, views_df: DataFrame) -> DataFrame:
    """The queries whose smallest view is each view."""
    return views_df.select("view_mask").join(queries, F.col("view_mask") == F.col("group_mask").bitwiseOR(F.col("select_mask")))


def computable(queries: DataFrame, views_df: DataFrame) -> DataFrame:
    """(query_id, view_mask) where the view holds every attribute of the query."""
    need = F.col("group_mask").bitwiseOR(F.col("select_mask"))
    return queries.join(F.broadcast(views_df.select("view_mask")), subset(need, F.col("view_mask"))).select("query_id", "view_mask")


def monotone_violations(pairs: DataFrame, order: DataFrame) -> DataFrame:
    """Queries computable from a lower view but not from one above it; empty if the order is sound."""
    raised = pairs.join(order, pairs.view_mask == order.lower).select("query_id", F.col("upper").alias("view_mask")).distinct()
    return raised.join(pairs, ["query_id", "view_mask"], "left_anti")


def indexes(views_df: DataFrame, spec: CubeSpec, kind: str = "fat") -> DataFrame:
    """view_mask, key_order (bits in key order), prefix_masks. kind "fat": all attributes in every order; "all": every
    sequence of some attributes. Sequences grow by one attribute a level, so a level is one narrow job."""
    level = views_df.where("view_mask > 0").select("view_mask", F.expr("cast(array() as array<int>)").alias("key_order"), F.expr("cast(array() as array<int>)").alias("prefix_masks"))
    found: DataFrame | None = None
    bits = F.expr(f"filter(sequence(0, {spec.n - 1}), i -> shiftright(view_mask, i) & 1 = 1)")
    last = F.expr("if(size(prefix_masks) = 0, 0, element_at(prefix_masks, -1))")
    for _ in range(spec.n):
        level = level.select("view_mask", "key_order", "prefix_masks", F.explode(F.array_except(bits, F.col("key_order"))).alias("bit"))
        level = level.select("view_mask", F.array_append("key_order", F.col("bit")).alias("key_order"), F.array_append("prefix_masks", last.bitwiseOR(F.expr("shiftleft(1, bit)"))).alias("prefix_masks"))
        found = level if found is None else found.union(level)
    return found.where(F.size("key_order") == F.bit_count("view_mask")) if kind == "fat" else found


def prune_prefixes(indexes_df: DataFrame) -> DataFrame:
    """Indexes whose key is no proper prefix of another key on the same view."""
    longer = indexes_df.select(F.col("view_mask").alias("w"), F.col("key_order").alias("k"))
    prefix = (F.col("view_mask") == F.col("w")) & (F.size("k") > F.size("key_order")) & (F.slice("k", F.lit(1), F.size("key_order")) == F.col("key_order"))
    return indexes_df.join(longer, prefix, "left_anti")


def problem_size(spark: SparkSession, most: int) -> DataFrame:
    """For n = 1..most the exact numbers of views, queries and indexes, and the usual approximations beside them."""
    choose = "(factorial(n) div (factorial(m) * factorial(n - m)))"
    m = spark.range(1, most + 1).select(F.col("id").cast("int").alias("n")).select("n", F.explode(F.expr("sequence(0, n)")).alias("m"))
    of_view = "aggregate(sequence(0, m), 0L, (a, r) -> a + if(r = 0, 0L, factorial(m) div factorial(m - r)))"
    got = m.groupBy("n").agg(
        F.expr(f"cast(sum({choose}) as bigint)").alias("n_views"),
        F.expr(f"cast(sum({choose} * cast(pow(2, m) as bigint)) as bigint)").alias("n_queries"),
        F.expr(f"cast(sum(if(m = 0, 0, {choose} * factorial(m))) as bigint)").alias("n_fat"),
        F.expr(f"cast(sum({choose} * {of_view}) as bigint)").alias("n_all"),
    )
    return got.withColumns({"approx_fat": F.expr("cast(2 * factorial(n) as bigint)"), "approx_all": F.expr("cast(3 * factorial(n) as bigint)")})


def structures(views_df: DataFrame, indexes_df: DataFrame, sizes: DataFrame, spec: CubeSpec) -> DataFrame:
    """struct_key, view_mask, is_view, key_order, prefix_masks, space: an index takes as many rows as its view."""
    names = F.array(*[F.lit(n) for n in spec.names])
    sep = "" if all(len(n) == 1 for n in spec.names) else "."
    bits = F.expr(f"filter(sequence(0, {spec.n - 1}), i -> shiftright(view_mask, i) & 1 = 1)")
    named = lambda col: F.array_join(F.transform(col, lambda i: F.get(names, i)), sep)
    label = F.when(F.col("view_mask") == 0, "none").otherwise(named(bits))
    empty = F.expr("cast(array() as array<int>)")
    views_part = views_df.select(F.concat(F.lit("V:"), label).alias("struct_key"), "view_mask", F.lit(True).alias("is_view"), empty.alias("key_order"), empty.alias("prefix_masks"))
    index_part = indexes_df.select(F.concat(F.lit("I:"), label, F.lit(":"), named(F.col("key_order"))).alias("struct_key"), "view_mask", F.lit(False).alias("is_view"), "key_order", "prefix_masks")
    return views_part.union(index_part).join(F.broadcast(sizes.select("view_mask", F.col("rows").alias("space"))), "view_mask")


def partition_extremes(sizes: DataFrame) -> DataFrame:
    """Tables and rows if each view is a table, if each cell is one, and if one table holds everything."""
    return sizes.agg(F.count(F.lit(1)).alias("tables_by_view"), F.sum("rows").alias("tables_by_cell"), F.lit(1).cast("bigint").alias("tables_whole"), F.sum("rows").alias("total_rows"))
