"""The query-view graph: built from a cube's sizes, or given as tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cost, lattice
from .model import CubeSpec, QueryViewGraph


def edges_of(queries: DataFrame, structures: DataFrame, sizes: DataFrame) -> DataFrame:
    """struct_key, view_mask, query_id, used_mask, cost: one edge for each structure of each view that holds the query."""
    # masks and sizes: 2**n rows, whatever the data
    pairs = lattice.computable(queries, sizes).join(queries.select("query_id", "select_mask"), "query_id")
    used = pairs.join(structures.select("view_mask", "struct_key", "prefix_masks", F.col("space").alias("view_rows")), "view_mask").withColumn("used_mask", cost.used_prefix())
    prefix = F.broadcast(sizes.select(F.col("view_mask").alias("used_mask"), F.col("rows").alias("prefix_rows")))
    return used.join(prefix, "used_mask").select("struct_key", "view_mask", "query_id", "used_mask", cost.slice_cost().cast("bigint").alias("cost"))


def build(spark: SparkSession, spec: CubeSpec, sizes: DataFrame, raw_rows: int, kind: str = "fat", queries: str = "all", freq: str = "uniform", theta: float = 1.0, factor: float = 1.0) -> QueryViewGraph:
    """Graph of a cube whose view sizes are (view_mask, rows)."""
    views = lattice.views(spark, spec)
    structures = lattice.structures(views, lattice.indexes(views, spec, kind), sizes, spec)
    asked = cost.with_frequency(cost.with_default(lattice.slice_queries(spark, spec, queries), raw_rows, factor), freq, theta)
    return QueryViewGraph(structures, asked, edges_of(asked, structures, sizes))


def from_tables(structures: DataFrame, queries: DataFrame, edges: DataFrame) -> QueryViewGraph:
    """A given graph, checked: unique keys, every edge between known nodes, an index only where its view is."""
    twice = structures.groupBy("struct_key").count().where("count > 1")
    lost = edges.join(structures, "struct_key", "left_anti").select("struct_key").union(edges.join(queries, "query_id", "left_anti").select("struct_key"))
    bare = structures.where("not is_view").join(structures.where("is_view").select("view_mask"), "view_mask", "left_anti")
    for what, bad in (("repeated structures", twice), ("edges to nothing", lost), ("indexes without a view", bare)):
        if not bad.isEmpty():
            raise ValueError(f"{what}: {[r.struct_key for r in bad.limit(5).collect()]}")
    queries = queries if "freq" in queries.columns else queries.withColumn("freq", F.lit(1).cast("bigint"))
    return QueryViewGraph(structures, queries, edges)


def prune_dominated(g: QueryViewGraph) -> QueryViewGraph:
    """Drop an index if another on its view takes no more space and never costs more (of equal ones the first key stays)."""
    e = g.edges.join(g.structures.where("not is_view").select("struct_key", "space"), "struct_key").select("view_mask", "query_id", "struct_key", "cost", "space")
    a, b = e.alias("a"), e.alias("b")
    pairs = a.join(b, (F.col("a.view_mask") == F.col("b.view_mask")) & (F.col("a.query_id") == F.col("b.query_id")) & (F.col("a.struct_key") != F.col("b.struct_key")))
    judged = pairs.groupBy(F.col("a.struct_key").alias("struct_key"), F.col("b.struct_key").alias("by")).agg(
        F.max((F.col("b.cost") > F.col("a.cost")).cast("int")).alias("worse"), F.max((F.col("b.cost") < F.col("a.cost")).cast("int")).alias("better"), F.max((F.col("b.space") > F.col("a.space")).cast("int")).alias("larger"),
    )
    out = judged.where("worse = 0 and larger = 0 and (better = 1 or by < struct_key)").select("struct_key").distinct()
    return QueryViewGraph(g.structures.join(out, "struct_key", "left_anti"), g.queries, g.edges.join(out, "struct_key", "left_anti"))
