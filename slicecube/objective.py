"""What a selection costs, what it takes, and what structures add to it. A selection is a DataFrame with struct_key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import QueryViewGraph


def usable_edges(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """Edges of selected structures; an index counts only with its view."""
    chosen = g.structures.join(F.broadcast(selection.select("struct_key").distinct()), "struct_key", "left_semi").select("struct_key", "view_mask", "is_view")
    open_views = chosen.where("is_view").select("view_mask")
    ok = chosen.join(open_views, "view_mask", "left_semi").select("struct_key")
    return g.edges.join(F.broadcast(ok), "struct_key", "left_semi")


def assignment(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """query_id, best_cost, struct_key (null: the raw data), freq."""
    best = usable_edges(g, selection).groupBy("query_id").agg(F.min(F.struct("cost", "struct_key")).alias("b"))
    got = g.queries.join(best, "query_id", "left")
    better = F.col("b.cost") < F.col("default_cost")
    return got.select("query_id", F.when(better, F.col("b.cost")).otherwise(F.col("default_cost")).alias("best_cost"), F.when(better, F.col("b.struct_key")).alias("struct_key"), "freq")


def tau(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """One row: tau (weighted sum of the cheapest costs), n_queries, weight."""
    return assignment(g, selection).agg(F.sum(F.col("best_cost") * F.col("freq")).alias("tau"), F.count(F.lit(1)).alias("n_queries"), F.sum("freq").alias("weight"))


def average_cost(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """Average rows processed for a query."""
    return tau(g, selection).select((F.col("tau") / F.col("weight") / 1e6).alias("average_rows"))


def space(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    chosen = g.structures.join(F.broadcast(selection.select("struct_key").distinct()), "struct_key", "left_semi")
    return chosen.agg(F.coalesce(F.sum("space"), F.lit(0)).alias("space"), F.coalesce(F.sum(F.when(~F.col("is_view"), F.col("space"))), F.lit(0)).alias("index_space"))


def benefit(g: QueryViewGraph, add: DataFrame, selection: DataFrame) -> DataFrame:
    """How much tau falls when the structures of add join the selection."""
    both = selection.select("struct_key").union(add.select("struct_key"))
    return tau(g, selection).select(F.col("tau").alias("before")).join(F.broadcast(tau(g, both).select(F.col("tau").alias("after")))).select((F.col("before") - F.col("after")).alias("benefit"))


def single_benefits(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """struct_key, benefit, space, score of every structure that may join alone: views, and indexes of selected views."""
    best = F.broadcast(assignment(g, selection))  # a row for each query
    chosen = selection.select("struct_key").distinct()
    open_views = g.structures.join(F.broadcast(chosen), "struct_key", "left_semi").where("is_view").select("view_mask")
    may = g.structures.where("is_view").union(g.structures.where("not is_view").join(F.broadcast(open_views), "view_mask", "left_semi").select(*g.structures.columns))
    may = may.join(F.broadcast(chosen), "struct_key", "left_anti").select("struct_key", "space")
    gains = g.edges.join(best.select("query_id", "best_cost", "freq"), "query_id").groupBy("struct_key").agg(F.sum(F.greatest(F.lit(0), F.col("best_cost") - F.col("cost")) * F.col("freq")).alias("benefit"))
    got = may.join(gains, "struct_key", "left").withColumn("benefit", F.coalesce("benefit", F.lit(0)))
    return got.withColumn("score", F.col("benefit") / F.col("space"))


def residual_benefit(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """What everything else together would still add, and the space it would take."""
    rest = g.structures.join(F.broadcast(selection.select("struct_key").distinct()), "struct_key", "left_anti")
    return benefit(g, rest, selection).join(F.broadcast(rest.agg(F.sum("space").alias("rest_space"))))


def is_closed(g: QueryViewGraph, selection: DataFrame) -> DataFrame:
    """Selected indexes whose view isn't selected; empty if the selection is sound."""
    chosen = g.structures.join(F.broadcast(selection.select("struct_key").distinct()), "struct_key", "left_semi")
    return chosen.where("not is_view").join(chosen.where("is_view").select("view_mask"), "view_mask", "left_anti").select("struct_key")
