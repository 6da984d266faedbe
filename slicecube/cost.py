"""The linear cost model: rows processed for a slice query on a view with or without an ordered-key index."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Costs are whole micro-rows: a sum of them is the same in any order.
MICRO = 1_000_000


def used_prefix(prefix_masks: str = "prefix_masks", select_mask: str = "select_mask") -> Column:
    """Mask of the longest key prefix whose attributes are all fixed. Prefixes are nested: the last that fits is it."""
    return F.expr(f"aggregate({prefix_masks}, 0, (a, p) -> if((p & ~{select_mask}) = 0, p, a))")


def slice_cost(view_rows: str = "view_rows", prefix_rows: str = "prefix_rows") -> Column:
    """Micro-rows: the view's rows over the number of different values of the used prefix (1 where none is used)."""
    return F.expr(f"({view_rows} * {MICRO}) div {prefix_rows}")


def with_default(queries: DataFrame, raw_rows: int, factor: float = 1.0) -> DataFrame:
    """default_cost: micro-rows of answering from the raw data."""
    return queries.withColumn("default_cost", F.lit(int(raw_rows * factor) * MICRO).cast("bigint"))


def with_frequency(queries: DataFrame, kind: str = "uniform", theta: float = 1.0, given: DataFrame | None = None) -> DataFrame:
    """freq as a whole number: 1; given(query_id, freq); or 10**6 / rank**theta by query_id ("zipf")."""
    if kind == "given":
        return queries.drop("freq").join(F.broadcast(given), "query_id", "left").withColumn("freq", F.coalesce("freq", F.lit(0)).cast("bigint"))
    if kind == "zipf":
        return queries.withColumn("freq", F.floor(F.lit(MICRO) / F.pow(F.col("query_id") + 1, F.lit(theta))).cast("bigint"))
    if kind == "selective":  # more fixed dimensions, more often asked
        return queries.withColumn("freq", (F.bit_count("select_mask") + 1).cast("bigint"))
    if kind == "subcube":
        return queries.withColumn("freq", (F.col("select_mask") == 0).cast("bigint"))
    return queries.withColumn("freq", F.lit(1).cast("bigint"))


def measured_average(view: DataFrame, keys: list[str]) -> DataFrame:
    """Rows of a view for one value of its keys: n_groups, total_rows, largest, and the mean weighted by frequency."""
    counts = view.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return counts.agg(
        F.count(F.lit(1)).alias("n_groups"), F.sum("n").alias("total_rows"), F.max("n").alias("largest"),
        F.expr("cast(sum(n * n) as bigint)").alias("sum_of_squares"),
    )
