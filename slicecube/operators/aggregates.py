"""Aggregates and windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def states(df: DataFrame, keys: list[str], measure: str) -> DataFrame:
    """Sum, count, minimum, maximum and sum of squares of a measure: states that merge."""
    c = F.col(measure)
    return df.groupBy(*keys).agg(F.sum(c).alias("sum"), F.count(c).alias("n"), F.min(c).alias("min"), F.max(c).alias("max"), F.sum(c * c).alias("sum2"))


def merge(df: DataFrame, keys: list[str]) -> DataFrame:
    """States of a finer grouping, merged into a coarser one."""
    return df.groupBy(*keys).agg(F.sum("sum").alias("sum"), F.sum("n").alias("n"), F.min("min").alias("min"), F.max("max").alias("max"), F.sum("sum2").alias("sum2"))


def mean() -> Column:
    return F.col("sum") / F.col("n")


def variance() -> Column:
    """Sample variance from states."""
    return F.when(F.col("n") > 1, (F.col("sum2") - F.col("sum") * F.col("sum") / F.col("n")) / (F.col("n") - 1))


def total(df: DataFrame, measure: str) -> DataFrame:
    return df.agg(F.sum(measure).alias("sum"), F.count(F.lit(1)).alias("n"))


def distinct_count(df: DataFrame, columns: list[str]) -> DataFrame:
    """Exact, nulls counted as a value."""
    return df.select(*columns).distinct().agg(F.count(F.lit(1)).alias("n"))


def approx_distinct(df: DataFrame, columns: list[str], rsd: float = 0.05) -> DataFrame:
    return df.agg(F.approx_count_distinct(F.xxhash64(*columns), rsd).alias("n"))


def sketches(df: DataFrame, keys: list[str], columns: list[str]) -> DataFrame:
    """A mergeable distinct-count sketch for each group."""
    return df.groupBy(*keys).agg(F.hll_sketch_agg(F.xxhash64(*columns)).alias("sketch"))


def merged_distinct(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.groupBy(*keys).agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("n"))


def grouping_sets(df: DataFrame, sets: list[list[str]], columns: list[str], measure: str) -> DataFrame:
    """Several groupings in one pass, with their grouping id."""
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *columns).agg(F.grouping_id().cast("long").alias("gid"), F.sum(measure).alias("sum"))


def rollup(df: DataFrame, columns: list[str], measure: str) -> DataFrame:
    """One chain of the lattice: the prefixes of one key order."""
    return df.rollup(*columns).agg(F.grouping_id().cast("long").alias("gid"), F.sum(measure).alias("sum"))


def cube(df: DataFrame, columns: list[str], measure: str) -> DataFrame:
    return df.cube(*columns).agg(F.grouping_id().cast("long").alias("gid"), F.sum(measure).alias("sum"))


def having(df: DataFrame, keys: list[str], at_least: int) -> DataFrame:
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= at_least)


def filtered(df: DataFrame, keys: list[str], measure: str, conditions: dict[str, Column]) -> DataFrame:
    """Sums of a measure side by side, each under its condition."""
    return df.groupBy(*keys).agg(*[F.sum(F.when(c, F.col(measure))).alias(n) for n, c in conditions.items()])


def argmin(df: DataFrame, keys: list[str], value: str, by: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.min_by(value, by).alias(value), F.min(by).alias(by))


def collected(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    """Sorted different values of a group as an array; groups here are as small as a set of structures."""
    return df.groupBy(*keys).agg(F.array_sort(F.collect_set(col)).alias(col))


def percentiles(df: DataFrame, keys: list[str], col: str, at: list[float]) -> DataFrame:
    return df.groupBy(*keys).agg(*[F.percentile(col, F.lit(p)).alias(f"p{int(p * 100)}") for p in at])


def pivot(df: DataFrame, key: str, across: str, values: list, measure: str) -> DataFrame:
    return df.groupBy(key).pivot(across, values).agg(F.sum(measure))


def ranked(df: DataFrame, keys: list[str], by: list[Column]) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*by)
    return df.withColumns({"row_number": F.row_number().over(w), "rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w)})


def top_per_group(df: DataFrame, keys: list[str], by: list[Column], k: int) -> DataFrame:
    """The planner keeps k rows of a group in each task before the shuffle."""
    return df.withColumn("r", F.row_number().over(Window.partitionBy(*keys).orderBy(*by))).where(F.col("r") <= k)


def change(df: DataFrame, keys: list[str], by: str, col: str) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(by)
    return df.withColumns({"before": F.lag(col).over(w), "after": F.lead(col).over(w)})


def running(df: DataFrame, keys: list[str], by: list[str], col: str) -> DataFrame:
    return df.withColumn("running", F.sum(col).over(Window.partitionBy(*keys).orderBy(*by).rowsBetween(Window.unboundedPreceding, 0)))


def sliding(df: DataFrame, keys: list[str], by: list[str], col: str, back: int) -> DataFrame:
    return df.withColumn("moving", F.sum(col).over(Window.partitionBy(*keys).orderBy(*by).rowsBetween(-back, 0)))


def trailing(df: DataFrame, keys: list[str], seconds: str, col: str, width: int) -> DataFrame:
    """Sum over the rows at most `width` seconds before."""
    return df.withColumn("trailing", F.sum(col).over(Window.partitionBy(*keys).orderBy(seconds).rangeBetween(-width, 0)))


def edges(df: DataFrame, keys: list[str], by: list[str], col: str) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.withColumns({"first": F.first(col).over(w), "last": F.last(col).over(w), "second": F.nth_value(col, 2).over(w)})


def shares(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    return df.withColumn("share", F.col(col) / F.sum(col).over(Window.partitionBy(*keys)))


def extremes(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    """Least and greatest string of a group: such states can't be changed in place, so Spark sorts within a task and merges
    runs instead of hashing (SortAggregate), with partial results before the shuffle."""
    return df.groupBy(*keys).agg(F.min(col).alias("least"), F.max(col).alias("greatest"))
