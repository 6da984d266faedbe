"""Proven shares of the optimum."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def r_greedy(r: int) -> float:
    """Share of the optimum at the space used that r-greedy reaches at least, structures of unit size."""
    return 1 - math.exp(-(r - 1) / r)


def r_greedy_finite(r: int, k: int) -> float:
    """The same for an optimum of k structures: larger than the limit."""
    inner = (r - 1) / r * (k / (k - 1)) if k > 1 else 1.0
    return 1 - (1 - inner / k) ** k


def inner() -> float:
    """Share of the optimum at the space used that the inner-level greedy reaches at least."""
    return 1 - math.exp(-0.63)


def view_only() -> float:
    return 0.63


def space_ok(method: str, space: int, used: int, unit: bool, r: int = 1) -> bool:
    """r-greedy with unit sizes overshoots by r - 1 at most; the inner-level greedy at most doubles the space."""
    return used <= space + r - 1 if unit and method != "inner_greedy" else used <= 2 * space


def curve(spark: SparkSession, most: int) -> DataFrame:
    """r, guarantee, gain over r - 1, for r = 1..most."""
    got = spark.range(1, most + 1).select(F.col("id").cast("int").alias("r")).withColumn("guarantee", 1 - F.exp(-(F.col("r") - 1) / F.col("r")))
    return got.withColumn("gain", F.col("guarantee") - F.coalesce(F.lag("guarantee").over(Window.orderBy("r")), F.lit(0.0)))
