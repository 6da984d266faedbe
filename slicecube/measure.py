"""Measures of selections and of answered queries."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def ratios(summary: DataFrame, optimum: DataFrame) -> DataFrame:
    """run, benefit and its share of the optimum's benefit (run, best) at the space used."""
    return summary.join(optimum.select("run", F.col("benefit").alias("best")), "run").withColumn("ratio", F.when(F.col("best") > 0, F.col("benefit") / F.col("best")).otherwise(1.0))


def improvement(summary: DataFrame, base: str, other: str) -> DataFrame:
    """Percent by which other's average cost is below base's."""
    tau = lambda run: F.max(F.when(F.col("run") == run, F.col("tau")))
    return summary.agg(((tau(base) - tau(other)) / tau(base) * 100).alias("percent"))


def index_share(summary: DataFrame) -> DataFrame:
    """Share of the used space that indexes take."""
    return summary.select("run", F.when(F.col("used_space") > 0, F.col("index_space") / F.col("used_space")).otherwise(0.0).alias("index_share"))


def scan_metrics(df: DataFrame) -> dict:
    """Seconds, output rows and input files of a query, run once."""
    began = time.perf_counter()
    rows = df.count()
    return {"seconds": time.perf_counter() - began, "rows": rows, "files": len(df.inputFiles())}
