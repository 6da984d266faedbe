"""Keeping views fresh from streams."""

from __future__ import annotations

import contextlib
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..materialize import merge_delta, view
from ..model import CubeSpec


def tumbling(events: DataFrame, at: str, width: str, keys: list[str], measure: str, late: str) -> DataFrame:
    """Cells of a time window; rows later than the watermark are dropped."""
    got = events.withWatermark(at, late).groupBy(F.window(at, width), *keys).agg(F.count(F.lit(1)).alias("n"), F.sum(measure).alias("sum"))
    return got.select(F.col("window.start").alias("start"), *keys, "n", "sum")


def sliding(events: DataFrame, at: str, width: str, step: str, keys: list[str], measure: str, late: str) -> DataFrame:
    got = events.withWatermark(at, late).groupBy(F.window(at, width, step), *keys).agg(F.count(F.lit(1)).alias("n"), F.sum(measure).alias("sum"))
    return got.select(F.col("window.start").alias("start"), *keys, "n", "sum")


def session(events: DataFrame, at: str, gap: str, keys: list[str], late: str) -> DataFrame:
    got = events.withWatermark(at, late).groupBy(F.session_window(at, gap), *keys).agg(F.count(F.lit(1)).alias("n"))
    return got.select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), *keys, "n")


def dedup(events: DataFrame, at: str, key: str, late: str) -> DataFrame:
    """Rows of files that come twice count once while they are within the watermark."""
    return events.withWatermark(at, late).dropDuplicatesWithinWatermark([key])


def enrich(events: DataFrame, dim: DataFrame, on: str) -> DataFrame:
    """Stream-static join; the dimension is read anew for each batch."""
    return events.join(dim, on, "left")


def pairs(a: DataFrame, b: DataFrame, key: str, at_a: str, at_b: str, within: str, late: str) -> DataFrame:
    """Rows of b at most `within` after a row of a with the same key; both states are bounded by the watermarks."""
    x, y = a.withWatermark(at_a, late).alias("a"), b.withWatermark(at_b, late).alias("b")
    return x.join(y, F.expr(f"a.{key} = b.{key} and b.{at_b} >= a.{at_a} and b.{at_b} <= a.{at_a} + interval {within}"))


def running_cells(events: DataFrame, key: str, measure: str) -> DataFrame:
    """Running count and sum of each key, kept as arbitrary state."""

    def step(k, batches, state):
        n, total = state.get if state.exists else (0, 0.0)
        for pdf in batches:
            n, total = n + len(pdf), total + float(pdf[measure].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [k[0]], "n": [n], "sum": [total]})

    kind = dict(events.dtypes)[key]
    return events.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n long, sum double", "n long, sum double", "update", "NoTimeout")


def merge_views(spec: CubeSpec, mask: int, root: str):
    """A foreachBatch function that merges each batch into a stored view. Versions are folders named by batch id and the
    newest finished one is read, so a batch that is run again gives the same view."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        before = current(spark, root, batch_id)
        made = view(batch, spec, mask) if before is None else merge_delta(before, batch, spec, mask)
        made.write.mode("overwrite").parquet(f"{root}/batch={batch_id:012d}")

    return merge


def current(spark, root: str, before: int | None = None) -> DataFrame | None:
    """The newest finished version, older than a batch if one is given. Folders are listed by Spark's own file system."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(root)
    fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(path):
        return None
    done = [int(x.getPath().getName().split("=")[1]) for x in fs.listStatus(path) if "=" in x.getPath().getName() and fs.exists(jvm.org.apache.hadoop.fs.Path(x.getPath(), "_SUCCESS"))]
    done = [n for n in done if before is None or n < before]
    return spark.read.parquet(f"{root}/batch={max(done):012d}") if done else None


def start(df: DataFrame, sink: str, state: str, mode: str = "append", path: str | None = None, each=None):
    """The stream's query over what is there now. Sinks: "memory" (named by path), "parquet" (a folder; append only) and
    "foreachBatch" (each: a function of batch and id). state: the folder of its progress, shared by all executors."""
    if sink == "parquet" and mode != "append":
        raise ValueError("files are only appended to; take foreachBatch for updated rows")
    w = df.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True)
    if sink == "foreachBatch":
        return w.foreachBatch(each).start()
    if sink == "memory":
        return w.format("memory").queryName(path).start()
    return w.format(sink).option("path", path).start()


@contextlib.contextmanager
def state_on_disk(spark: SparkSession):
    """Queries started inside keep their state in RocksDB: a key for each event or session stays out of the heap."""
    name, ours = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(name)
    spark.conf.set(name, ours)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def run_stored(df: DataFrame, root: str, mode: str = "append") -> DataFrame:
    """All that is there, through files in a folder that all executors share: results of any size, none of them on the
    driver. In complete mode each batch is a version of its own, and the newest is read."""
    spark = df.sparkSession
    with state_on_disk(spark):
        if mode == "append":
            q = start(df, "parquet", f"{root}/state", path=f"{root}/rows")
        else:
            keep = lambda batch, n: batch.write.mode("overwrite").parquet(f"{root}/rows/batch={n:012d}")
            q = start(df, "foreachBatch", f"{root}/state", mode, each=keep)
    q.awaitTermination()
    got = spark.read.schema(df.schema).parquet(f"{root}/rows") if mode == "append" else current(spark, f"{root}/rows")
    return spark.createDataFrame([], df.schema) if got is None else got


def run_once(df: DataFrame, mode: str = "append") -> DataFrame:
    """All that is there, through the memory sink; for tests and small results."""
    name = f"s{uuid.uuid4().hex}"
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
