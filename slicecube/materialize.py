"""Views and ordered-key indexes as Parquet tables, their states, and their refresh."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import CubeSpec
from .sizing import parent_of

#: Mergeable states of a measure.
STATES = ("m_sum", "m_count", "m_min", "m_max")


def states(measure: str = "measure") -> list[Column]:
    """Sum, count, minimum and maximum of raw rows."""
    c = F.col(measure)
    return [F.sum(c).alias("m_sum"), F.count(c).alias("m_count"), F.min(c).alias("m_min"), F.max(c).alias("m_max")]


def merged() -> list[Column]:
    """The same of rows that hold states."""
    return [F.sum("m_sum").alias("m_sum"), F.sum("m_count").alias("m_count"), F.min("m_min").alias("m_min"), F.max("m_max").alias("m_max")]


def mean() -> Column:
    return (F.col("m_sum") / F.col("m_count")).alias("m_avg")


def view(src: DataFrame, spec: CubeSpec, mask: int, from_states: bool = False) -> DataFrame:
    """One row for each combination of the view's attributes; "none" has one row."""
    keys = spec.attrs(mask)
    return src.groupBy(*keys).agg(*(merged() if from_states else states(spec.measure)))


def cube(src: DataFrame, spec: CubeSpec) -> DataFrame:
    """Every view in one frame with its view_mask; aggregated-away attributes are null, as may be attributes themselves:
    view_mask tells them apart. For few dimensions: every row is expanded once for each view."""
    mask = sum((F.when(F.expr(f"(shiftright(_gid, {spec.n - 1 - i}) & 1) = 0"), F.lit(1 << i)).otherwise(F.lit(0)) for i in range(spec.n)), F.lit(0)).cast("int")
    return src.cube(*spec.columns).agg(F.grouping_id().alias("_gid"), *states(spec.measure)).withColumn("view_mask", mask).drop("_gid")


def write(df: DataFrame, path: str, mode: str = "overwrite", partition_by: list[str] | None = None) -> None:
    w = df.write.mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, name: str, n: int, columns: list[str]) -> None:
    """Bucketed and sorted table: joins and groupings on these columns need no shuffle."""
    df.write.mode("overwrite").bucketBy(n, *columns).sortBy(*columns).saveAsTable(name)


def write_index(df: DataFrame, spec: CubeSpec, key_order: list[int], path: str, files: int | None = None) -> None:
    """A covering copy in key order: range-partitioned by the whole key, so a hot first value is split by the next, and
    sorted within files. Row-group statistics then do what inner nodes of a tree do."""
    keys = [spec.columns[i] for i in key_order]
    placed = df.repartitionByRange(files, *keys) if files else df.repartitionByRange(*keys)
    placed.sortWithinPartitions(*keys).write.mode("overwrite").option("parquet.block.size", 16 << 20).parquet(path)


class Catalog:
    """Where each built structure lies: struct_key -> path, view mask, key order, rows."""

    def __init__(self, spec: CubeSpec, root: str):
        self.spec, self.root, self.items = spec, root.rstrip("/"), {}

    def key(self, mask: int, key_order: tuple[int, ...] = ()) -> str:
        label = self.spec.label(mask)
        return f"I:{label}:{self.spec.joined(list(key_order))}" if key_order else f"V:{label}"

    def put(self, mask: int, key_order: tuple[int, ...], rows: int) -> str:
        key = self.key(mask, key_order)
        path = f"{self.root}/{uuid.uuid4().hex}"
        self.items[key] = {"path": path, "mask": mask, "key_order": tuple(key_order), "rows": rows}
        return path

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [(k, x["path"], x["mask"], list(x["key_order"]), x["rows"]) for k, x in sorted(self.items.items())]
        return spark.createDataFrame(rows, "struct_key string, path string, view_mask int, key_order array<int>, rows long")


def build(src: DataFrame, spec: CubeSpec, structures: list[tuple[int, tuple[int, ...]]], root: str) -> Catalog:
    """Views (mask, ()) and indexes (mask, key order): the largest view from the raw rows, every other from its smallest
    built parent (or the raw rows where none holds it), indexes from their view."""
    spark, catalog, rows = src.sparkSession, Catalog(spec, root), {}
    for mask in sorted({m for m, _ in structures}, key=lambda m: (-m.bit_count(), m)):
        parent = parent_of(mask, rows)
        made = view(src, spec, mask) if parent is None else view(spark.read.parquet(catalog.items[catalog.key(parent)]["path"]), spec, mask, True)
        path = catalog.put(mask, (), 0)
        write(made, path)
        rows[mask] = spark.read.parquet(path).count()
        catalog.items[catalog.key(mask)]["rows"] = rows[mask]
    for mask, order in structures:
        if order:
            write_index(spark.read.parquet(catalog.items[catalog.key(mask)]["path"]), spec, list(order), catalog.put(mask, order, rows[mask]))
    return catalog


def merge_delta(old: DataFrame, delta: DataFrame, spec: CubeSpec, mask: int) -> DataFrame:
    """A view after new raw rows: the delta's states are merged in; the raw data isn't read again."""
    return view(old.unionByName(view(delta, spec, mask)), spec, mask, True)


def unite(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
