"""Where rows come from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table of a data folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str, **options) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet with a stated schema: nothing is read twice to infer one."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def rows(spark: SparkSession, schema: str, values: list[tuple]) -> DataFrame:
    return spark.createDataFrame(values, schema)


def numbers(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n)


def named(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def stream(spark: SparkSession, path: str, schema, per_trigger: int = 1, fmt: str = "parquet") -> DataFrame:
    """A folder as a stream of micro-batches of so many files."""
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", per_trigger).load(path)


def rate(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
