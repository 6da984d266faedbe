"""Projections, filters, set operations, sorting and limits."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import CubeSpec


def with_dims(df: DataFrame, dims: dict[str, Column], keep: list[str]) -> DataFrame:
    """Dimension expressions beside kept columns; nothing else is read."""
    return df.select(*[c.alias(n) for n, c in dims.items()], *keep)


def money(col: str | Column) -> Column:
    """Two decimals for each row, so that sums are the same in any order."""
    return (F.col(col) if isinstance(col, str) else col).cast("decimal(18,2)")


def nearest_second(col: str | Column) -> Column:
    """Whole epoch seconds of a time, rounded (a half to the even second), not cut off."""
    micros = F.unix_micros((F.col(col) if isinstance(col, str) else col).cast("timestamp"))
    return F.rint(micros / F.lit(1e6)).cast("bigint")


def band(col: str, edges: list[float]) -> Column:
    """Number of the band that a value falls in: 0 below the first edge."""
    out = F.when(F.col(col) < edges[0], 0)
    for k, edge in enumerate(edges[1:], 1):
        out = out.when(F.col(col) < edge, k)
    return out.otherwise(len(edges))


def state(**parts: Column) -> Column:
    return F.struct(*[c.alias(n) for n, c in parts.items()])


def default(col: str, value) -> Column:
    return F.coalesce(F.col(col), F.lit(value))


def slice_rows(df: DataFrame, constants: dict) -> DataFrame:
    """Rows with these values; plain equality goes to the scan."""
    for c, v in constants.items():
        df = df.where(F.col(c).isNull() if v is None else F.col(c) == F.lit(v))
    return df


def null_safe(a: str, b: str) -> Column:
    return F.col(a).eqNullSafe(F.col(b))


def in_list(df: DataFrame, col: str, values: list) -> DataFrame:
    return df.where(F.col(col).isin(values))


def prefix_range(df: DataFrame, constants: dict, col: str, low, high) -> DataFrame:
    """Equality on a key's first attributes and a range on the next."""
    return slice_rows(df, constants).where(F.col(col).between(low, high))


def pattern(df: DataFrame, col: str, like: str | None = None, regex: str | None = None) -> DataFrame:
    df = df.where(F.col(col).like(like)) if like is not None else df
    return df.where(F.col(col).rlike(regex)) if regex is not None else df


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b)


def intersect(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.intersectAll(b) if every else a.intersect(b)


def minus(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.exceptAll(b) if every else a.subtract(b)


def distinct(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    return df.dropDuplicates(columns) if columns else df.distinct()


def order(df: DataFrame, *columns: Column | str) -> DataFrame:
    return df.orderBy(*columns)


def top_k(df: DataFrame, k: int, *columns: Column | str) -> DataFrame:
    """Each task keeps k rows; only those meet."""
    return df.orderBy(*columns).limit(k)


def within(df: DataFrame, n: int | None, *columns: str) -> DataFrame:
    """Range-partitioned and sorted inside: what an index copy is made of."""
    return (df.repartitionByRange(n, *columns) if n else df.repartitionByRange(*columns)).sortWithinPartitions(*columns)


def hash_sample(df: DataFrame, keys: list[str], one_in: int) -> DataFrame:
    """The same rows every time, whatever the partitions."""
    return df.where(F.pmod(F.xxhash64(*keys), F.lit(one_in)) == 0)


def page(df: DataFrame, skip: int, take: int, *columns: Column | str) -> DataFrame:
    return df.orderBy(*columns).offset(skip).limit(take)


def members(spec: CubeSpec, df: DataFrame, mask: int) -> DataFrame:
    """Different combinations of a view's attributes."""
    return df.select(*spec.attrs(mask)).distinct()


def any_of(*conditions: Column) -> Column:
    """True where one holds; an unknown one counts as not holding."""
    return reduce(lambda a, b: a | b, [F.coalesce(c, F.lit(False)) for c in conditions])


def all_of(*conditions: Column) -> Column:
    return reduce(lambda a, b: a & b, [F.coalesce(c, F.lit(False)) for c in conditions])


def none_of(*conditions: Column) -> Column:
    return ~any_of(*conditions)


def named(**measures: Column) -> Column:
    """A map from a measure's name to its value."""
    return F.map_from_entries(F.array(*[F.struct(F.lit(n).alias("k"), c.alias("v")) for n, c in measures.items()]))


def scaled(measures: str | Column, by: float) -> Column:
    """Each value of a map times a factor."""
    return F.transform_values(measures, lambda _, v: v * F.lit(by))
