"""Joins. Physical strategies are hints; what a join means never depends on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A dimension is broadcast only when so few rows are counted in it.
DIMENSION_ROWS = 1_000_000


def dimension(fact: DataFrame, dim: DataFrame, on: Column | str | list[str], how: str = "inner", most: int = DIMENSION_ROWS) -> DataFrame:
    """Broadcast hash join where the dimension is counted to be small, else whatever the planner takes."""
    return fact.join(F.broadcast(dim) if dim.limit(most + 1).count() <= most else dim, on, how)


def merge(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def shuffle_hash(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def semi(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def anti(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def salted(fact: DataFrame, other: DataFrame, key: str, salts: int) -> DataFrame:
    """Inner join where a key of fact may hold most of its rows: fact's rows of a key are dealt to so many parts, and
    other's rows are repeated once for each part."""
    left = fact.withColumn("_salt", F.pmod(F.xxhash64(*fact.columns), F.lit(salts)).cast("int"))
    right = other.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, [key, "_salt"]).drop("_salt")


def interval(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Points within spans (low <= at <= high, in epoch seconds): a span goes to each bucket of `width` it touches, so the
    join is an equality on bucket and keys with the range as a filter."""
    p = points.withColumn("_bucket", F.floor(F.col(at) / width))
    s = spans.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(s, ["_bucket", *keys]).where(F.col(at).between(F.col(low), F.col(high))).drop("_bucket")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each left row with right's last value at or before its time: one union and one window, no range join."""
    both = left.select(key, at, *[c for c in left.columns if c not in (key, at)], F.lit(None).alias("_v"), F.lit(1).alias("_side")).unionByName(
        right.select(key, at, F.col(value).alias("_v"), F.lit(0).alias("_side")), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_v", "_side")


def combinations(members: DataFrame, group: str, key: str, r: int) -> DataFrame:
    """Sets of r members of a group, each once, as an array; the groups here are as small as a view's indexes."""
    got = members.select(group, F.array(key).alias("keys"), F.col(key).alias("_last"))
    more = members.select(group, F.col(key).alias("_next"))
    for _ in range(r - 1):
        got = got.join(more, group).where("_next > _last").select(group, F.array_append("keys", F.col("_next")).alias("keys"), F.col("_next").alias("_last"))
    return got.drop("_last")


def full(a: DataFrame, b: DataFrame, on, how: str = "full") -> DataFrame:
    """Rows of either side, matched where they can be: a stored view against new cells."""
    return a.join(b, on, how)


def cross(options: DataFrame, others: DataFrame, most: int = 10_000) -> DataFrame:
    """Every pair of two sets of options, for small graphs only: more than `most` counted rows on either side are refused."""
    for side in (options, others):
        if side.limit(most + 1).count() > most:
            raise ValueError(f"a product of sets of options takes at most {most} rows on each side")
    return options.crossJoin(F.broadcast(others))
