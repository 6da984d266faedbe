"""Sizes of views: exact, by formula, from a sample with distinct-value estimators, and from sketches."""

from __future__ import annotations

import math
from decimal import Decimal, localcontext

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .lattice import views
from .model import CubeSpec


def parent_of(mask: int, rows: dict[int, int]) -> int | None:
    """Smallest view sized so far that holds all of mask's attributes."""
    above = [(n, m) for m, n in rows.items() if m & mask == mask and m != mask]
    return min(above)[1] if above else None


def exact(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """view_mask, rows. One pass: every view's distinct rows through grouping sets, counted by grouping id.

    Good for few dimensions; `exact_by_rollup` never multiplies the raw rows."""
    top = df.groupBy(*spec.columns).agg(F.count(F.lit(1)).alias("_n"))
    gid = F.grouping_id().alias("_gid")
    cells = top.cube(*spec.columns).agg(gid)
    # grouping_id has the first column in its highest bit and 1 for columns that are aggregated away
    mask = sum((F.when(F.expr(f"(shiftright(_gid, {spec.n - 1 - i}) & 1) = 0"), F.lit(1 << i)).otherwise(F.lit(0)) for i in range(spec.n)), F.lit(0)).cast("int")
    return cells.select(mask.alias("view_mask")).groupBy("view_mask").agg(F.count(F.lit(1)).alias("rows"))


def exact_by_rollup(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The same sizes: the top view once from the raw rows, every other view from its smallest sized parent. Top is
    persisted; the 2**n sizes are collected on the way because they choose the parents."""
    spark = df.sparkSession
    tables = {(1 << spec.n) - 1: df.select(*spec.columns).distinct().persist()}
    rows = {(1 << spec.n) - 1: tables[(1 << spec.n) - 1].count()}
    for mask in sorted(range((1 << spec.n) - 1), key=lambda m: -m.bit_count()):
        parent = parent_of(mask, rows)
        table = tables[parent].select(*spec.attrs(mask)).distinct() if mask else tables[parent].limit(1)
        tables[mask] = table.persist()
        rows[mask] = tables[mask].count()
    for t in tables.values():
        t.unpersist()
    return spark.createDataFrame(sorted(rows.items()), "view_mask int, rows long")


def cardinalities(df: DataFrame, spec: CubeSpec) -> list[int]:
    got = df.agg(*[(F.count_distinct(c) + F.max(F.col(c).isNull().cast("int"))).alias(f"_{i}") for i, c in enumerate(spec.columns)]).first()
    return [int(x) for x in got]


def occupied(cells: Column, rows: Column, model: str = "occupancy") -> Column:
    """Expected non-empty ones of `cells` cells after `rows` independent draws; "min": the smaller of the two."""
    if model == "min":
        return F.least(cells, rows)
    return F.when(cells <= 1, F.least(cells, rows)).otherwise(-cells * F.expm1(rows * F.log1p(-1 / cells)))


def closed_form(cards: list[int], n_rows: int) -> float:
    """Expected non-empty cells after n_rows draws, c (1 - (1 - 1/c)^n) in decimals: doubles lose 1/c beside 1 from about
    10**16 cells on. Digits grow with the cells and the rows."""
    cells = Decimal(math.prod(cards))
    if cells <= 1:
        return float(min(cells, n_rows))
    with localcontext() as context:
        context.prec = 40 + 2 * len(str(cells)) + len(str(n_rows))
        return float(cells * (1 - (1 - 1 / cells) ** n_rows))


def analytic(spark: SparkSession, spec: CubeSpec, cards: list[int], n_rows: int, model: str = "occupancy") -> DataFrame:
    """view_mask, rows (rounded, 1 at least) under independence of the dimensions."""
    cells = F.lit(1.0)
    for i, card in enumerate(cards):
        cells = cells * F.when(F.expr(f"shiftright(view_mask, {i}) & 1 = 1"), F.lit(float(card))).otherwise(F.lit(1.0))
    return views(spark, spec).select("view_mask", F.greatest(F.round(occupied(cells, F.lit(float(n_rows)), model)), F.lit(1.0)).cast("bigint").alias("rows"))


def estimators(d: Column, f1: Column, f2: Column, rest: Column, skew: Column, n: Column, big: Column) -> dict[str, Column]:
    """Distinct-value estimates from a sample of n of big rows: d values, f1 once, f2 twice, rest = d - f1,
    skew = sum i (i-1) f_i. The hybrid takes the jackknife where the sample looks uniform."""
    q = n / big
    first = d / (1 - (1 - q) * f1 / n)
    gamma = F.greatest(F.lit(0.0), first / (n * n) * skew + first / big - 1)
    second = F.when(q < 1, (d - f1 * (1 - q) * F.log(1 - q) * gamma / q) / (1 - (1 - q) * f1 / n)).otherwise(d)
    guaranteed = F.sqrt(1 / q) * f1 + rest
    uniform = skew <= n * (n - 1) / F.greatest(d, F.lit(1.0)) * 1.5
    raw = {
        "scale_up": d / q, "pairs": F.when(f2 > 0, d + f1 * f1 / (2 * f2)).otherwise(d + f1 * (f1 - 1) / 2), "jackknife1": first,
        "jackknife2": second, "guaranteed": guaranteed, "hybrid": F.when(uniform, first).otherwise(guaranteed),
    }
    return {k: F.when(n >= big, d).otherwise(F.least(F.greatest(v, d), big)) for k, v in raw.items()}


ESTIMATORS = ("scale_up", "pairs", "jackknife1", "jackknife2", "guaranteed", "hybrid")


def sampled_each(df: DataFrame, spec: CubeSpec, one_in: int = 10, salt: int = 0, which=ESTIMATORS, n_rows: int | None = None) -> DataFrame:
    """view_mask, estimator, rows from a row sample by hash: one scan for all estimators; each view's frequencies of
    frequencies in one grouping."""
    base = df.select(*spec.columns).withColumn("_row", F.monotonically_increasing_id())
    big = df.count() if n_rows is None else n_rows
    sample = base.where(F.pmod(F.xxhash64(F.lit(salt), "_row"), F.lit(one_in)) == 0)
    mask = sum((F.when(F.expr(f"(shiftright(_gid, {spec.n - 1 - i}) & 1) = 0"), F.lit(1 << i)).otherwise(F.lit(0)) for i in range(spec.n)), F.lit(0)).cast("int")
    freq = sample.cube(*spec.columns).agg(F.grouping_id().alias("_gid"), F.count(F.lit(1)).alias("i")).select(mask.alias("view_mask"), F.col("i").cast("double").alias("i"))
    stats = freq.groupBy("view_mask").agg(
        F.count(F.lit(1)).cast("double").alias("d"), F.sum((F.col("i") == 1).cast("double")).alias("f1"), F.sum((F.col("i") == 2).cast("double")).alias("f2"),
        F.sum(F.col("i") * (F.col("i") - 1)).alias("skew"), F.sum("i").alias("n"),
    )
    got = estimators(F.col("d"), F.col("f1"), F.col("f2"), F.col("d") - F.col("f1"), F.col("skew"), F.col("n"), F.lit(float(big)))
    each = F.explode(F.array(*[F.struct(F.lit(e).alias("estimator"), F.round(got[e]).cast("bigint").alias("rows")) for e in which]))
    return stats.select("view_mask", each.alias("x")).select("view_mask", "x.estimator", "x.rows")


def sampled(df: DataFrame, spec: CubeSpec, one_in: int = 10, estimator: str = "hybrid", salt: int = 0) -> DataFrame:
    """view_mask, rows by one of the estimators."""
    return sampled_each(df, spec, one_in, salt, (estimator,)).drop("estimator")


def sketched(df: DataFrame, spec: CubeSpec, rsd: float = 0.02) -> DataFrame:
    """view_mask, rows: one scan with a mergeable sketch for each view; no row is multiplied."""
    masks = range(1, 1 << spec.n)
    # a struct is never null, so a null dimension value counts as a value
    got = df.agg(*[F.approx_count_distinct(F.xxhash64(F.lit(m), *[F.coalesce(F.xxhash64(F.col(c)), F.lit(0)) for c in spec.attrs(m)], *[F.col(c).isNull() for c in spec.attrs(m)]), rsd).alias(str(m)) for m in masks])
    stacked = F.explode(F.array(F.struct(F.lit(0).alias("view_mask"), F.lit(1).cast("bigint").alias("rows")), *[F.struct(F.lit(m).alias("view_mask"), F.col(str(m)).alias("rows")) for m in masks]))
    return got.select(stacked.alias("x")).select("x.*")


def from_top(top: DataFrame, spec: CubeSpec, how: str = "sketched", **kw) -> DataFrame:
    """The top view is stored anyway: its size is exact, the others are estimated from it."""
    rest = {"sketched": sketched, "sampled": sampled}[how](top, spec, **kw)
    full = (1 << spec.n) - 1
    exact_top = top.agg(F.lit(full).alias("view_mask"), F.count(F.lit(1)).alias("rows"))
    return rest.where(F.col("view_mask") != full).union(exact_top)


def error_report(estimate: DataFrame, truth: DataFrame) -> DataFrame:
    """view_mask, true_rows, estimated, relative error and ratio error."""
    both = truth.select("view_mask", F.col("rows").alias("true_rows")).join(estimate.withColumnRenamed("rows", "estimated"), "view_mask")
    relative = F.abs(F.col("estimated") - F.col("true_rows")) / F.col("true_rows")
    ratio = F.greatest(F.col("estimated") / F.col("true_rows"), F.col("true_rows") / F.col("estimated"))
    return both.withColumn("relative_error", relative).withColumn("ratio_error", ratio)


