"""Answers slice queries from the cheapest structure, or from the raw data."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .materialize import STATES, Catalog, merged, states
from .model import CubeSpec, SliceQuery


def prefix_of(key_order: tuple[int, ...], select_mask: int) -> tuple[int, ...]:
    """Longest prefix of the key whose attributes are all fixed."""
    n = 0
    while n < len(key_order) and select_mask >> key_order[n] & 1:
        n += 1
    return tuple(key_order[:n])


def plan(catalog: Catalog, query: SliceQuery, sizes: dict[int, int], raw_rows: int | None = None) -> dict:
    """struct_key (None: raw data), used prefix and estimated rows of the cheapest way. sizes: rows of the views by mask."""
    best = {"struct_key": None, "prefix": (), "estimate": float("inf") if raw_rows is None else float(raw_rows)}
    for key, x in sorted(catalog.items.items()):
        if query.need & ~x["mask"]:
            continue
        prefix = prefix_of(x["key_order"], query.select_mask)
        estimate = x["rows"] / sizes.get(sum(1 << i for i in prefix), 1)
        if estimate < best["estimate"]:
            best = {"struct_key": key, "prefix": prefix, "estimate": estimate}
    return best


def fixed(df: DataFrame, spec: CubeSpec, query: SliceQuery, bits: tuple[int, ...] | None = None) -> DataFrame:
    """Rows that hold the constants. Plain equality is pushed to the scan; a null constant is asked for as IS NULL."""
    for i, name in enumerate(spec.names):
        if query.select_mask >> i & 1 and (bits is None or i in bits):
            value = query.constants[name]
            df = df.where(F.col(spec.columns[i]).isNull() if value is None else F.col(spec.columns[i]) == F.lit(value))
    return df


def answer(spark: SparkSession, catalog: Catalog, query: SliceQuery, sizes: dict[int, int], raw: DataFrame | None = None, structure: str | None = None) -> DataFrame:
    """The group's columns and the measure's states, from the named or the cheapest structure."""
    spec, keys = catalog.spec, catalog.spec.attrs(query.group_mask)
    chosen = structure or plan(catalog, query, sizes)["struct_key"]
    if chosen is None:
        if raw is None:
            raise ValueError("no structure holds the query, and no raw data are given")
        return from_raw(raw, spec, query)
    x = catalog.items[chosen]
    rows = fixed(spark.read.parquet(x["path"]), spec, query)
    if x["mask"] == query.need:  # with its constants fixed, a row of the view is a row of the answer
        return rows.select(*keys, "m_sum", "m_count", "m_min", "m_max")
    got = rows.groupBy(*keys).agg(*merged())
    return got if keys else got.where("m_count is not null")


def from_raw(raw: DataFrame, spec: CubeSpec, query: SliceQuery) -> DataFrame:
    """The default: scan, filter, group."""
    keys = spec.attrs(query.group_mask)
    got = fixed(raw, spec, query).groupBy(*keys).agg(*states(spec.measure))
    return got if keys else got.where("m_count > 0")


def answer_many(view: DataFrame, spec: CubeSpec, queries: DataFrame, group_mask: int, select_mask: int, aggs: list[Column] | None = None) -> DataFrame:
    """Many constants of one query form at once: queries has the fixed columns and a request id; nulls match nulls. The
    measure's states, or the given aggregates. With nothing fixed each request is answered from all rows."""
    keys, fixed_columns = spec.attrs(group_mask), spec.attrs(select_mask)
    asked = queries.select("request", *[F.col(c).alias(f"_{c}") for c in fixed_columns])
    match = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in fixed_columns]
    return view.join(asked, match or F.lit(True)).groupBy("request", *keys).agg(*(aggs or merged()))


def answer_forms(view: DataFrame, spec: CubeSpec, asked: DataFrame) -> DataFrame:
    """Many query forms with their constants in one pass over rows that hold states. asked: group_mask, select_mask,
    prefix_mask, request and a value for each column (nulls match nulls), so few rows that they are broadcast.

    No form may need an attribute that the view lacks. A row for each form, request and group (attributes that aren't grouped by are null): the states, matched (rows that hold
    all constants; none of a group that holds them has 0) and processed (rows that the prefix leaves)."""
    bit = lambda mask, i: F.expr(f"shiftright({mask}, {i}) & 1 = 1")
    holds = lambda mask: reduce(lambda a, b: a & b, [~bit(mask, i) | F.col(c).eqNullSafe(F.col(f"_{c}")) for i, c in enumerate(spec.columns)])
    forms = asked.select("group_mask", "select_mask", "prefix_mask", "request", *[F.col(c).alias(f"_{c}") for c in spec.columns])
    whole = view.select(*[F.col(c) if c in view.columns else F.lit(None).cast(asked.schema[c].dataType).alias(c) for c in spec.columns], *STATES)
    met = whole.join(F.broadcast(forms), holds("prefix_mask")).withColumn("_all", holds("select_mask"))
    keys = [F.when(bit("group_mask", i), F.col(c)).alias(c) for i, c in enumerate(spec.columns)]
    kept = [F.when(F.col("_all"), F.col(c)).alias(c) for c in STATES]
    met = met.select("group_mask", "select_mask", "request", *keys, *kept, F.col("_all").cast("int").alias("_in"))
    return met.groupBy("group_mask", "select_mask", "request", *spec.columns).agg(*merged(), F.sum("_in").alias("matched"), F.count(F.lit(1)).alias("processed"))


def rows_processed(spark: SparkSession, catalog: Catalog, query: SliceQuery, structure: str) -> int:
    """Rows that the used prefix leaves: what the cost model counts."""
    x = catalog.items[structure]
    return fixed(spark.read.parquet(x["path"]), catalog.spec, query, prefix_of(x["key_order"], query.select_mask)).count()


def explain(catalog: Catalog, query: SliceQuery, sizes: dict[int, int], raw_rows: int) -> str:
    p = plan(catalog, query, sizes, raw_rows)
    prefix = ", ".join(catalog.spec.names[i] for i in p["prefix"]) or "none"
    return f"{p['struct_key'] or 'raw data'}: about {p['estimate']:.0f} rows; key prefix used: {prefix}"
