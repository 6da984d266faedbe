"""User-defined surface for what has no built-in: estimators on columns, skew, and table functions for SQL users."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

# types as objects: a string would need a session when this module is imported
_QUERY = T.StructType([T.StructField("query_id", T.LongType()), T.StructField("group_mask", T.IntegerType()), T.StructField("select_mask", T.IntegerType())])
_ORDER = T.StructType([T.StructField("key_order", T.ArrayType(T.IntegerType()))])


@F.pandas_udf(T.DoubleType())
def occupancy(cells: pd.Series, rows: pd.Series) -> pd.Series:
    """Expected non-empty ones of so many cells after so many draws."""
    c, n = cells.to_numpy(dtype=float), rows.to_numpy(dtype=float)
    with np.errstate(divide="ignore", invalid="ignore"):
        got = np.where(c <= 1, np.minimum(c, n), -c * np.expm1(n * np.log1p(-1 / np.maximum(c, 1.0000001))))
    return pd.Series(got)


@F.pandas_udf(T.DoubleType())
def skew(counts: pd.Series) -> float:
    """Squared coefficient of variation of group sizes. Whole groups meet in memory: meant for one row a slice."""
    x = counts.to_numpy(dtype=float)
    return float(np.var(x) / np.mean(x) ** 2) if len(x) and np.mean(x) else 0.0


@F.udtf(returnType=_QUERY)
class SliceQueries:
    """slice_queries(n): every slice query of n dimensions."""

    def eval(self, n: int) -> Iterator[tuple[int, int, int]]:
        for q in range(3**n):
            digits = [q // 3**i % 3 for i in range(n)]
            yield q, sum(1 << i for i, d in enumerate(digits) if d == 1), sum(1 << i for i, d in enumerate(digits) if d == 2)


@F.udtf(returnType=_ORDER)
class KeyOrders:
    """key_orders(mask): every order of a view's attributes."""

    def eval(self, mask: int) -> Iterator[tuple[list[int]]]:
        for order in permutations([i for i in range(mask.bit_length()) if mask >> i & 1]):
            yield (list(order),)


def register(spark: SparkSession) -> None:
    spark.udf.register("occupancy", occupancy)
    spark.udf.register("slice_skew", skew)
    spark.udtf.register("slice_queries", SliceQueries)
    spark.udtf.register("key_orders", KeyOrders)


def grow_view(costs: DataFrame) -> DataFrame:
    """A task for each view: it grows by its best next index per space while that raises the benefit per space of the
    whole set. costs: view_mask, struct_key, is_view, space, query_id, freq, now (the query's present cost) and cost, where
    there is one. Result: view_mask, struct_keys, benefit, space. A group is one view's structures times its queries, which
    depends on the dimensions alone. Ties go to the smaller key."""

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        table = pdf.pivot(index="struct_key", columns="query_id", values="cost").sort_index()
        own = pdf.drop_duplicates("query_id").set_index("query_id").loc[table.columns]
        kinds = pdf.drop_duplicates("struct_key").set_index("struct_key").loc[table.index]
        now, freq = own["now"].to_numpy(), own["freq"].to_numpy()
        costs, space, first = table.fillna(np.inf).to_numpy(), kinds["space"].to_numpy(), int(np.flatnonzero(kinds["is_view"])[0])
        best, taken = np.minimum(now, costs[first]), [first]
        while True:
            whole = float(((now - best) * freq).sum())
            gains = ((best - np.minimum(best, costs)) * freq).sum(axis=1) / space
            gains[taken] = -1
            k = int(gains.argmax())
            if gains[k] <= 0 or gains[k] <= whole / space[taken].sum():
                break
            best = np.minimum(best, costs[k])
            taken.append(k)
        return pd.DataFrame([(int(pdf["view_mask"].iloc[0]), [table.index[k] for k in taken], whole, int(space[taken].sum()))], columns=["view_mask", "struct_keys", "benefit", "space"])

    return costs.groupBy("view_mask").applyInPandas(grow, "view_mask int, struct_keys array<string>, benefit double, space long")
