"""From a base relation and a budget to structures that are worth it."""

from __future__ import annotations

from pyspark.sql import DataFrame

from . import graph, select, sizing
from .model import CubeSpec


def sizes_of(df: DataFrame, spec: CubeSpec, how: str = "exact", **kw) -> DataFrame:
    if how == "analytic":
        return sizing.analytic(df.sparkSession, spec, sizing.cardinalities(df, spec), df.count(), **kw)
    return {"exact": sizing.exact, "rollup": sizing.exact_by_rollup, "sampled": sizing.sampled, "sketched": sizing.sketched}[how](df, spec, **kw)


def recommend(df: DataFrame, spec: CubeSpec, space: int, method: str = "1_greedy", sizes: str = "exact", **options) -> DataFrame:
    """The log of a selector's run: stage by stage what it takes, what that saves and what is left."""
    rows = df.sparkSession.createDataFrame([(r.view_mask, r.rows) for r in sizes_of(df, spec, sizes).collect()], "view_mask int, rows long")  # 2**n rows
    g = graph.build(df.sparkSession, spec, rows, df.count(), factor=2.0)
    return select.run_all(g, [("advice", method, space, {"seed": (f"V:{spec.label((1 << spec.n) - 1)}",), **options})], log=True)
