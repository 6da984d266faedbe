"""Selectors as Spark jobs: many runs at once, one task each; and r-greedy as DataFrame stages for large graphs."""

from __future__ import annotations

from collections.abc import Iterable
from decimal import Decimal
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel
from .model import QueryViewGraph

LOG = "run string, method string, stage int, struct_keys string, set_benefit long, set_space long, tau_after long, used_space long, sets_evaluated long"
SUMMARY = "run string, method string, budget long, n_structures int, tau long, tau_default long, benefit long, used_space long, index_space long, upper_bound long, stages int, sets_evaluated long"
#: Costs weighted by frequency: they may pass 64 bits, so tasks return them as decimals.
WEIGHTED = ("tau", "tau_default", "benefit", "upper_bound", "set_benefit", "tau_after")


def _packed(g: QueryViewGraph) -> DataFrame:
    """The graph as one frame of tagged rows."""
    s = g.structures.select(F.lit("s").alias("kind"), F.col("struct_key").alias("key"), F.col("view_mask").cast("long").alias("a"), F.col("space").cast("long").alias("b"), F.col("is_view").cast("long").alias("c"))
    q = g.queries.select(F.lit("q").alias("kind"), F.lit(None).cast("string").alias("key"), F.col("query_id").cast("long").alias("a"), F.col("default_cost").cast("long").alias("b"), F.col("freq").cast("long").alias("c"))
    e = g.edges.select(F.lit("e").alias("kind"), F.col("struct_key").alias("key"), F.col("query_id").cast("long").alias("a"), F.col("cost").cast("long").alias("b"), F.lit(None).cast("long").alias("c"))
    return s.union(q).union(e)


def _loaded(pdf: pd.DataFrame) -> kernel.Graph:
    part = {k: x for k, x in pdf.groupby("kind")}
    none = pdf.iloc[:0]
    s, q, e = (part.get(k, none) for k in "sqe")
    return kernel.load(
        list(zip(s["key"], s["a"].astype(int), s["c"].astype(int) == 1, s["b"].astype(int), strict=True)), list(zip(q["a"].astype(int), q["b"].astype(int), q["c"].astype(int), strict=True)),
        list(zip(e["key"], e["a"].astype(int), e["b"].astype(int), strict=True)),
    )


def run_all(g: QueryViewGraph, runs: Iterable[tuple[str, str, int | float, dict]], log: bool = False, wide: bool = False) -> DataFrame:
    """runs: (name, method, budget, options); a budget below one is a share of the space of everything. One group, so one
    task, for each run; a row for each run or, with log, for each stage."""
    return run_graphs([(g, list(runs))], log, wide)


def run_graphs(graphs: list[tuple[QueryViewGraph, list[tuple[str, str, int | float, dict]]]], log: bool = False, wide: bool = False) -> DataFrame:
    """The same over several graphs in one job; names of runs differ. wide: weighted costs as decimal(38,0), of any size."""
    plans = {name: (method, space, options) for _, runs in graphs for name, method, space, options in runs}
    columns = [c.split() for c in (LOG if log else SUMMARY).split(", ")]
    returned = ", ".join(f"{c} {'decimal(38,0)' if c in WEIGHTED else kind}" for c, kind in columns)
    shown = [F.col(c).cast(kind) if c in WEIGHTED and not wide else F.col(c) for c, kind in columns]
    if not plans:
        return graphs[0][0].edges.sparkSession.createDataFrame([], returned).select(*shown)
    parts = [_packed(g).withColumn("run", F.explode(F.array(*[F.lit(r[0]) for r in runs]))) for g, runs in graphs if runs]
    dealt = reduce(DataFrame.union, parts)

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        name = pdf["run"].iloc[0]
        method, space, options = plans[name]
        graph = _loaded(pdf)
        space = max(1, int(int(graph.space.sum()) * space)) if space < 1 else int(space)
        run = kernel.select(graph, method, space, **options)
        if log:
            used, rows = graph.space[run.chosen[: len(run.chosen) - sum(len(x["keys"]) for x in run.log)]].sum(), []
            for k, x in enumerate(run.log):
                used += x["space"]
                rows.append((name, method, k + 1, ",".join(x["keys"]), Decimal(x["benefit"]), x["space"], Decimal(x["tau"]), int(used), x["evaluated"]))
            return pd.DataFrame(rows, columns=[c for c, _ in columns])
        inner = [s for s in run.chosen if not graph.is_view[s]]
        base, now = graph.tau(graph.default), graph.tau(run.now)
        bound = kernel.upper_bound(graph, max(space, run.used))
        row = (name, method, space, len(run.chosen), Decimal(now), Decimal(base), Decimal(base - now), run.used, int(graph.space[inner].sum()), Decimal(bound), len(run.log), sum(x["evaluated"] for x in run.log) + run.evaluated)
        return pd.DataFrame([row], columns=[c for c, _ in columns])

    return dealt.groupBy("run").applyInPandas(work, returned).select(*shown)


def selection(g: QueryViewGraph, method: str, space: int, **options) -> DataFrame:
    """struct_key, stage of one run."""
    got = run_all(g, [("run", method, space, options)], log=True)
    return got.select("stage", F.explode(F.split("struct_keys", ",")).alias("struct_key"))


def r_greedy_stages(g: QueryViewGraph, space: int, r: int, score: str = "per_space", seed: tuple[str, ...] = (), most: int = 100_000) -> list[dict]:
    """r-greedy with every stage as DataFrame jobs: candidate sets by self-joins of a view's edges on the query, scores by
    one aggregation, the best by top-1. For graphs too large for one task; the driver sees one row a stage."""
    edges = g.edges.select("struct_key", "view_mask", "query_id", "cost").join(g.structures.select("struct_key", "is_view", "space"), "struct_key").repartition("view_mask").persist()
    log, chosen, used = [], list(seed), 0
    spaces = {x.struct_key: x.space for x in g.structures.where(F.col("struct_key").isin(list(seed) or [""])).collect()}
    used = sum(spaces.values())
    picked_views = [x.view_mask for x in g.structures.where(F.col("struct_key").isin(chosen or [""]) & F.col("is_view")).collect()]
    while used < space and len(log) < most:
        mine = edges.where(F.col("struct_key").isin(chosen or [""]))
        best = g.queries.join(mine.groupBy("query_id").agg(F.min("cost").alias("c")), "query_id", "left").select("query_id", F.least("default_cost", F.coalesce("c", "default_cost")).alias("best_cost"), "freq")
        best = F.broadcast(best)
        fresh = edges.where(~F.col("view_mask").isin(picked_views or [-1]))
        loose = edges.where(F.col("view_mask").isin(picked_views or [-1]) & ~F.col("is_view") & ~F.col("struct_key").isin(chosen or [""]))
        sets = fresh.where("is_view").select("view_mask", "query_id", F.array("struct_key").alias("keys"), "cost", "space", F.lit("").alias("last"))
        every = sets.select("keys", "query_id", "cost", "space")
        for _ in range(r - 1):
            more = fresh.where("not is_view").select("view_mask", "query_id", F.col("struct_key").alias("k"), F.col("cost").alias("c"), F.col("space").alias("s"))
            sets = sets.join(more, ["view_mask", "query_id"]).where("k > last").select("view_mask", "query_id", F.array_append("keys", F.col("k")).alias("keys"), F.least("cost", "c").alias("cost"), (F.col("space") + F.col("s")).alias("space"), F.col("k").alias("last"))
            every = every.union(sets.select("keys", "query_id", "cost", "space"))
        every = every.union(loose.select(F.array("struct_key"), "query_id", "cost", "space"))
        scored = every.join(best, "query_id").groupBy(F.array_sort("keys").alias("keys"), "space").agg(F.sum(F.greatest(F.lit(0), F.col("best_cost") - F.col("cost")) * F.col("freq")).cast("bigint").alias("benefit"))
        rank = F.col("benefit") / F.col("space") if score == "per_space" else F.col("benefit").cast("double")
        top = scored.withColumn("score", rank).orderBy(F.desc("score"), F.desc("benefit"), "space", "keys").limit(1).collect()
        if not top or top[0].benefit <= 0:
            break
        chosen += [k for k in top[0]["keys"] if k not in chosen]
        used += top[0].space
        picked_views += [x.view_mask for x in g.structures.where(F.col("struct_key").isin(top[0]["keys"]) & F.col("is_view")).collect()]
        log.append({"keys": list(top[0]["keys"]), "benefit": top[0].benefit, "space": top[0].space})
    edges.unpersist()
    return log
