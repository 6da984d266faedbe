"""The experiments: the warehouse example, the seven-unit instance, the guarantee curve, synthetic and measured cubes,
worst cases, size estimation, and the cost model against reality. Each returns a DataFrame."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import bounds, fixtures, graph, kernel, materialize, router, select, sizing
from .model import CubeSpec, QueryViewGraph, SliceQuery
from .sources.cubes import CUBES, PSC, sales_psc

METHODS = ("1_greedy", "2_greedy", "3_greedy", "inner_greedy", "two_step", "two_step_sweep", "view_greedy")


def collected(sizes: DataFrame) -> DataFrame:
    """2**n sizes as a literal frame: measured once, not for each use."""
    return sizes.sparkSession.createDataFrame([(r.view_mask, r.rows) for r in sizes.collect()], "view_mask int, rows long")


def measured_graph(spark: SparkSession, sf_dir: str, cube: str, factor: float = 2.0, freq: str = "uniform") -> tuple[QueryViewGraph, CubeSpec]:
    """Graph of a cube on the given tables, by exact sizes. Raw data cost factor times their rows."""
    spec, base = CUBES[cube]
    df = base(spark, sf_dir)
    sizes = collected(sizing.exact(df, spec))
    return graph.build(spark, spec, sizes, df.count(), factor=factor, freq=freq), spec


def compare(g: QueryViewGraph, spaces: dict[str, int | float], methods=METHODS, **options) -> DataFrame:
    """A row for each method and budget: average rows for a query, space used, share of indexes, bound on the optimum."""
    runs = [(f"{m}@{label}", m, space, dict(options)) for m in methods for label, space in spaces.items()]
    got = select.run_all(g, runs, wide=True)
    weight = g.queries.agg(F.sum("freq").alias("w"))
    return summarised(got.join(F.broadcast(weight)).drop("tau_default")).drop("w")  # one row


def summarised(got: DataFrame) -> DataFrame:
    """Of summaries with w, the weight of all queries: average rows, share of indexes, and least ratio to the optimum."""
    rest = [c for c in got.columns if c not in ("tau", "benefit", "index_space", "upper_bound", "tau_default")]
    tau, benefit, bound = (F.col(c).cast("double") for c in ("tau", "benefit", "upper_bound"))
    return got.select(
        *rest, (tau / F.col("w") / 1e6).alias("average_rows"),
        F.when(F.col("used_space") > 0, F.col("index_space") / F.col("used_space")).otherwise(0.0).alias("index_share"),
        F.when(bound > 0, benefit / bound).otherwise(1.0).alias("least_ratio"),
    )


def warehouse(spark: SparkSession, methods=METHODS, space: int = 25_000_000) -> DataFrame:
    """The published sizes, a quarter of the whole space, the top view taken first."""
    return compare(fixtures.published_graph(spark, factor=2.0), {"25M": space}, methods, seed=("V:psc",))


def sales(spark: SparkSession, sf_dir: str, share: float = 0.31, methods=METHODS) -> DataFrame:
    """The same cube measured on the given lines and orders, at a share of the space of everything."""
    g, _ = measured_graph(spark, sf_dir, "sales_psc")
    return compare(g, {f"{share}": int(fixtures.total_space(g) * share)}, methods, seed=("V:psc",))


def seven_unit(spark: SparkSession, tied: bool = True) -> DataFrame:
    """Benefit of each method on the seven-unit instance, ties to the higher view number."""
    g = fixtures.as_graph(spark, fixtures.seven_unit_rows(tied))
    order = {r.struct_key: -r.view_mask for r in g.structures.collect()}
    runs = [(f"{r}_greedy", f"{r}_greedy", 7, {"priority": order}) for r in (1, 2, 3, 4)] + [("inner_greedy", "inner_greedy", 7, {"priority": order}), ("optimum_7", "exhaustive", 7, {}), ("optimum_9", "exhaustive", 9, {})]
    return select.run_all(g, runs).select("run", "benefit", "used_space", "sets_evaluated")


def measured_cubes(spark: SparkSession, sf_dir: str, cubes=("sales_flags", "docs", "events", "chat", "pages"), share: float = 0.25, methods=METHODS) -> DataFrame:
    parts = []
    for name in cubes:
        g, _ = measured_graph(spark, sf_dir, name)
        parts.append(compare(g, {f"{share}": share}, methods).withColumn("cube", F.lit(name)))
    return materialize.unite(parts)


#: Settings of the synthetic cubes: each is varied against the first of the others.
CARDS, SPARSITIES, FREQS, SHARES = ("equal10", "equal100", "geometric"), (0.1, 0.0001, 0.01, 0.5), ("uniform", "zipf", "subcube", "selective"), (0.25, 0.1, 0.5, 0.75)


def settings(only: str | None = None, cards=CARDS, sparsities=SPARSITIES, freqs=FREQS, shares=SHARES) -> list[tuple[str, float, str, float]]:
    """The first of each, and each of the others beside the first of the rest; or one of them alone varied."""
    base = (cards[0], sparsities[0], freqs[0], shares[0])
    got = [base]
    for place, (name, values) in enumerate({"cards": cards, "sparsity": sparsities, "frequency": freqs, "budget": shares}.items()):
        if only in (None, name):
            got += [(*base[:place], v, *base[place + 1 :]) for v in values[1:]]
    return got


def every_setting(cards=CARDS, sparsities=SPARSITIES, freqs=FREQS, shares=SHARES) -> list[tuple[str, float, str, float]]:
    """All of them with all of the others."""
    return [(c, s, f, b) for c in cards for s in sparsities for f in freqs for b in shares]


def synthetic_grid(spark: SparkSession, ns=(2, 3), asked: list[tuple[str, float, str, float]] | None = None, methods=("1_greedy", "2_greedy", "3_greedy", "inner_greedy", "two_step", "view_greedy")) -> DataFrame:
    """Cubes by formula, all in one job: every method against a bound on the optimum (the optimum itself up to two dimensions)."""
    asked, graphs, labels = asked or settings(), [], []
    for n in ns:
        for card, sparsity, freq in dict.fromkeys(x[:3] for x in asked):
            g, runs = fixtures.synthetic_graph(spark, n, card, sparsity, freq), []
            for share in [x[3] for x in asked if x[:3] == (card, sparsity, freq)]:
                for m in [*methods, "exhaustive"] if n <= 2 and "exhaustive" not in methods else methods:
                    name = f"{n}/{card}/{sparsity}/{freq}/{share}/{m}"
                    runs.append((name, m, share, {}))
                    weight = sum(f for *_, f in fixtures.frequencies(n, freq))
                    labels.append((name, n, card, sparsity, freq, share, weight))
            graphs.append((g, runs))
    known = spark.createDataFrame(labels, "run string, n int, cards string, sparsity double, freq string, share double, w long")
    return summarised(select.run_graphs(graphs, wide=True).join(F.broadcast(known), "run")).drop("w")  # a row for each run


def hidden_index_family(spark: SparkSession, larges=(10, 100, 1000, 10_000), decoys: int = 10) -> DataFrame:
    """Share of the optimum that single steps and pairs reach as the hidden index gets more valuable."""
    rows = []
    for large in larges:
        g = fixtures.loaded(fixtures.hidden_index_rows(large, decoys))
        gained = lambda run, g=g: g.tau(g.default) - g.tau(run.now)
        best = gained(kernel.exhaustive(g, decoys))
        rows += [(large, r, gained(kernel.r_greedy(g, decoys, r)), best) for r in (1, 2)]
    got = spark.createDataFrame(rows, "large long, r int, benefit long, optimum long")
    return got.withColumn("ratio", F.col("benefit") / F.col("optimum"))


def tight_family(spark: SparkSession, sizes=(10, 20, 40), rs=(2, 3)) -> DataFrame:
    """r-greedy against the optimum on instances built to be as bad as the proof allows."""
    rows = []
    for r in rs:
        for k in sizes:
            g = fixtures.loaded(fixtures.tight_rows(r, k))
            run = kernel.r_greedy(g, k, r)
            hidden = g.keys.index("H")
            best = g.tau(g.default) - g.tau(g.best([hidden, *g.own[hidden]]))
            rows.append((r, k, (g.tau(g.default) - g.tau(run.now)) / best, bounds.r_greedy_finite(r, k), bounds.r_greedy(r)))
    return spark.createDataFrame(rows, "r int, k int, ratio double, finite_bound double, bound double")


def size_accuracy(spark: SparkSession, sf_dir: str, cubes=("sales_flags", "sales_psc", "events", "docs"), one_in: int = 4) -> DataFrame:
    """Every estimator's errors against the exact sizes, on each cube."""
    parts = []
    for cube in cubes:
        spec, base = CUBES[cube]
        df = base(spark, sf_dir).select(*CUBES[cube][0].columns)
        truth, cards, n_rows = collected(sizing.exact_by_rollup(df, spec)), sizing.cardinalities(df, spec), df.count()
        ways = [sizing.analytic(spark, spec, cards, n_rows, model).withColumn("estimator", F.lit(model)) for model in ("occupancy", "min")]
        ways += [sizing.sketched(df, spec).withColumn("estimator", F.lit("sketch")), sizing.sampled_each(df, spec, one_in, n_rows=n_rows)]
        parts.append(sizing.error_report(materialize.unite([w.select("view_mask", "rows", "estimator") for w in ways]), truth).withColumn("cube", F.lit(cube)))
    return materialize.unite(parts)


def model_vs_reality(spark: SparkSession, sf_dir: str, root: str, n_constants: int = 3, method: str = "1_greedy", share: float = 0.25, factor: float = 2.0) -> DataFrame:
    """Builds what a selector chooses on the measured cube, asks every query form with constants that are present, and
    compares the rows of the key prefix with the model and the answer with the raw data's (same). Raw data and each structure
    are passed over once for all their forms: a plan for each form would not fit a small driver. Routes price raw data as the
    selector does, at factor times their rows: the top view is cheaper even where no two raw rows share a group."""
    spec, stored = PSC, f"{root}/{uuid.uuid4().hex}"
    materialize.write(sales_psc(spark, sf_dir), stored)
    raw = spark.read.parquet(stored)
    sizes, raw_rows = {r.view_mask: r.rows for r in sizing.exact(raw, spec).collect()}, raw.count()
    g = graph.build(spark, spec, spark.createDataFrame(list(sizes.items()), "view_mask int, rows long"), raw_rows, factor=factor)
    top = f"V:{spec.label((1 << spec.n) - 1)}"
    log = select.run_all(g, [("choice", method, share, {"seed": (top,)})], log=True).collect()  # a row a stage
    known = {r.struct_key: (r.view_mask, tuple(r.key_order)) for r in g.structures.collect()}
    chosen = dict.fromkeys([top, *(k for r in log for k in r.struct_keys.split(","))])
    catalog = materialize.build(raw, spec, [known[k] for k in chosen], root)
    picked = raw.select(*spec.columns).distinct().orderBy(F.xxhash64(*spec.columns)).limit(n_constants).collect()
    facts = raw.select(*spec.columns, F.col(spec.measure).alias("m_sum"), F.lit(1).alias("m_count"), F.col(spec.measure).alias("m_min"), F.col(spec.measure).alias("m_max"))

    constants = T.StructType([T.StructField(c, T.IntegerType()) for c in ("group_mask", "select_mask", "prefix_mask", "request")] + [raw.schema[c] for c in spec.columns])
    ways: dict[str | None, list[tuple]] = {}
    plans = []
    for group, fixed in ((a, b) for a in range(1 << spec.n) for b in range(1 << spec.n) if not a & b):
        q = SliceQuery(group, fixed, dict.fromkeys(spec.names[i] for i in range(spec.n) if fixed >> i & 1))
        p = router.plan(catalog, q, sizes, int(raw_rows * factor))
        plans.append((group, fixed, p["struct_key"], float(p["estimate"])))
        for k, row in enumerate(picked if fixed else picked[:1]):  # with nothing fixed the requests ask the same
            ways.setdefault(p["struct_key"], []).append((group, fixed, sum(1 << i for i in p["prefix"]), k, *row))

    def digests(src: DataFrame, rows: list[tuple], name: str) -> DataFrame:
        got = router.answer_forms(src, spec, spark.createDataFrame(rows, constants))
        row = F.xxhash64(*spec.columns, *[F.col(c).cast("decimal(38,2)").cast("string") for c in materialize.STATES])
        held = F.col("matched") > 0
        answer = F.struct(F.count_if(held), F.sum(F.when(held, row).cast("decimal(38,0)")))
        return got.groupBy("group_mask", "select_mask", "request").agg(answer.alias(name), F.sum("processed").alias("processed"))

    routed = materialize.unite([digests(facts if key is None else spark.read.parquet(catalog.items[key]["path"]), rows, "routed") for key, rows in ways.items()])
    direct = digests(facts, [(group, fixed, fixed, k, *row) for rows in ways.values() for group, fixed, _, k, *row in rows], "raw").drop("processed")
    known = spark.createDataFrame(plans, "group_mask int, select_mask int, struct_key string, estimate double")
    both = routed.join(direct, ["group_mask", "select_mask", "request"]).join(F.broadcast(known), ["group_mask", "select_mask"])  # a row a form
    every = F.when(F.col("select_mask") == 0, F.array(*[F.lit(k) for k in range(len(picked))])).otherwise(F.array("request"))
    return both.select("group_mask", "select_mask", F.explode(every).alias("request"), "struct_key", "estimate", "processed", (F.col("routed") == F.col("raw")).alias("same"))


def widget_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sales to each customer of one part from one supplier: the pair with the most lines."""
    df = sales_psc(spark, sf_dir)
    pair = df.groupBy("l_partkey", "l_suppkey").count().orderBy(F.desc("count"), "l_partkey", "l_suppkey").limit(1).drop("count")
    return df.join(F.broadcast(pair), ["l_partkey", "l_suppkey"]).groupBy("o_custkey").agg(F.sum("measure").alias("sales"))


def part_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sales by part and customer: one whole subcube."""
    return sales_psc(spark, sf_dir).groupBy("l_partkey", "o_custkey").agg(F.sum("measure").alias("sales"))
