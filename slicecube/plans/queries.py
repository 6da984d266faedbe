"""Every named query of the library: a function of (spark, sf_dir), and SQL for another engine where SQL can say it."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import bounds, cost, fixtures, lattice, materialize, objective, router, select, sizing, workloads
from ..cost import MICRO
from ..model import SliceQuery
from ..operators import aggregates, joins, rows
from ..sources import cubes, table
from . import sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None):
    """Registers a function under its name."""

    def add(f):
        QUERIES[f.__name__] = f
        if oracle is not None:
            ORACLES[f.__name__] = oracle
        return f

    return add


PSC, FLAGS, COARSE, DOCS = cubes.PSC, cubes.FLAGS, cubes.COARSE, cubes.DOCS
_P = sql.BASE["sales_psc"][1]
_F = sql.BASE["sales_flags"][1]
_D = sql.BASE["docs"][1]
_K = sql.BASE["sales_coarse"][1]
#: Sizes published for the warehouse cube, as SQL.
_PUBLISHED = "SELECT * FROM (VALUES " + ", ".join(f"({m}, CAST({n} AS BIGINT))" for m, n in fixtures.PUBLISHED_ROWS.items()) + ") t(view_mask, rows)"


def shared(spark: SparkSession) -> str:
    """A folder that every executor sees: one of our own only in a local session that names none."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named and not re.match(r"local($|\[)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{(named or '/tmp/checkpoints').rstrip('/')}/views"


#: Sizes of the sales cube's views on the given lines and orders.
_SIZED = f"WITH base AS ({_P}), sz AS ({sql.sizes(PSC)})"


def _sized(spark: SparkSession, sf_dir: str) -> DataFrame:
    """view_mask, rows of the sales cube's views, measured once."""
    return workloads.collected(sizing.exact(cubes.sales_psc(spark, sf_dir), PSC))


# lattice


@query("SELECT v::INTEGER AS view_mask, bit_count(v)::INTEGER AS n_dims, concat_ws(',', CASE WHEN v & 1 > 0 THEN 'p' END, CASE WHEN v & 2 > 0 THEN 's' END, CASE WHEN v & 4 > 0 THEN 'c' END) AS attrs FROM (SELECT unnest(range(8)) AS v)")
def views_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.views(spark, PSC).withColumn("attrs", F.array_join("attrs", ","))


def _dependence(spark: SparkSession, sf_dir: str, covering: bool = False) -> DataFrame:
    """Pairs of views with the rows of both."""
    sizes = _sized(spark, sf_dir)
    low, up = (sizes.select(F.col("view_mask").alias(c), F.col("rows").alias(f"{c}_rows")) for c in ("lower", "upper"))
    return lattice.dependence(sizes, covering).join(F.broadcast(low), "lower").join(F.broadcast(up), "upper")  # 2**n rows


@query(f"{_SIZED} SELECT CAST(a.view_mask AS INTEGER) AS lower, CAST(b.view_mask AS INTEGER) AS upper, a.rows AS lower_rows, b.rows AS upper_rows FROM sz a JOIN sz b ON a.view_mask & b.view_mask = a.view_mask")
def dependence_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dependence(spark, sf_dir)


@query(f"{_SIZED} SELECT CAST(a.view_mask AS INTEGER) AS lower, CAST(b.view_mask AS INTEGER) AS upper, a.rows AS lower_rows, b.rows AS upper_rows FROM sz a JOIN sz b ON a.view_mask & b.view_mask = a.view_mask AND bit_count(xor(a.view_mask, b.view_mask)) = 1")
def hasse_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dependence(spark, sf_dir, covering=True)


@query(f"SELECT query_id, CAST(group_mask AS INTEGER) AS group_mask, CAST(select_mask AS INTEGER) AS select_mask FROM ({sql.queries(3)})")
def slice_queries_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.slice_queries(spark, PSC)


@query(f"SELECT query_id, CAST(group_mask AS INTEGER) AS group_mask FROM ({sql.queries(3)}) WHERE select_mask = 0")
def subcube_queries_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.slice_queries(spark, PSC, "subcube").select("query_id", "group_mask")


@query(f"SELECT CAST(group_mask | select_mask AS INTEGER) AS view_mask, count(*) AS n_queries FROM ({sql.queries(3)}) GROUP BY 1")
def queries_per_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.queries_of_view(lattice.slice_queries(spark, PSC), lattice.views(spark, PSC)).groupBy("view_mask").agg(F.count(F.lit(1)).alias("n_queries"))


@query(f"{_SIZED} SELECT query_id, CAST(view_mask AS INTEGER) AS view_mask, rows FROM ({sql.queries(3)}), sz WHERE (group_mask | select_mask) & ~view_mask = 0")
def computable_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The views that hold each query, with the rows to be read of them."""
    sizes = _sized(spark, sf_dir)
    return lattice.computable(lattice.slice_queries(spark, PSC), sizes).join(F.broadcast(sizes), "view_mask")  # 2**n rows


@query("SELECT CAST(0 AS BIGINT) AS violations")
def monotone_violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = lattice.views(spark, PSC)
    return lattice.monotone_violations(lattice.computable(lattice.slice_queries(spark, PSC), v), lattice.dependence(v)).agg(F.count(F.lit(1)).alias("violations"))


def _indexes(spark: SparkSession, kind: str) -> DataFrame:
    return lattice.indexes(lattice.views(spark, PSC), PSC, kind)


def _shown(df: DataFrame) -> DataFrame:
    return df.select("view_mask", F.array_join(F.col("prefix_masks").cast("array<string>"), ",").alias("prefixes"))


def _spaced(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Indexes with the rows that each takes: those of its view."""
    return _shown(_indexes(spark, kind)).join(F.broadcast(_sized(spark, sf_dir)), "view_mask")  # 2**n rows


@query(f"{_SIZED} SELECT CAST(view_mask AS INTEGER) AS view_mask, array_to_string(prefix_masks, ',') AS prefixes, rows FROM ({sql.structures(PSC, False)}) JOIN sz USING (view_mask) WHERE NOT is_view")
def indexes_all_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _spaced(spark, sf_dir, "all")


@query(f"{_SIZED} SELECT CAST(view_mask AS INTEGER) AS view_mask, array_to_string(prefix_masks, ',') AS prefixes, rows FROM ({sql.structures(PSC)}) JOIN sz USING (view_mask) WHERE NOT is_view")
def indexes_fat_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _spaced(spark, sf_dir, "fat")


@query(f"SELECT CAST(view_mask AS INTEGER) AS view_mask, array_to_string(prefix_masks, ',') AS prefixes FROM ({sql.structures(PSC)}) WHERE NOT is_view")
def prefix_pruned_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _shown(lattice.prune_prefixes(_indexes(spark, "all")))


@query("""WITH f AS (SELECT n, m, factorial(n)::HUGEINT // (factorial(m)::HUGEINT * factorial(n - m)::HUGEINT) AS c FROM (SELECT unnest(range(1, 9))::INTEGER AS n), (SELECT unnest(range(0, 9))::INTEGER AS m) WHERE m <= n)
SELECT CAST(n AS INTEGER) AS n, CAST(sum(c) AS BIGINT) AS n_views, CAST(sum(c * CAST(pow(2, m) AS BIGINT)) AS BIGINT) AS n_queries, CAST(sum(CASE WHEN m = 0 THEN 0 ELSE c * factorial(m)::HUGEINT END) AS BIGINT) AS n_fat,
CAST(sum(c * (SELECT coalesce(sum(factorial(f.m)::HUGEINT // factorial(greatest(f.m - r, 0))::HUGEINT), 0) FROM (SELECT unnest(range(1, 9))::INTEGER AS r) WHERE r <= f.m)) AS BIGINT) AS n_all,
CAST(2 * factorial(n)::HUGEINT AS BIGINT) AS approx_fat, CAST(3 * factorial(n)::HUGEINT AS BIGINT) AS approx_all FROM f GROUP BY n""")
def problem_size_1_8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.problem_size(spark, 8)


# sizes


def _sizes(name: str):
    spec, base = cubes.CUBES[name]
    return lambda spark, sf_dir: sizing.exact(base(spark, sf_dir), spec).select("view_mask", "rows")


for _name, _label in (("sales_psc", "view_sizes_psc"), ("sales_coarse", "view_sizes_coarse"), ("sales_flags", "view_sizes_flags"), ("docs", "view_sizes_docs")):
    QUERIES[_label] = _sizes(_name)
    ORACLES[_label] = f"WITH base AS ({sql.BASE[_name][1]}) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM ({sql.sizes(sql.BASE[_name][0])})"
for _name in ("events", "chat", "pages", "vectors", "bench"):
    QUERIES[f"view_sizes_{_name}"] = _sizes(_name)
ORACLES["view_sizes_events"] = "WITH base AS (SELECT event_type, user_id, CAST(ts AS DATE) AS day, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM (" + sql.sizes(cubes.EVENTS) + ")"
ORACLES["view_sizes_chat"] = "WITH base AS (SELECT role, turn FROM conversations) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM (" + sql.sizes(cubes.CHAT) + ")"
ORACLES["view_sizes_vectors"] = "WITH base AS (SELECT label FROM embeddings) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM (" + sql.sizes(cubes.VECTORS) + ")"
ORACLES["view_sizes_bench"] = "WITH base AS (SELECT CAST(length(text) // 100 AS INTEGER) AS band, left(text, 1) AS first_letter FROM benchmark) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM (" + sql.sizes(cubes.BENCH) + ")"
ORACLES["view_sizes_pages"] = r"""WITH base AS (SELECT regexp_extract(html, '<html[^>]*lang="([a-z]+)"', 1) AS page_lang, array_to_string(list_slice(string_split(regexp_extract(url, '^[a-z]+://([^/]+)', 1), '.'), -2, -1), '.') AS host FROM pages) SELECT CAST(view_mask AS INTEGER) AS view_mask, rows FROM (""" + sql.sizes(cubes.PAGES) + ")"


@query(ORACLES["view_sizes_flags"])
def view_sizes_by_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sizing.exact_by_rollup(cubes.sales_flags(spark, sf_dir), FLAGS)


def _flags(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    df = cubes.sales_flags(spark, sf_dir)
    return df, sizing.exact(df, FLAGS)


@query("""WITH c AS (SELECT count(DISTINCT l_partkey)::DOUBLE AS p, count(DISTINCT l_suppkey)::DOUBLE AS s, count(DISTINCT o_custkey)::DOUBLE AS k, count(*)::DOUBLE AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
x AS (SELECT v, n, CASE WHEN v & 1 > 0 THEN p ELSE 1 END * CASE WHEN v & 2 > 0 THEN s ELSE 1 END * CASE WHEN v & 4 > 0 THEN k ELSE 1 END AS cells FROM c, (SELECT unnest(range(8)) AS v))
SELECT CAST(v AS INTEGER) AS view_mask, abs(rows - CASE WHEN cells <= 1 THEN least(cells, n) ELSE cells * (1 - pow(1 - 1 / cells, n)) END) <= 1 + rows * 1e-4 AS ok FROM x JOIN (SELECT view_mask, rows FROM (
SELECT v AS view_mask, CASE WHEN cells <= 1 THEN 1 ELSE round(cells * (1 - exp(n * ln(1 - 1 / cells)))) END AS rows FROM x)) ON view_mask = v""")
def analytic_sizes_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The formula on measured cardinalities is within a row of its closed form."""
    df = cubes.sales_psc(spark, sf_dir)
    cards, n = sizing.cardinalities(df, PSC), df.count()
    truth = spark.createDataFrame([(m, sizing.closed_form([k for i, k in enumerate(cards) if m >> i & 1], n)) for m in range(1 << PSC.n)], "view_mask int, truth double")
    got = sizing.analytic(spark, PSC, cards, n).join(F.broadcast(truth), "view_mask")  # 2**n rows
    return got.select("view_mask", (F.abs(F.col("rows") - F.col("truth")) <= 1 + F.col("rows") * 1e-4).alias("ok"))


@query("SELECT CAST(v AS INTEGER) AS view_mask, true AS ok FROM (SELECT unnest(range(16)) AS v)")
def sketch_within_tol(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, truth = _flags(spark, sf_dir)
    return sizing.error_report(sizing.sketched(df, FLAGS), truth).select("view_mask", (F.col("relative_error") <= 0.1).alias("ok"))


@query("SELECT CAST(v AS INTEGER) AS view_mask, true AS ok FROM (SELECT unnest(range(16)) AS v)")
def sampled_within_tol(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, truth = _flags(spark, sf_dir)
    return sizing.error_report(sizing.sampled(df, FLAGS, 4), truth).select("view_mask", (F.col("ratio_error") <= 1.5).alias("ok"))


@query()
def size_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.size_accuracy(spark, sf_dir, ("sales_flags",))


@query()
def size_accuracy_others(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.size_accuracy(spark, sf_dir, ("sales_psc", "events", "docs"))


# cost


def _psc_graph(spark: SparkSession, sf_dir: str):
    return workloads.measured_graph(spark, sf_dir, "sales_psc")[0]


@query(f"WITH {sql.graph('sales_psc', 2)} SELECT struct_key, CAST(view_mask AS INTEGER) AS view_mask, query_id, CAST(used_mask AS INTEGER) AS used_mask, cost FROM e")
def edges_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _psc_graph(spark, sf_dir).edges.select("struct_key", "view_mask", "query_id", "used_mask", "cost")


_CASES = [("I:psc:scp", 4, 3), ("I:ps:sp", 1, 2), ("V:ps", 1, 2), ("V:psc", 1, 2), ("I:ps:ps", 0, 1), ("I:ps:sp", 0, 1)]


@query(f"WITH {sql.graph('sales_psc', 2)} SELECT struct_key, CAST(group_mask AS INTEGER) AS group_mask, CAST(select_mask AS INTEGER) AS select_mask, cost FROM e JOIN q USING (query_id) JOIN (VALUES {', '.join(map(str, _CASES))}) t(struct_key, group_mask, select_mask) USING (struct_key, group_mask, select_mask)")
def cost_worked_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows processed in six cases on the measured sizes; tests/test_queries.py has them by hand on the published ones."""
    g = _psc_graph(spark, sf_dir)
    asked = spark.createDataFrame(_CASES, "struct_key string, group_mask int, select_mask int")
    return g.edges.join(g.queries, "query_id").join(F.broadcast(asked), ["struct_key", "group_mask", "select_mask"]).select("struct_key", "group_mask", "select_mask", "cost")


@query(f"WITH base AS ({_P}), v AS (SELECT DISTINCT l_partkey, l_suppkey FROM base) SELECT count(*) AS n_groups, CAST(sum(n) AS BIGINT) AS total_rows, max(n) AS largest, CAST(sum(n * n) AS BIGINT) AS sum_of_squares FROM (SELECT l_suppkey, count(*) AS n FROM v GROUP BY 1)")
def avg_rows_identity(spark: SparkSession, sf_dir: str) -> DataFrame:
    view = cubes.sales_psc(spark, sf_dir).select("l_partkey", "l_suppkey").distinct()
    return cost.measured_average(view, ["l_suppkey"])


@query(f"SELECT query_id, (SELECT count(*) FROM lineitem) * {MICRO} AS default_cost FROM ({sql.queries(3)})")
def default_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.with_default(lattice.slice_queries(spark, PSC), table(spark, sf_dir, "lineitem").count()).select("query_id", "default_cost")


@query(f"SELECT query_id, CAST(floor({MICRO} / pow(query_id + 1, 1)) AS BIGINT) AS freq FROM ({sql.queries(3)})")
def zipf_frequencies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.with_frequency(lattice.slice_queries(spark, PSC), "zipf").select("query_id", "freq")


@query(f"WITH base AS ({_F}), sz AS ({sql.sizes(FLAGS)}) SELECT count(*) AS tables_by_view, CAST(sum(rows) AS BIGINT) AS tables_by_cell, CAST(1 AS BIGINT) AS tables_whole, CAST(sum(rows) AS BIGINT) AS total_rows FROM sz")
def partition_extremes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.partition_extremes(_flags(spark, sf_dir)[1])


# objective


def _chosen(spark: SparkSession, keys: list[str]) -> DataFrame:
    return spark.createDataFrame([(k,) for k in keys], "struct_key string")


#: Two published selections for the warehouse cube.
TWO_STEP = ["V:psc", "V:ps", "V:c", "V:s", "V:p", "V:none", "V:sc", "I:psc:csp", "I:psc:pcs"]
ONE_STEP = ["V:psc", "V:ps", "V:c", "V:s", "V:p", "V:none", "I:psc:csp", "I:psc:pcs", "I:psc:spc"]
_WG = sql.graph("sales_psc", 1, _PUBLISHED, "6000000")


def _tau_sql(keys: str) -> str:
    return f"WITH {_WG} SELECT CAST(sum(c) AS BIGINT) AS tau, count(*) AS n_queries FROM (SELECT q.query_id, least(any_value(default_cost), coalesce(min(cost) FILTER (WHERE {keys}), any_value(default_cost))) AS c FROM q LEFT JOIN e ON e.query_id = q.query_id GROUP BY q.query_id)"


def _tau(spark: SparkSession, keys: list[str] | None) -> DataFrame:
    g = fixtures.published_graph(spark)
    return objective.tau(g, g.structures if keys is None else _chosen(spark, keys)).select(F.col("tau").cast("bigint").alias("tau"), "n_queries")


@query(_tau_sql("false"))
def tau_none(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tau(spark, [])


@query(_tau_sql("true"))
def tau_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tau(spark, None)


@query(_tau_sql(f"struct_key IN {tuple(TWO_STEP)}"))
def tau_published_two_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tau(spark, TWO_STEP)


@query(_tau_sql(f"struct_key IN {tuple(ONE_STEP)}"))
def tau_published_one_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tau(spark, ONE_STEP)


@query(f"""WITH {sql.graph('sales_psc', 2)}, b AS (SELECT query_id, min(ROW(cost, struct_key)) AS b FROM e WHERE struct_key IN {tuple(ONE_STEP)} GROUP BY 1)
SELECT q.query_id, least(default_cost, coalesce(b[1], default_cost)) AS best_cost, CASE WHEN b[1] < default_cost THEN b[2] END AS struct_key FROM q LEFT JOIN b USING (query_id)""")
def assignment_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return objective.assignment(_psc_graph(spark, sf_dir), _chosen(spark, ONE_STEP)).select("query_id", "best_cost", "struct_key")


@query(f"""WITH {sql.graph('sales_psc', 2)}, now AS (SELECT q.query_id, least(any_value(default_cost), coalesce(min(cost) FILTER (WHERE struct_key = 'V:psc'), any_value(default_cost))) AS c FROM q LEFT JOIN e ON e.query_id = q.query_id GROUP BY q.query_id)
SELECT struct_key, CAST(sum(greatest(0, c - cost)) AS BIGINT) AS benefit, any_value(space) AS space FROM e JOIN now USING (query_id) JOIN st USING (struct_key) WHERE struct_key <> 'V:psc' AND (is_view OR st.view_mask = 7) GROUP BY 1""")
def benefit_single_structures(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = objective.single_benefits(_psc_graph(spark, sf_dir), _chosen(spark, ["V:psc"]))
    return got.select("struct_key", F.col("benefit").cast("bigint").alias("benefit"), "space")


@query(f"""WITH {_WG}, t AS (SELECT q.query_id, least(any_value(default_cost), min(cost) FILTER (WHERE struct_key IN {tuple(ONE_STEP)})) AS before, least(any_value(default_cost), min(cost)) AS after FROM q JOIN e ON e.query_id = q.query_id GROUP BY q.query_id)
SELECT CAST(sum(before - after) AS BIGINT) AS benefit, (SELECT CAST(sum(space) AS BIGINT) FROM st WHERE struct_key NOT IN {tuple(ONE_STEP)}) AS rest_space FROM t""")
def residual_benefit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return objective.residual_benefit(fixtures.published_graph(spark), _chosen(spark, ONE_STEP)).select(F.col("benefit").cast("bigint").alias("benefit"), "rest_space")


# selectors


def _passes_64_bits(g) -> bool:
    """The cost of all queries from the raw data, the largest of a run's sums, doesn't fit a bigint."""
    total = g.queries.agg(F.sum(F.col("default_cost").cast("decimal(38,0)") * F.col("freq").cast("decimal(38,0)")).alias("t")).first().t  # a row a query
    return int(total or 0) >= 2**63


def _log(g, method: str, space: int, **options) -> DataFrame:
    return select.run_all(g, [(method, method, space, options)], log=True, wide=_passes_64_bits(g)).select("stage", "struct_keys", "set_benefit", "tau_after", "used_space")


def _on_psc(method: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = _psc_graph(spark, sf_dir)
        return _log(g, method, int(fixtures.total_space(g) * 0.31), seed=("V:psc",))

    return run


for _r, _name in ((1, "one_greedy_psc"), (2, "two_greedy_psc"), (3, "three_greedy_psc")):
    QUERIES[_name] = _on_psc(f"{_r}_greedy")
    ORACLES[_name] = sql.greedy(sql.graph("sales_psc", 2), _r, "(SELECT floor(sum(space) * 0.31) FROM st)", "V:psc")
_G, _SPACE = sql.graph("sales_psc", 2), "(SELECT floor(sum(space) * 0.31) FROM st)"
for _name, _oracle in (
    ("inner_greedy", sql.inner(_G, _SPACE, "V:psc")), ("two_step", sql.two_step(_G, _SPACE, "V:psc")), ("two_step_sweep", sql.two_step(_G, _SPACE, "V:psc", tuple(range(1, 10)))),
    ("bundle_greedy", sql.greedy(_G, None, _SPACE, "V:psc")),
):
    QUERIES[f"{_name}_psc"] = _on_psc(_name)
    ORACLES[f"{_name}_psc"] = _oracle


@query(sql.greedy(_G, 1, _SPACE, "V:psc", only=sql.VIEWS))
def view_greedy_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _psc_graph(spark, sf_dir)
    return _log(g, "view_greedy", int(fixtures.total_space(g) * 0.31), seed=("V:psc",))


@query(sql.greedy(sql.graph("sales_psc", 2, _PUBLISHED, "6000000"), 1, "25000000", "V:psc", score="absolute"))
def warehouse_one_greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Single steps by absolute benefit on the published sizes."""
    return _log(fixtures.published_graph(spark, factor=2.0), "1_greedy", 25_000_000, seed=("V:psc",), score="absolute")


#: What other engines can say of a run as well; the bound on the optimum and the sets looked at are the kernel's own.
SHOWN = ("run", "n_structures", "average_rows", "used_space", "index_share", "stages")


@query(sql.methods(sql.graph("sales_psc", 2, _PUBLISHED, "6000000"), workloads.METHODS, {"25M": "25000000"}, "V:psc"))
def warehouse_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.warehouse(spark).select(*SHOWN)


@query()
def warehouse_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Beside each method's run: a bound on what it is short of the optimum, and the sets looked at."""
    return workloads.warehouse(spark).select("run", "least_ratio", "sets_evaluated")


@query(sql.greedy(sql.graph("sales_psc", 2, freq="zipf"), 1, _SPACE, "V:psc"))
def weighted_one_greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = workloads.measured_graph(spark, sf_dir, "sales_psc", freq="zipf")[0]
    return _log(g, "1_greedy", int(fixtures.total_space(g) * 0.31), seed=("V:psc",))


def _unit_sql(r: int) -> str:
    s, q, e = fixtures.seven_unit_rows()
    values = lambda rows: ", ".join(str(x).replace("True", "true").replace("False", "false") for x in rows)
    g = f"""st AS (SELECT struct_key, view_mask, is_view, CAST(space AS BIGINT) AS space FROM (VALUES {values(s)}) t(struct_key, view_mask, is_view, space)),
q AS (SELECT query_id, CAST(d AS BIGINT) AS default_cost, CAST(f AS BIGINT) AS freq FROM (VALUES {values(q)}) t(query_id, d, f)),
e AS (SELECT struct_key, query_id, CAST(c AS BIGINT) AS cost FROM (VALUES {values(e)}) t(struct_key, query_id, c)
  UNION ALL SELECT struct_key, 1, 100 FROM (VALUES ('V1'), ('V2')) t(struct_key))"""
    return sql.greedy(g, r, "7", order="-b.view_mask")


def _unit(r: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = fixtures.as_graph(spark, fixtures.seven_unit_rows())
        return _log(g, f"{r}_greedy", 7, priority={x.struct_key: -x.view_mask for x in g.structures.collect()})

    return run


for _r in (1, 2, 3):
    QUERIES[f"seven_unit_{_r}_greedy"] = _unit(_r)
    ORACLES[f"seven_unit_{_r}_greedy"] = _unit_sql(_r)


@query("SELECT * FROM (VALUES ('1_greedy', 82, 7), ('2_greedy', 194, 7), ('3_greedy', 226, 7), ('4_greedy', 250, 7), ('inner_greedy', 330, 9), ('optimum_7', 300, 7), ('optimum_9', 400, 9)) t(run, benefit, used_space)")
def seven_unit_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.seven_unit(spark).select("run", F.col("benefit").cast("int").alias("benefit"), F.col("used_space").cast("int").alias("used_space"))


@query("SELECT l AS large, CAST(r AS INTEGER) AS r, CAST(CASE WHEN r = 1 THEN 10 WHEN l / 2.0 > 1 THEN l + 8 ELSE 10 END AS BIGINT) AS benefit, CAST(greatest(10, l + 8) AS BIGINT) AS optimum FROM (SELECT DISTINCT count(*) AS l FROM lineitem GROUP BY l_linenumber), (SELECT unnest([1, 2]) AS r)")
def hidden_index_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A hidden index worth the lines of one line number, for each of them."""
    counted = table(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.count(F.lit(1)).alias("n")).select("n").distinct()
    return workloads.hidden_index_family(spark, tuple(sorted(r.n for r in counted.collect()))).select("large", "r", "benefit", "optimum")


@query("SELECT CAST(r AS INTEGER) AS r, CAST(k AS INTEGER) AS k, true AS at_bound FROM (SELECT unnest([2, 3]) AS r), (SELECT unnest([10, 20, 40]) AS k)")
def tight_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = workloads.tight_family(spark)
    return got.select("r", "k", ((F.col("ratio") >= F.col("finite_bound") - 1e-9) & (F.col("ratio") <= F.col("finite_bound") + 1e-4)).alias("at_bound"))


@query(sql.methods(_G, workloads.METHODS, {"0.31": _SPACE}, "V:psc"))
def sales_psc_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sales(spark, sf_dir).select(*SHOWN)


_STEPS = tuple(m for m in workloads.METHODS if m != "inner_greedy")


def _cubes_sql(cubes: tuple[str, ...], names: tuple[str, ...]) -> str:
    return " UNION ALL ".join(f"SELECT *, '{c}' AS cube FROM ({sql.methods(sql.graph(c, 2), names, {'0.25': sql.share(0.25)})})" for c in cubes)


@query(_cubes_sql(("sales_flags", "docs", "events"), _STEPS))
def measured_cubes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four-dimensional cubes on the given tables."""
    return workloads.measured_cubes(spark, sf_dir, ("sales_flags", "docs", "events"), methods=_STEPS).select(*SHOWN, "cube")


@query(_cubes_sql(("chat", "pages"), workloads.METHODS))
def measured_cubes_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-dimensional cubes on the given tables."""
    return workloads.measured_cubes(spark, sf_dir, ("chat", "pages")).select(*SHOWN, "cube")


@query()
def measured_cubes_inner(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The inner level on the four-dimensional cubes, whose sets of indexes no SQL lays out (2**24 of the top view)."""
    return workloads.measured_cubes(spark, sf_dir, ("sales_flags", "docs", "events"), methods=("inner_greedy",))


_GRID = ("1_greedy", "2_greedy", "3_greedy", "inner_greedy", "two_step", "view_greedy")


def _grid_sql(n: int, only: str) -> str:
    """A statement for each setting of the synthetic cubes."""
    return " UNION ALL ".join(
        f"SELECT split_part(run, '@', 1) AS method, {n} AS n, '{c}' AS cards, CAST({s} AS DOUBLE) AS sparsity, '{f}' AS freq, CAST({b} AS DOUBLE) AS share, * EXCLUDE (run) FROM ({sql.methods(sql.synthetic(n, c, s, f), _GRID, {'x': sql.share(b)})})"
        for c, s, f, b in workloads.settings(only)
    )


def _grid(n: int, only: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        got = workloads.synthetic_grid(spark, (n,), workloads.settings(only), _GRID)
        return got.where("method != 'exhaustive'").select("method", "n", "cards", "sparsity", "freq", "share", *SHOWN[1:])

    return run


for _n in (2, 3):
    for _only in ("cards", "sparsity", "frequency", "budget"):
        QUERIES[f"synthetic_{_only}_{_n}"] = _grid(_n, _only)
        ORACLES[f"synthetic_{_only}_{_n}"] = _grid_sql(_n, _only)


@query()
def synthetic_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two to four dimensions, each setting varied beside the first of the others: r = 1, 2, 3 and the inner level, with the
    ratio to the optimum (two dimensions) or to the bound on it."""
    return workloads.synthetic_grid(spark, (2, 3, 4), methods=("1_greedy", "2_greedy", "3_greedy", "inner_greedy"))


_CHAT, _HALF = sql.graph("chat", 2), "(SELECT greatest(1, CAST(sum(space) AS BIGINT) // 2) FROM st)"


@query(f"SELECT 'exhaustive' AS run, tau FROM ({sql.optimum(_CHAT, _HALF)})" + "".join(f" UNION ALL SELECT '{m}' AS run, tau FROM ({sql.method(_CHAT, m, _HALF)})" for m in ("1_greedy", "2_greedy", "inner_greedy")))
def exhaustive_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = workloads.measured_graph(spark, sf_dir, "chat")[0]
    return select.run_all(g, [(m, m, max(1, fixtures.total_space(g) // 2), {}) for m in ("exhaustive", "1_greedy", "2_greedy", "inner_greedy")]).select("run", "tau")


_CURVE = 10


@query(f"SELECT CAST(r AS INTEGER) AS r, round(1 - exp(-(r - 1.0) / r), 9) AS guarantee, benefit, used_space FROM (" + " UNION ALL ".join(f"SELECT {r} AS r, benefit, used_space FROM ({sql.method(_CHAT, f'{r}_greedy', _HALF)})" for r in range(1, _CURVE + 1)) + ")")
def guarantee_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The proven share for each r, beside what r-greedy gains on the measured conversations at half of the space."""
    g = workloads.measured_graph(spark, sf_dir, "chat")[0]
    space = max(1, fixtures.total_space(g) // 2)
    got = select.run_all(g, [(str(r), f"{r}_greedy", space, {}) for r in range(1, _CURVE + 1)])
    got = got.select(F.col("run").cast("int").alias("r"), F.col("benefit").cast("bigint").alias("benefit"), "used_space")
    return bounds.curve(spark, _CURVE).select("r", F.round("guarantee", 9).alias("guarantee")).join(F.broadcast(got), "r")  # a row for each r


# answering


@query(f"WITH base AS ({_P}), pair AS (SELECT l_partkey, l_suppkey FROM base GROUP BY 1, 2 ORDER BY count(*) DESC, 1, 2 LIMIT 1) SELECT o_custkey, CAST(sum(measure) AS DOUBLE) AS sales FROM base JOIN pair USING (l_partkey, l_suppkey) GROUP BY 1")
def widget_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.widget_slice(spark, sf_dir).withColumn("sales", F.col("sales").cast("double"))


@query(f"WITH base AS ({_P}) SELECT l_partkey, o_custkey, CAST(sum(measure) AS DOUBLE) AS sales FROM base GROUP BY 1, 2")
def part_customer_subcube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.part_customer(spark, sf_dir).withColumn("sales", F.col("sales").cast("double"))


_FLAG_QUERY = SliceQuery(8, 5, {"f": "R", "o": "F"})
_FLAG_SQL = f"WITH base AS ({_F}) SELECT l_linenumber, CAST(sum(measure) AS DOUBLE) AS m_sum, count(measure) AS m_count, CAST(min(measure) AS DOUBLE) AS m_min, CAST(max(measure) AS DOUBLE) AS m_max FROM base WHERE l_returnflag = 'R' AND o_orderstatus = 'F' GROUP BY 1"


def _doubles(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("double") for c in ("m_sum", "m_min", "m_max")})


@query(_FLAG_SQL)
def slice_by_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answered from a stored index copy led by the fixed attributes."""
    df = cubes.sales_flags(spark, sf_dir)
    catalog = materialize.build(df, FLAGS, [(15, ()), (15, (0, 2, 1, 3))], f"{shared(spark)}/{uuid.uuid4().hex}")
    return _doubles(router.answer(spark, catalog, _FLAG_QUERY, {}, structure="I:flon:foln"))


@query(_FLAG_SQL)
def slice_from_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answered from a view that is rolled up from a larger one."""
    df = cubes.sales_flags(spark, sf_dir)
    catalog = materialize.build(df, FLAGS, [(15, ()), (13, ())], f"{shared(spark)}/{uuid.uuid4().hex}")
    return _doubles(router.answer(spark, catalog, _FLAG_QUERY, {}, structure="V:fon"))


@query(_FLAG_SQL)
def slice_from_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _doubles(router.from_raw(cubes.sales_flags(spark, sf_dir), FLAGS, _FLAG_QUERY))


@query(f"WITH base AS ({_P}) SELECT CAST(l_suppkey AS BIGINT) AS request, CAST(sum(measure) AS DOUBLE) AS m_sum, count(*) AS m_count FROM base GROUP BY 1")
def answer_many(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every supplier's sales, asked for in one job."""
    asked = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("request"), F.col("s_suppkey").alias("l_suppkey"))
    view = materialize.view(cubes.sales_psc(spark, sf_dir), PSC, 2)
    return router.answer_many(view, PSC, asked, 0, 2).select("request", F.col("m_sum").cast("double").alias("m_sum"), "m_count")


@query(f"WITH base AS ({_D}) SELECT lang, CAST(sum(measure) AS BIGINT) AS m_sum, count(*) AS m_count FROM base WHERE quality IS NULL GROUP BY 1")
def docs_null_dim_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A null value of a dimension is a value, not "all"."""
    view = materialize.view(cubes.docs(spark, sf_dir), DOCS, 9)
    return router.answer_many(view, DOCS, spark.createDataFrame([(1, None)], "request int, quality int"), 1, 8).select("lang", "m_sum", "m_count")


@query("SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS m_sum, count(*) AS m_count FROM events WHERE event_type = (SELECT min(event_type) FROM events) GROUP BY 1")
def events_daily_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = cubes.events(spark, sf_dir)
    one = table(spark, sf_dir, "events").agg(F.min("event_type")).first()[0]
    return router.from_raw(df, cubes.EVENTS, SliceQuery(4, 1, {"t": one})).select(F.col("day").cast("string").alias("day"), F.col("m_sum").cast("double").alias("m_sum"), "m_count")


@query(f"WITH base AS ({_F}) SELECT l_returnflag, l_linenumber, CAST(sum(measure) AS DOUBLE) AS m_sum, count(*) AS m_count FROM base GROUP BY 1, 2")
def merge_delta_equals_rebuild(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A view of half of the rows, refreshed with the other half."""
    df = cubes.sales_flags(spark, sf_dir)
    half = F.pmod(F.xxhash64(*df.columns), F.lit(2)) == 0
    got = materialize.merge_delta(materialize.view(df.where(half), FLAGS, 9), df.where(~half), FLAGS, 9)
    return got.select("l_returnflag", "l_linenumber", F.col("m_sum").cast("double").alias("m_sum"), "m_count")


@query(f"WITH base AS ({_F}), v AS (SELECT DISTINCT * EXCLUDE (measure) FROM base) SELECT l_returnflag, count(*) AS processed FROM v GROUP BY 1")
def rows_processed_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that a one-attribute key prefix leaves, for each constant, on a stored index."""
    df = cubes.sales_flags(spark, sf_dir)
    catalog = materialize.build(df, FLAGS, [(15, ()), (15, (0, 1, 2, 3))], f"{shared(spark)}/{uuid.uuid4().hex}")
    values = [r[0] for r in df.select("l_returnflag").distinct().collect()]  # a dimension of three values
    got = [(v, router.rows_processed(spark, catalog, SliceQuery(8, 1, {"f": v}), "I:flon:flon")) for v in values]
    return spark.createDataFrame(got, "l_returnflag string, processed long")


@query()
def model_vs_reality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.model_vs_reality(spark, sf_dir, shared(spark), 2)


# operators round the methods


@query(f"WITH base AS ({_F}) SELECT l_returnflag, l_linestatus, o_orderstatus, l_linenumber, CAST(grouping(l_returnflag, l_linestatus, o_orderstatus, l_linenumber) AS BIGINT) AS gid, CAST(sum(measure) AS DOUBLE) AS sum FROM base GROUP BY CUBE (l_returnflag, l_linestatus, o_orderstatus, l_linenumber)")
def cube_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.cube(cubes.sales_flags(spark, sf_dir), FLAGS.columns, "measure").withColumn("sum", F.col("sum").cast("double"))


@query(f"WITH base AS ({_K}) SELECT ship_year, o_orderpriority, c_mktsegment, CAST(grouping(ship_year, o_orderpriority, c_mktsegment) AS BIGINT) AS gid, CAST(sum(measure) AS DOUBLE) AS sum FROM base GROUP BY ROLLUP (ship_year, o_orderpriority, c_mktsegment)")
def rollup_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.rollup(cubes.sales_coarse(spark, sf_dir), ["ship_year", "o_orderpriority", "c_mktsegment"], "measure").withColumn("sum", F.col("sum").cast("double"))


@query(f"WITH base AS ({_K}) SELECT p_brand, s_nationkey, CAST(grouping(p_brand, s_nationkey) AS BIGINT) AS gid, CAST(sum(measure) AS DOUBLE) AS sum FROM base GROUP BY GROUPING SETS ((p_brand), (s_nationkey), ())")
def grouping_sets_coarse(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = aggregates.grouping_sets(cubes.sales_coarse(spark, sf_dir), [["p_brand"], ["s_nationkey"], []], ["p_brand", "s_nationkey"], "measure")
    return got.withColumn("sum", F.col("sum").cast("double"))


@query("SELECT l.event_id, (SELECT r.event_id FROM events r WHERE r.event_type = 'purchase' AND r.user_id = l.user_id AND (r.ts <= l.ts) ORDER BY r.ts DESC, r.event_id DESC LIMIT 1) AS last_purchase FROM events l WHERE l.event_type <> 'purchase'")
def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last purchase of each event's user at or before it."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_purchase"))
    return joins.asof(e.where("event_type <> 'purchase'").select("event_id", "user_id", "ts"), bought, "user_id", "ts", "last_purchase").select("event_id", "last_purchase")


@query("SELECT p.event_id AS purchase, e.event_id FROM events p JOIN events e ON p.user_id = e.user_id AND epoch(e.ts)::BIGINT BETWEEN epoch(p.ts)::BIGINT - 86400 AND epoch(p.ts)::BIGINT WHERE p.event_type = 'purchase' AND e.event_type <> 'purchase'")
def interval_join_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a user did in the day before a purchase."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", rows.nearest_second("ts").alias("at"))
    spans = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", (F.col("at") - 86400).alias("low"), F.col("at").alias("high"))
    return joins.interval(e.where("event_type <> 'purchase'"), spans, "at", "low", "high", 86400, ("user_id",)).select("purchase", "event_id")


@query(f"WITH base AS ({_F}), t AS (SELECT l_returnflag, l_linenumber, CAST(sum(measure) AS DOUBLE) AS sum FROM base GROUP BY 1, 2) SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY l_returnflag ORDER BY sum DESC, l_linenumber) AS INTEGER) AS r FROM t) WHERE r <= 2")
def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = cubes.sales_flags(spark, sf_dir).groupBy("l_returnflag", "l_linenumber").agg(F.sum("measure").cast("double").alias("sum"))
    return aggregates.top_per_group(t, ["l_returnflag"], [F.desc("sum"), F.asc("l_linenumber")], 2)


@query("SELECT * FROM (VALUES ('both', 8), ('one step only', 1), ('two steps only', 1)) t(part, n)")
def setdiff_selections(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _chosen(spark, ONE_STEP), _chosen(spark, TWO_STEP)
    parts = {"both": rows.intersect(a, b), "one step only": rows.minus(a, b), "two steps only": rows.minus(b, a)}
    return materialize.unite([d.agg(F.lit(n).alias("part"), F.count(F.lit(1)).cast("int").alias("n")) for n, d in parts.items()])


@query("SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1")
def json_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cubes.events(spark, sf_dir).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH base AS ({_F}) SELECT l_linestatus, CAST(sum(CASE WHEN l_returnflag = 'R' THEN measure END) AS DOUBLE) AS returned, CAST(sum(CASE WHEN l_returnflag <> 'R' THEN measure END) AS DOUBLE) AS kept FROM base GROUP BY 1")
def filtered_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = aggregates.filtered(cubes.sales_flags(spark, sf_dir), ["l_linestatus"], "measure", {"returned": F.col("l_returnflag") == "R", "kept": F.col("l_returnflag") != "R"})
    return got.select("l_linestatus", F.col("returned").cast("double").alias("returned"), F.col("kept").cast("double").alias("kept"))


@query("SELECT user_id, CAST(day AS VARCHAR) AS day, n, CAST(sum(n) OVER (PARTITION BY user_id ORDER BY day) AS BIGINT) AS running FROM (SELECT user_id, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1, 2)")
def running_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = cubes.events(spark, sf_dir).groupBy("user_id", "day").agg(F.count(F.lit(1)).alias("n"))
    return aggregates.running(n, ["user_id"], ["day"], "n").withColumn("day", F.col("day").cast("string"))


@query(f"WITH base AS ({_P}) SELECT l_suppkey, count(DISTINCT o_custkey) AS n FROM base GROUP BY 1 HAVING count(*) >= 10")
def popular_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = cubes.sales_psc(spark, sf_dir)
    known = aggregates.having(df, ["l_suppkey"], 10).select("l_suppkey")
    return joins.semi(df, known, "l_suppkey").select("l_suppkey", "o_custkey").distinct().groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH base AS ({_F}) SELECT l_returnflag, count(*) AS n FROM base GROUP BY 1")
def salted_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A join whose key has three values: dealt to eight parts each."""
    df = cubes.sales_flags(spark, sf_dir)
    return joins.salted(df, df.select("l_returnflag").distinct(), "l_returnflag", 8).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


# streams


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_running_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts from the stream equal those of the batch."""
    from .. import streaming

    grouped = _event_stream(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return streaming.run_once(grouped, "complete")


@query(f"SELECT event_type, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS m_sum, count(*) AS m_count FROM events GROUP BY 1")
def stream_foreachbatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stored view that batches are merged into."""
    from .. import streaming

    root = f"{shared(spark)}/{uuid.uuid4().hex}"
    rows_ = _event_stream(spark, sf_dir).select("event_type", F.col("value").cast("decimal(18,2)").alias("measure"))
    spec = type(cubes.EVENTS)((("t", "event_type"),))
    rows_.writeStream.foreachBatch(streaming.merge_views(spec, 1, f"{root}/view")).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    got = streaming.current(spark, f"{root}/view")
    return got.select("event_type", F.col("m_sum").cast("double").alias("m_sum"), "m_count")
