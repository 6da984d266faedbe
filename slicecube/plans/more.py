"""Named queries of measures, variants and single operators."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import fixtures, functions, graph, kernel, materialize, objective, router, select, sizing, slicelang, streaming, workloads
from ..operators import aggregates, joins, rows
from ..sources import cubes, table
from . import sql
from .queries import _D, _F, _FLAG_SQL, _G, _P, _SPACE, FLAGS, ONE_STEP, SHOWN, _chosen, _event_stream, _log, _psc_graph, query, shared

_EVENTS = "SELECT event_id, user_id, event_type, CAST(value AS DECIMAL(18,2)) AS v, epoch(ts)::BIGINT AS sec, CAST(CAST(ts AS DATE) AS VARCHAR) AS day FROM events"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select("event_id", "user_id", "event_type", rows.money("value").alias("v"), rows.nearest_second("ts").alias("at"), F.to_date("ts").cast("string").alias("day"))


def _daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).groupBy("event_type", "day").agg(F.count(F.lit(1)).alias("n"))


_DAILY = f"daily AS (SELECT event_type, day, count(*) AS n FROM ({_EVENTS}) GROUP BY 1, 2)"


# measures and variants of the selectors


@query("SELECT * FROM (VALUES ('1_greedy', true), ('2_greedy', true), ('3_greedy', true), ('inner_greedy', true)) t(method, holds)")
def ratio_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On a measured two-dimensional cube, every method's benefit against the optimum at the space it used."""
    from ..bounds import inner, r_greedy

    g = workloads.measured_graph(spark, sf_dir, "chat")[0]
    space = max(1, fixtures.total_space(g) // 2)
    got = select.run_all(g, [(m, m, space, {}) for m in ("1_greedy", "2_greedy", "3_greedy", "inner_greedy")]).collect()
    best = {r.run: r.benefit for r in select.run_all(g, [(r.run, "exhaustive", max(space, r.used_space), {}) for r in got]).collect()}
    floor = {"1_greedy": 0.0, "2_greedy": r_greedy(2), "3_greedy": r_greedy(3), "inner_greedy": inner()}
    return spark.createDataFrame([(r.run, r.benefit >= floor[r.run] * best[r.run] and r.benefit <= best[r.run]) for r in got], "method string, holds boolean")


@query()
def evaluations_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sets looked at by each method on measured cubes of two to four dimensions, beside structures**r."""
    parts = []
    for n, cube in ((2, "chat"), (3, "sales_psc"), (4, "sales_flags")):
        g, _ = workloads.measured_graph(spark, sf_dir, cube)
        m = g.structures.count()
        runs = [(f"{r}_greedy", f"{r}_greedy", fixtures.total_space(g) // 4, {"lazy": False}) for r in (1, 2)] + [("inner_greedy", "inner_greedy", fixtures.total_space(g) // 4, {})]
        bound = F.when(F.col("method") == "1_greedy", float(m)).otherwise(float(m) ** 2)
        parts.append(select.run_all(g, runs).select(F.lit(n).alias("n"), "method", F.lit(m).alias("n_structures"), "stages", "sets_evaluated", (bound * F.col("stages")).alias("stages_by_bound")))
    return materialize.unite(parts)


@query(sql.inner(_G, _SPACE, "V:psc", fill=True))
def inner_greedy_fill_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _psc_graph(spark, sf_dir)
    return _log(g, "inner_greedy", int(fixtures.total_space(g) * 0.31), seed=("V:psc",), grow="fill")


@query("SELECT * FROM (VALUES ('strict', true), ('overshoot', true)) t(budget_rule, holds)")
def budget_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Strict budgets are never passed; the other rule at most doubles them."""
    g = _psc_graph(spark, sf_dir)
    space = int(fixtures.total_space(g) * 0.4)
    got = select.run_all(g, [(b, "2_greedy", space, {"budget": b, "seed": ("V:psc",)}) for b in ("strict", "overshoot")])
    return got.select(F.col("run").alias("budget_rule"), (F.col("used_space") <= F.when(F.col("run") == "strict", space).otherwise(2 * space)).alias("holds"))


@query("SELECT true AS better, true AS mostly_indexes")
def one_step_against_two_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On the published sizes: two fifths less cost than the published two steps, most of the space for indexes."""
    got = workloads.warehouse(spark, ("1_greedy",)).first()
    return spark.createDataFrame([(got.average_rows < 0.61 * 1_182_238, got.index_share > 0.5)], "better boolean, mostly_indexes boolean")


@query(f"WITH {_G}, picked AS (SELECT * FROM st WHERE struct_key IN {tuple(ONE_STEP)}) SELECT count(*) AS bare_indexes FROM picked WHERE NOT is_view AND view_mask NOT IN (SELECT view_mask FROM picked WHERE is_view)")
def closed_selection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selected indexes without their view, on the measured graph."""
    g = _psc_graph(spark, sf_dir)
    return objective.is_closed(g, _chosen(spark, ONE_STEP)).agg(F.count(F.lit(1)).alias("bare_indexes"))


_KINDS, _FEW = ("uniform", "zipf", "subcube", "selective"), ("1_greedy", "2_greedy", "inner_greedy", "view_greedy")


def _kind_sql(kind: str) -> str:
    g = sql.graph("sales_psc", 2, "SELECT * FROM measured", "(SELECT n FROM counted)", kind)
    return f"SELECT *, '{kind}' AS frequencies FROM ({sql.methods(g, _FEW, {'quarter': sql.share(0.25)})})"


@query(f"WITH base AS ({_P}), measured AS MATERIALIZED ({sql.sizes(cubes.PSC)}), counted AS MATERIALIZED (SELECT count(*) AS n FROM base) " + " UNION ALL ".join(map(_kind_sql, _KINDS)))
def frequency_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the methods reach on the measured sales cube as the queries' frequencies change."""
    df = cubes.sales_psc(spark, sf_dir)
    sizes, n = workloads.collected(sizing.exact(df, cubes.PSC)), df.count()
    parts = [workloads.compare(graph.build(spark, cubes.PSC, sizes, n, factor=2.0, freq=k), {"quarter": 0.25}, _FEW).select(*SHOWN, F.lit(k).alias("frequencies")) for k in _KINDS]
    return materialize.unite(parts)


@query()
def tight_against_exhaustive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Random graphs: least ratio of each method to the optimum at its space."""
    out = []
    for seed in range(20):
        g = fixtures.loaded(fixtures.random_rows(seed))
        for m in ("1_greedy", "2_greedy", "3_greedy", "inner_greedy"):
            run = kernel.select(g, m, 3)
            best = kernel.exhaustive(g, max(3, run.used))
            gain = g.tau(g.default) - g.tau(best.now)
            out.append((m, (g.tau(g.default) - g.tau(run.now)) / gain if gain else 1.0))
    return spark.createDataFrame(out, "method string, ratio double").groupBy("method").agg(F.min("ratio").alias("least"), F.avg("ratio").alias("average"))


@query("SELECT CAST(15 AS INTEGER) AS view_mask, count(*) AS rows FROM (SELECT DISTINCT l_returnflag, l_linestatus, o_orderstatus, l_linenumber FROM lineitem JOIN orders ON l_orderkey = o_orderkey)")
def top_view_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stored top view's size is exact where the others are estimated from it."""
    top = cubes.sales_flags(spark, sf_dir).select(*FLAGS.columns).distinct()
    return sizing.from_top(top, FLAGS).where("view_mask = 15").select("view_mask", "rows")


# operators


@query(f"SELECT l_returnflag, CAST(sum(measure) FILTER (WHERE l_linestatus = 'F') AS DOUBLE) AS F, CAST(sum(measure) FILTER (WHERE l_linestatus = 'O') AS DOUBLE) AS O FROM ({_F}) GROUP BY 1")
def pivot_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = aggregates.pivot(cubes.sales_flags(spark, sf_dir), "l_returnflag", "l_linestatus", ["F", "O"], "measure")
    return got.select("l_returnflag", F.col("F").cast("double").alias("F"), F.col("O").cast("double").alias("O"))


@query(f"WITH {_DAILY} SELECT event_type, quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90 FROM daily GROUP BY 1")
def percentiles_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.percentiles(_daily(spark, sf_dir), ["event_type"], "n", [0.5, 0.9])


@query(f"WITH {_DAILY} SELECT event_type, day, n, CAST(row_number() OVER w AS INTEGER) AS row_number, CAST(rank() OVER (PARTITION BY event_type ORDER BY n DESC) AS INTEGER) AS n_rank, CAST(dense_rank() OVER (PARTITION BY event_type ORDER BY n DESC) AS INTEGER) AS n_dense FROM daily WINDOW w AS (PARTITION BY event_type ORDER BY n DESC, day)")
def ranks_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = _daily(spark, sf_dir)
    first = aggregates.ranked(d, ["event_type"], [F.desc("n"), F.asc("day")]).drop("rank", "dense_rank").withColumnRenamed("row_number", "r1")
    return aggregates.ranked(first, ["event_type"], [F.desc("n")]).select("event_type", "day", "n", F.col("r1").alias("row_number"), F.col("rank").alias("n_rank"), F.col("dense_rank").alias("n_dense"))


@query(f"WITH {_DAILY} SELECT event_type, day, n, lag(n) OVER w AS before, lead(n) OVER w AS after FROM daily WINDOW w AS (PARTITION BY event_type ORDER BY day)")
def change_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.change(_daily(spark, sf_dir), ["event_type"], "day", "n")


@query(f"WITH {_DAILY} SELECT event_type, day, n, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM daily")
def sliding_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.sliding(_daily(spark, sf_dir), ["event_type"], ["day"], "n", 6)


@query(f"WITH e AS ({_EVENTS}) SELECT event_id, CAST(sum(v) OVER (PARTITION BY user_id ORDER BY sec RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS DOUBLE) AS trailing FROM e")
def trailing_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.trailing(_events(spark, sf_dir), ["user_id"], "at", "v", 604_800).select("event_id", F.col("trailing").cast("double").alias("trailing"))


@query(f"WITH {_DAILY} SELECT event_type, day, first_value(n) OVER w AS first, last_value(n) OVER w AS last, nth_value(n, 2) OVER w AS second FROM daily WINDOW w AS (PARTITION BY event_type ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def edges_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.edges(_daily(spark, sf_dir), ["event_type"], ["day"], "n").select("event_type", "day", "first", "last", "second")


@query(f"WITH {_DAILY} SELECT event_type, day, n / sum(n) OVER (PARTITION BY event_type) AS share FROM daily")
def shares_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.shares(_daily(spark, sf_dir), ["event_type"], "n").select("event_type", "day", "share")


@query(f"WITH {_DAILY} SELECT event_type, min(day) AS day, any_value(n) AS n FROM daily d WHERE n = (SELECT min(n) FROM daily x WHERE x.event_type = d.event_type) GROUP BY 1")
def quietest_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = _daily(spark, sf_dir).withColumn("by", F.struct("n", "day"))
    return aggregates.argmin(d, ["event_type"], "day", "by").select("event_type", "day", F.col("by.n").alias("n"))


@query(f"SELECT l_linenumber, string_agg(DISTINCT l_returnflag, ',' ORDER BY l_returnflag) AS flags FROM ({_F}) GROUP BY 1")
def collected_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.collected(cubes.sales_flags(spark, sf_dir), ["l_linenumber"], "l_returnflag").select("l_linenumber", F.array_join("l_returnflag", ",").alias("flags"))


@query(f"SELECT l_linestatus, true AS near FROM ({_F}) GROUP BY 1")
def merged_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketches of a finer view, merged, against the exact count."""
    lines = cubes.sales_flags(spark, sf_dir).select("l_linestatus", "l_returnflag", "measure")
    fine = aggregates.sketches(lines, ["l_linestatus", "l_returnflag"], ["measure"])
    exact = lines.select("l_linestatus", "measure").distinct().groupBy("l_linestatus").agg(F.count(F.lit(1)).alias("exact"))
    return aggregates.merged_distinct(fine, ["l_linestatus"]).join(exact, "l_linestatus").select("l_linestatus", (F.abs(F.col("n") - F.col("exact")) <= 0.05 * F.col("exact") + 2).alias("near"))


@query(f"SELECT l_returnflag, CAST(sum(measure) AS DOUBLE) AS sum, count(*) AS n, CAST(sum(measure) AS DOUBLE) / count(*) AS mean FROM ({_F}) GROUP BY 1")
def merged_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """States of a finer grouping merged into a coarser one; the mean comes from them."""
    fine = aggregates.states(cubes.sales_flags(spark, sf_dir).withColumn("measure", F.col("measure").cast("decimal(12,4)")), ["l_returnflag", "l_linenumber"], "measure")
    got = aggregates.merge(fine, ["l_returnflag"])
    return got.select("l_returnflag", F.col("sum").cast("double").alias("sum"), "n", (F.col("sum").cast("double") / F.col("n")).alias("mean"))


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_name, '^[a-m]') ORDER BY p_partkey LIMIT 20 OFFSET 5")
def pattern_page(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = rows.pattern(table(spark, sf_dir, "part").select("p_partkey", "p_name"), "p_name", "%a%", "^[a-m]")
    return rows.page(got, 5, 20, "p_partkey")


@query("SELECT CAST(CASE WHEN n_chars < 500 THEN 0 WHEN n_chars < 2000 THEN 1 WHEN n_chars < 8000 THEN 2 ELSE 3 END AS INTEGER) AS band, count(*) AS n FROM documents GROUP BY 1")
def length_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").groupBy(rows.band("n_chars", [500, 2000, 8000]).alias("band")).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT l_linenumber, count(*) AS n FROM ({_F}) WHERE l_returnflag = 'R' AND l_linenumber BETWEEN 2 AND 4 GROUP BY 1")
def prefix_range_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equality on a key's first attribute and a range on the next, from a stored index."""
    catalog = materialize.build(cubes.sales_flags(spark, sf_dir), FLAGS, [(15, ()), (15, (0, 3, 1, 2))], f"{shared(spark)}/{uuid.uuid4().hex}")
    stored = spark.read.parquet(catalog.items["I:flon:fnlo"]["path"])
    return rows.prefix_range(stored, {"l_returnflag": "R"}, "l_linenumber", 2, 4).groupBy("l_linenumber").agg(F.sum("m_count").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus IN ('F', 'O') GROUP BY 1")
def dimension_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = rows.in_list(table(spark, sf_dir, "orders"), "o_orderstatus", ["F", "O"]).select(F.col("o_custkey").alias("c_custkey"))
    return joins.dimension(o, table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), "c_custkey").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(*) AS n FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def customers_without_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, o = table(spark, sf_dir, "customer").select("c_custkey"), table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return joins.anti(c, o, "c_custkey").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT lang, count(*) AS n, count(quality) AS labelled FROM ({_D}) GROUP BY 1")
def left_join_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cubes.docs(spark, sf_dir).groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.count("quality").alias("labelled"))


@query(f"WITH {_G} SELECT CAST(a.view_mask AS INTEGER) AS view_mask, a.struct_key || ',' || b.struct_key AS keys, a.space + b.space AS space FROM st a JOIN st b ON a.view_mask = b.view_mask AND a.struct_key < b.struct_key WHERE NOT a.is_view AND NOT b.is_view")
def index_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of indexes of one view of the measured cube, with the space of both."""
    members = _psc_graph(spark, sf_dir).structures.where("not is_view")
    space = members.groupBy("view_mask").agg((2 * F.max("space")).alias("space"))  # all indexes of a view are as large
    return joins.combinations(members, "view_mask", "struct_key", 2).join(F.broadcast(space), "view_mask").select("view_mask", F.array_join("keys", ",").alias("keys"), "space")


@query("SELECT query_id, CAST(g AS INTEGER) AS group_mask, CAST(s AS INTEGER) AS select_mask FROM (SELECT q AS query_id, (CASE WHEN q % 3 = 1 THEN 1 ELSE 0 END) + (CASE WHEN q // 3 = 1 THEN 2 ELSE 0 END) AS g, (CASE WHEN q % 3 = 2 THEN 1 ELSE 0 END) + (CASE WHEN q // 3 = 2 THEN 2 ELSE 0 END) AS s FROM (SELECT unnest(range(9)) AS q))")
def slice_queries_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table function, called from SQL."""
    functions.register(spark)
    return spark.sql("SELECT * FROM slice_queries(2)")


@query("SELECT * FROM (VALUES ('0,1,2'), ('0,2,1'), ('1,0,2'), ('1,2,0'), ('2,0,1'), ('2,1,0')) t(key)")
def key_orders_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    functions.register(spark)
    return spark.sql("SELECT array_join(transform(key_order, x -> cast(x AS string)), ',') AS key FROM key_orders(7)")


@query("SELECT true AS same")
def occupancy_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The vectorized function equals the built-in expression."""
    df = spark.range(1, 200).select((F.col("id") * 7).cast("double").alias("c"), (F.col("id") * 3).cast("double").alias("n"))
    worst = df.select(F.abs(functions.occupancy("c", "n") - sizing.occupied(F.col("c"), F.col("n"))).alias("d")).agg(F.max("d").alias("d"))
    return worst.select((F.col("d") < 1e-6).alias("same"))


@query("SELECT l_returnflag, CAST(sum(n) AS BIGINT) AS n FROM (SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY 1) GROUP BY 1")
def sql_over_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Plain SQL over a registered table."""
    name = f"lines_{uuid.uuid4().hex}"
    table(spark, sf_dir, "lineitem").select("l_returnflag").createOrReplaceTempView(name)
    return spark.sql(f"SELECT l_returnflag, count(*) AS n FROM {name} GROUP BY l_returnflag")


@query(f"SELECT l_partkey, CAST(sum(measure) AS DOUBLE) AS sales FROM ({_P}) GROUP BY 1 ORDER BY sales DESC, l_partkey LIMIT 10")
def top_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A top-k report."""
    got = cubes.sales_psc(spark, sf_dir).groupBy("l_partkey").agg(F.sum("measure").cast("double").alias("sales"))
    return rows.top_k(got, 10, F.desc("sales"), "l_partkey")


# streams


def _timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _event_stream(spark, sf_dir).select("event_id", "user_id", "event_type", "ts")


@query("SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = streaming.tumbling(_timed(spark, sf_dir).withColumn("one", F.lit(1)), "ts", "1 day", ["event_type"], "one", "60 days")
    return streaming.run_once(cells, "complete").select(F.to_date("start").cast("string").alias("day"), "event_type", "n")


@query("SELECT CAST(sum(4) AS BIGINT) AS n FROM events")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A day-long window every six hours holds each event four times."""
    cells = streaming.sliding(_timed(spark, sf_dir).withColumn("one", F.lit(1)), "ts", "1 day", "6 hours", ["event_type"], "one", "60 days")
    return streaming.run_once(cells, "complete").agg(F.sum("n").alias("n"))


@query("WITH t AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events) SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions FROM t GROUP BY 1")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = _timed(spark, sf_dir).select("user_id", "ts")
    got = streaming.run_stored(streaming.session(events, "ts", "6 hours", ["user_id"], "60 days"), f"{shared(spark)}/{uuid.uuid4().hex}", "complete")
    return got.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same files twice count once."""
    both = _timed(spark, sf_dir).select("event_id", "ts")
    both = both.union(_timed(spark, sf_dir).select("event_id", "ts"))
    got = streaming.run_stored(streaming.dedup(both, "ts", "event_id", "60 days").select("event_id"), f"{shared(spark)}/{uuid.uuid4().hex}")
    return got.agg(F.count("event_id").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM events LEFT JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_enrich(spark: SparkSession, sf_dir: str) -> DataFrame:
    dim = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return streaming.run_once(streaming.enrich(_timed(spark, sf_dir), dim, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")


@query("SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def stream_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views and what was bought within a day."""
    a = _timed(spark, sf_dir).where("event_type = 'view'").select("user_id", F.col("ts").alias("seen"))
    b = _timed(spark, sf_dir).where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"))
    got = streaming.pairs(a, b, "user_id", "seen", "bought", "1 day", "60 days").select("seen", "bought")
    return streaming.run_once(got, "append").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running totals kept as arbitrary state."""
    cells = streaming.running_cells(_event_stream(spark, sf_dir).select("event_type", "value"), "event_type", "value")
    return streaming.run_once(cells, "update").groupBy("event_type").agg(F.max("n").alias("n"))


# cubes of up to six dimensions


@query()
def synthetic_to_six(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cubes by formula of one to six dimensions at a tenth of the whole space: r = 1, 2, 3, the inner level and the baselines."""
    parts = []
    for n in range(1, 7):
        g = fixtures.synthetic_graph(spark, n)
        methods = ("1_greedy", "2_greedy", "3_greedy", "inner_greedy", "two_step", "view_greedy")
        parts.append(workloads.compare(g, {"tenth": max(1, fixtures.total_space(g) // 10)}, methods).withColumn("n", F.lit(n)))
    return materialize.unite(parts)


@query()
def sales_coarse_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The six-dimensional cube measured on the sales tables."""
    g, _ = workloads.measured_graph(spark, sf_dir, "sales_coarse")
    return workloads.compare(g, {"tenth": fixtures.total_space(g) // 10}, ("1_greedy", "2_greedy", "inner_greedy", "two_step", "view_greedy"))


@query(_FLAG_SQL)
def slice_by_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A slice written as text, answered from the cheapest of several stored structures."""
    df = cubes.sales_flags(spark, sf_dir)
    asked = slicelang.parse("n | f='R', o='F'", FLAGS)
    catalog = materialize.build(df, FLAGS, [(15, ()), (13, ()), (13, (0, 2, 3)), (5, ())], f"{shared(spark)}/{uuid.uuid4().hex}")
    sizes = {r.view_mask: r.rows for r in sizing.exact(df, FLAGS).collect()}  # 2**n rows
    return router.answer(spark, catalog, asked, sizes).withColumns({c: F.col(c).cast("double") for c in ("m_sum", "m_min", "m_max")})


# operators of the last rows of the inventory


@query("SELECT coalesce(a.event_type, b.event_type) AS event_type, a.n AS n_small, b.n AS n_large FROM (SELECT event_type, count(*) AS n FROM events WHERE value < 20 GROUP BY 1) a FULL JOIN (SELECT event_type, count(*) AS n FROM events WHERE value > 150 GROUP BY 1) b ON a.event_type = b.event_type")
def join_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    counted = lambda rows_, name: rows_.groupBy("event_type").agg(F.count(F.lit(1)).alias(name))
    return joins.full(counted(e.where("value < 20"), "n_small"), counted(e.where("value > 150"), "n_large"), "event_type")


@query("SELECT r.r_name, e.event_type FROM region r CROSS JOIN (SELECT DISTINCT event_type FROM events) e")
def join_cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joins.cross(table(spark, sf_dir, "region").select("r_name"), table(spark, sf_dir, "events").select("event_type").distinct())


@query("SELECT doc_id FROM documents WHERE (coalesce(lang = 'en', false) OR text IS NULL) AND NOT coalesce(n_chars < 200, false)")
def filter_boolean(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    return d.where(rows.all_of(rows.any_of(F.col("lang") == "en", F.col("text").isNull()), rows.none_of(F.col("n_chars") < 200))).select("doc_id")


@query("SELECT o_orderpriority, min(o_orderstatus) AS least, max(o_orderstatus) AS greatest FROM orders GROUP BY 1")
def aggregate_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.extremes(table(spark, sf_dir, "orders"), ["o_orderpriority"], "o_orderstatus")


@query("SELECT event_type, k, CAST(2 * v AS DOUBLE) AS v FROM (SELECT event_type, unnest(['count', 'least']) AS k, unnest([CAST(count(*) AS DOUBLE), CAST(min(value) AS DOUBLE)]) AS v FROM events GROUP BY 1)")
def scalar_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures by name: built, changed and taken apart again."""
    got = table(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).cast("double").alias("n"), F.min("value").cast("double").alias("low"))
    m = got.select("event_type", rows.scaled(rows.named(count=F.col("n"), least=F.col("low")), 2.0).alias("m"))
    return m.select("event_type", F.explode("m").alias("k", "v"))


@query("SELECT event_type, count(*) AS n FROM events WHERE value > 10 GROUP BY 1")
def stream_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A filtered stream appended to Parquet."""
    root = f"{shared(spark)}/{uuid.uuid4().hex}"
    streaming.start(_event_stream(spark, sf_dir).where("value > 10").select("event_type"), "parquet", f"{root}/state", path=f"{root}/rows").awaitTermination()
    return spark.read.parquet(f"{root}/rows").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def first_growth(g) -> DataFrame:
    """What grow_view needs before anything is chosen."""
    asked = g.queries.select("query_id", "freq", F.col("default_cost").alias("now"))
    kinds = g.structures.select("view_mask", "struct_key", "is_view", "space")
    return g.edges.select("struct_key", "query_id", "cost").join(kinds, "struct_key").join(asked, "query_id")


@query()
def grown_views_psc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each view of the measured cube grown on its own; the best per space is the inner level's first choice."""
    return functions.grow_view(first_growth(_psc_graph(spark, sf_dir)))
