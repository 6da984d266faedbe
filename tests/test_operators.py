"""Operators on small frames whose answers are plain, with nulls and hot keys; streams against batches; reports."""

import pytest
from pyspark.sql import functions as F

from slicecube import fixtures, functions, kernel, materialize, report, streaming
from slicecube.model import CubeSpec
from slicecube.operators import aggregates, joins, rows
from slicecube.plans import more, queries


def test_salted_join_keeps_every_row(spark):
    fact = spark.createDataFrame([("hot", i) for i in range(50)] + [("cold", 1), (None, 2)], "k string, v int")
    other = spark.createDataFrame([("hot", "x"), ("hot", "y"), ("cold", "z")], "k string, w string")
    got = joins.salted(fact, other, "k", 4)
    assert got.count() == fact.join(other, "k").count() == 101


def test_interval_join_equals_its_definition(spark):
    p = spark.createDataFrame([(i, i * 7 % 100) for i in range(60)], "id int, at long")
    s = spark.createDataFrame([(1, 0, 30), (2, 25, 25), (3, 90, 250), (4, 60, 50)], "span int, low long, high long")
    want = p.crossJoin(s).where("at between low and high").select("id", "span")
    got = joins.interval(p, s, "at", "low", "high", 20).select("id", "span")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_asof_takes_the_last_value_at_or_before(spark):
    left = spark.createDataFrame([("a", 5), ("a", 1), ("b", 9), (None, 3)], "k string, t int")
    right = spark.createDataFrame([("a", 2, "two"), ("a", 5, "five"), ("a", 9, None), ("b", 10, "ten")], "k string, t int, v string")
    got = {(r.k, r.t): r.v for r in joins.asof(left, right, "k", "t", "v").collect()}
    assert got == {("a", 5): "five", ("a", 1): None, ("b", 9): None, (None, 3): None}


def test_states_merge_to_the_direct_result(spark):
    df = spark.createDataFrame([(i % 3, i % 5, float(i)) for i in range(40)], "a int, b int, m double")
    direct = aggregates.states(df, ["a"], "m").withColumn("var", aggregates.variance()).orderBy("a").collect()
    merged = aggregates.merge(aggregates.states(df, ["a", "b"], "m"), ["a"]).withColumn("var", aggregates.variance()).orderBy("a").collect()
    assert direct == merged
    assert [round(r.var, 9) for r in direct] == [round(r[0], 9) for r in df.groupBy("a").agg(F.var_samp("m")).orderBy("a").select("var_samp(m)").collect()]


def test_hash_sample_is_the_same_in_any_partitioning(spark):
    df = spark.range(2000)
    a = rows.hash_sample(df, ["id"], 10)
    b = rows.hash_sample(df.repartition(7), ["id"], 10)
    assert sorted(a.collect()) == sorted(b.collect()) and 120 < a.count() < 290


def test_set_operations_keep_or_drop_repeats(spark):
    a, b = spark.createDataFrame([(1,), (1,), (2,)], "x int"), spark.createDataFrame([(1,), (3,)], "x int")
    assert rows.intersect(a, b, every=True).count() == rows.intersect(a, b).count() == 1
    assert rows.minus(a, b, every=True).count() == 2 and rows.minus(a, b).count() == 1
    assert rows.distinct(rows.union(a, b)).count() == 3


def test_replayed_batches_leave_the_view_as_it_is(spark, tmp_path):
    spec = CubeSpec((("k", "k"),))
    root = f"file://{tmp_path}/view"
    merge = streaming.merge_views(spec, 1, root)
    one = spark.createDataFrame([("a", 1), ("b", 2)], "k string, measure long")
    two = spark.createDataFrame([("a", 10), ("c", 3)], "k string, measure long")
    for n, batch in ((0, one), (1, two), (1, two)):
        merge(batch, n)
    got = {r.k: (r.m_sum, r.m_count) for r in streaming.current(spark, root).collect()}
    assert got == {"a": (11, 2), "b": (2, 1), "c": (3, 1)}


def test_late_rows_are_dropped(spark, tmp_path):
    folder = f"{tmp_path}/in"  # a batch drops what is behind the watermark of the batch before it
    for k, rows_ in enumerate(([("2024-01-01 00:00:00", 1), ("2024-01-10 00:00:00", 1)], [("2024-01-10 01:00:00", 1)], [("2024-01-01 01:00:00", 1)], [("2024-01-20 00:00:00", 1)])):
        spark.createDataFrame(rows_, "ts string, m int").select(F.to_timestamp("ts").alias("ts"), "m").coalesce(1).write.mode("append").parquet(f"{folder}/{k}")
    df = spark.readStream.schema("ts timestamp, m int").option("maxFilesPerTrigger", 1).parquet(f"{folder}/*")
    got = streaming.run_once(streaming.tumbling(df, "ts", "1 day", [], "m", "1 day"), "append")
    assert {str(r.start)[:10]: r.n for r in got.collect()}["2024-01-01"] == 1


def test_report_files(spark, tmp_path):
    df = spark.createDataFrame([(1, "V:a", 5, 1, 1)], "stage int, struct_keys string, set_benefit long, set_space long, used_space long")
    for fmt in ("csv", "json"):
        report.export(df, f"file://{tmp_path}/{fmt}", fmt)
    assert spark.read.json(f"file://{tmp_path}/json").count() == spark.read.option("header", True).csv(f"file://{tmp_path}/csv").count() == 1
    assert "V:a" in report.text(df)


def test_bucketed_table_joins_without_a_shuffle(spark):
    df = spark.range(100).select("id", (F.col("id") % 7).alias("k"))
    for name in ("bucketed_a", "bucketed_b"):
        materialize.write_bucketed(df, name, 4, ["id"])
    plan = spark.table("bucketed_a").hint("merge").join(spark.table("bucketed_b"), "id")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    for name in ("bucketed_a", "bucketed_b"):
        spark.sql(f"DROP TABLE {name}")


def test_grown_views_hold_the_first_choice(spark, tiny):
    """The best grown view per space is what the inner-level selector takes first."""
    g = queries._psc_graph(spark, tiny)
    grown = functions.grow_view(more.first_growth(g)).collect()
    assert len(grown) == 8
    best = max(grown, key=lambda r: r.benefit / r.space)
    loaded = kernel.load(
        [(r.struct_key, r.view_mask, r.is_view, r.space) for r in g.structures.collect()], [(r.query_id, r.default_cost, r.freq) for r in g.queries.collect()],
        [(r.struct_key, r.query_id, r.cost) for r in g.edges.collect()],
    )
    first = kernel.inner_greedy(loaded, fixtures.total_space(g)).log[0]
    assert first["benefit"] == best.benefit and sorted(first["keys"]) == sorted(best.struct_keys)


def test_products_of_options_are_bounded(spark):
    a, b = spark.range(3).toDF("a"), spark.range(2).toDF("b")
    assert joins.cross(a, b).count() == 6
    with pytest.raises(ValueError):
        joins.cross(a, b, most=2)


def test_conditions_with_unknowns(spark):
    df = spark.createDataFrame([(1, None), (None, 2), (None, None), (5, 5)], "a int, b int")
    some, every, none = ([(r.a, r.b) for r in df.where(f(F.col("a") < 3, F.col("b") > 1)).collect()] for f in (rows.any_of, rows.all_of, rows.none_of))
    assert some == [(1, None), (None, 2), (5, 5)] and every == [] and none == [(None, None)]
