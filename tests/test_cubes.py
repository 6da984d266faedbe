"""Spark side: lattice, sizes, graph, selectors, materialized answers and the text form."""

import itertools

import pytest
from pyspark.sql import functions as F

from slicecube import advisor, fixtures, graph, kernel, lattice, materialize, objective, router, select, sizing, slicelang, workloads
from slicecube.model import CubeSpec, SliceQuery
from slicecube.sources import cubes


def test_counts_of_the_lattice(spark):
    for n in (1, 2, 3, 4):
        spec = fixtures.synthetic_spec(n)
        v = lattice.views(spark, spec)
        assert v.count() == 2**n
        assert lattice.slice_queries(spark, spec).count() == 3**n
        got = lattice.problem_size(spark, n).where(F.col("n") == n).first()
        assert lattice.indexes(v, spec, "fat").count() == got.n_fat
        assert lattice.indexes(v, spec, "all").count() == got.n_all


def test_worked_average_costs(spark):
    g = fixtures.published_graph(spark)
    from slicecube.plans.queries import ONE_STEP, TWO_STEP

    average = lambda keys: objective.average_cost(g, spark.createDataFrame([(k,) for k in keys], "struct_key string")).first()[0]
    assert average(TWO_STEP) == pytest.approx(1_182_238, abs=1)
    assert average(ONE_STEP) == pytest.approx(707_881, abs=1)
    assert g.structures.agg(F.sum("space")).first()[0] == 81_020_001


def test_one_step_beats_two_steps_on_the_published_sizes(spark):
    got = {r.method: r for r in workloads.warehouse(spark, ("1_greedy", "two_step", "inner_greedy")).collect()}
    assert got["1_greedy"].average_rows < 0.61 * 1_182_238
    assert got["1_greedy"].average_rows < got["two_step"].average_rows
    assert 0.6 < got["1_greedy"].index_share < 0.8


def test_stages_as_dataframes_agree_with_the_kernel(spark, tiny):
    g, _ = workloads.measured_graph(spark, tiny, "chat")
    space = fixtures.total_space(g) // 2
    for r in (1, 2):
        log = select.run_all(g, [("x", f"{r}_greedy", space, {})], log=True).orderBy("stage").collect()
        assert [x["keys"] for x in select.r_greedy_stages(g, space, r)] == [x.struct_keys.split(",") for x in log]


def test_sizes_agree(spark, tiny):
    df = cubes.sales_flags(spark, tiny)
    one = {tuple(r) for r in sizing.exact(df, cubes.FLAGS).collect()}
    assert one == {tuple(r) for r in sizing.exact_by_rollup(df, cubes.FLAGS).collect()}
    top = sizing.from_top(df.select(*cubes.FLAGS.columns).distinct(), cubes.FLAGS)
    assert dict(map(tuple, top.collect()))[15] == dict(one)[15]


def test_null_is_a_value_of_a_dimension(spark):
    spec = CubeSpec((("a", "a"), ("b", "b")))
    df = spark.createDataFrame([(1, None, 5), (1, "x", 7), (None, None, 1), (None, None, 2)], "a int, b string, measure long")
    assert dict(map(tuple, sizing.exact(df, spec).collect())) == {0: 1, 1: 2, 2: 2, 3: 3}
    cells = materialize.cube(df, spec)
    assert cells.groupBy("view_mask").count().orderBy("view_mask").collect() == [(0, 1), (1, 2), (2, 2), (3, 3)]


@pytest.mark.parametrize("nulls", [False, True])
def test_every_slice_from_every_structure(spark, tmp_path, nulls):
    spec = CubeSpec((("a", "a"), ("b", "b"), ("c", "c")))
    rows = [(i % 3 if not (nulls and i % 7 == 0) else None, f"b{i % 4}", i % 5, i) for i in range(60)]
    df = spark.createDataFrame(rows, "a int, b string, c int, measure long").persist()
    catalog = materialize.build(df, spec, [(7, ()), (7, (2, 0, 1)), (7, (1, 0, 2)), (3, ()), (3, (1, 0)), (0, ())], f"file://{tmp_path}/cat")
    sizes = dict(map(tuple, sizing.exact(df, spec).collect()))
    constants = {"a": None if nulls else 1, "b": "b2", "c": 99}
    for group, fixed in itertools.product(range(8), range(8)):
        if group & fixed:
            continue
        q = SliceQuery(group, fixed, {n: constants[n] for i, n in enumerate(spec.names) if fixed >> i & 1})
        want = sorted(map(str, router.from_raw(df, spec, q).collect()))
        for key, x in catalog.items.items():
            if q.need & ~x["mask"] == 0:
                assert sorted(map(str, router.answer(spark, catalog, q, sizes, structure=key).collect())) == want, (group, fixed, key)
    q = SliceQuery(2, 4, {"c": 3})
    p = router.plan(catalog, q, sizes, 60)
    assert p["struct_key"] == "I:abc:cab" and p["prefix"] == (2,)
    assert router.rows_processed(spark, catalog, q, p["struct_key"]) == df.where("c = 3").select("a", "b", "c").distinct().count()
    assert "key prefix used: c" in router.explain(catalog, q, sizes, 60)


def test_index_scan_gets_the_equality(spark, tmp_path):
    df = spark.range(1000).select((F.col("id") % 50).cast("int").alias("a"), F.col("id").alias("b"), F.lit(1).cast("long").alias("measure"))
    spec = CubeSpec((("a", "a"), ("b", "b")))
    catalog = materialize.build(df, spec, [(3, ()), (3, (0, 1))], f"file://{tmp_path}/cat")
    plan = router.answer(spark, catalog, SliceQuery(2, 1, {"a": 7}), {}, structure="I:ab:ab")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(a), EqualTo(a,7)]" in plan


def test_text_form():
    spec = CubeSpec((("p", "p"), ("s", "s"), ("c", "c")))
    q = slicelang.parse("c | p=12, s='a''b'", spec)
    assert (q.group_mask, q.select_mask, q.constants) == (4, 3, {"p": 12, "s": "a'b"})
    assert slicelang.parse(slicelang.show(q, spec), spec) == q
    assert slicelang.parse("|", spec).need == 0
    for bad in ("x |", "p | p=1", "c | p>1"):
        with pytest.raises(ValueError):
            slicelang.parse(bad, spec)


def test_given_graphs_are_checked(spark):
    s, q, e = fixtures.seven_unit_rows()
    with pytest.raises(ValueError, match="without a view"):
        fixtures.as_graph(spark, ([x for x in s if x[0] != "V2"], q, e))
    with pytest.raises(ValueError, match="edges to nothing"):
        fixtures.as_graph(spark, (s, q[:5], e))


def test_dominated_structures_change_nothing(spark):
    g = graph.build(spark, cubes.PSC, fixtures.published_sizes(spark), 6_000_000, "all", factor=2.0)
    pruned = graph.prune_dominated(g)
    assert pruned.structures.count() < g.structures.count()
    tau = lambda x: select.run_all(x, [("x", "1_greedy", 25_000_000, {"seed": ("V:psc",)})]).first().tau
    assert tau(g) == tau(pruned)


def test_advice_end_to_end(spark, tiny):
    log = advisor.recommend(cubes.sales_flags(spark, tiny), cubes.FLAGS, 400, "inner_greedy").collect()
    assert log and all(a.tau_after >= b.tau_after for a, b in zip(log, log[1:], strict=False))


def test_methods_stay_under_the_bound(spark):
    got = workloads.synthetic_grid(spark, (2,), [("equal10", 0.5, "uniform", 0.5)]).collect()
    assert all(0 < r.least_ratio <= 1 + 1e-9 for r in got)
    g = fixtures.loaded(fixtures.random_rows(3))
    assert kernel.select(g, "nothing", 1).used == 0


def test_zipf_on_thirty_six_million_lines(spark):
    """Sums of costs by frequency pass 64 bits; averages equal those of whole numbers in Python."""
    spec = cubes.PSC
    rows = {0: 1, 1: 1_200_000, 2: 60_000, 3: 35_458_380, 4: 899_940, 5: 35_961_060, 6: 35_212_260, 7: 35_999_880}
    g = graph.build(spark, spec, spark.createDataFrame(list(rows.items()), "view_mask int, rows long"), 36_000_000, factor=2.0, freq="zipf")
    got = {r.method: r for r in workloads.compare(g, {"quarter": 0.25}, ("1_greedy", "2_greedy", "inner_greedy", "view_greedy", "nothing")).collect()}
    asked = [(q, 10**6 // (q + 1)) for q in range(27)]
    assert sum(72_000_000 * 10**6 * f for _, f in asked) > 2**64
    assert got["nothing"].average_rows == 72_000_000 and got["nothing"].used_space == 0
    assert got["view_greedy"].average_rows > got["1_greedy"].average_rows > 0
    for method in ("1_greedy", "2_greedy", "inner_greedy", "view_greedy"):
        run = kernel.select(select._loaded(select._packed(g).toPandas()), method, int(0.25 * fixtures.total_space(g)))
        cheapest = [int(c) for c in run.now]
        assert got[method].average_rows == pytest.approx(sum(c * f for c, (_, f) in zip(cheapest, asked, strict=True)) / sum(f for _, f in asked) / 1e6, rel=1e-12)
        assert 0 < got[method].least_ratio <= 1


def test_log_of_thirty_six_million_lines(spark):
    """A run's log holds sums past 64 bits as decimals, and bigints where they fit."""
    from slicecube.plans import queries

    rows = {0: 1, 1: 1_200_000, 2: 60_000, 3: 35_458_380, 4: 899_940, 5: 35_961_060, 6: 35_212_260, 7: 35_999_880}
    for freq, kind in (("zipf", "decimal(38,0)"), ("uniform", "bigint")):
        g = graph.build(spark, cubes.PSC, spark.createDataFrame(list(rows.items()), "view_mask int, rows long"), 36_000_000, factor=2.0, freq=freq)
        got = queries._log(g, "1_greedy", 56_000_000, seed=("V:psc",))
        assert dict(got.dtypes)["tau_after"] == dict(got.dtypes)["set_benefit"] == kind
        log = got.orderBy("stage").collect()
        assert all(r.set_benefit > 0 for r in log) and (freq == "uniform" or log[0].tau_after > 2**63)
        assert all(a.tau_after - b.set_benefit == b.tau_after for a, b in zip(log, log[1:], strict=False))
