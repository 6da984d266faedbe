"""Every named query with SQL against DuckDB on the smallest tables."""

import duckdb
import pandas as pd
import pytest

from slicecube import fixtures, sizing, streaming, workloads
from slicecube.plans import more, queries  # noqa: F401  more adds its own

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def other(tiny):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def values(df: pd.DataFrame) -> list:
    show = lambda v: "null" if pd.isna(v) else f"{v:.9g}" if isinstance(v, float) else str(v)
    kept = df[sorted(df.columns)].astype(object)
    return sorted(tuple(show(float(v)) if isinstance(v, int) else show(v) for v in r) for r in kept.itertuples(index=False))


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query(spark, tiny, other, name):
    got = queries.QUERIES[name](spark, tiny).toPandas()
    want = other.execute(queries.ORACLES[name]).fetchdf()
    assert sorted(got.columns) == sorted(want.columns)
    assert values(got) == values(want)


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - set(queries.ORACLES) - {"model_vs_reality"}))
def test_query_without_sql_runs(spark, tiny, name):
    assert queries.QUERIES[name](spark, tiny).count() > 0


@pytest.fixture()
def half_seconds(tmp_path):
    """Events of one user whose times lie on both sides of half a second."""
    def at(day, hour, minute, second, micros):
        return f"TIMESTAMP '2024-01-{day:02d} {hour:02d}:{minute:02d}:{second:02d}.{micros:06d}'"

    rows = [(1, at(1, 0, 0, 0, 400000), "view"), (2, at(1, 0, 0, 0, 600000), "view"), (3, at(1, 0, 0, 0, 500000), "view"), (4, at(1, 0, 0, 1, 500000), "view"), (5, at(2, 0, 0, 0, 700000), "purchase"),
            (6, at(8, 0, 0, 1, 400000), "view"), (7, at(8, 0, 0, 1, 600000), "view"), (8, at(2, 0, 0, 1, 400000), "view")]
    values = ", ".join(f"({i}, {t}, 7, '{k}', {i}.25, '{{\"k\": {i}}}')" for i, t, k in rows)
    duckdb.execute(f"COPY (SELECT CAST(event_id AS BIGINT) AS event_id, ts, CAST(user_id AS BIGINT) AS user_id, event_type, CAST(value AS DOUBLE) AS value, props FROM (VALUES {values}) t(event_id, ts, user_id, event_type, value, props)) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    return str(tmp_path)


def same_on(spark, folder, name, tables):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    got, want = queries.QUERIES[name](spark, folder).toPandas(), con.execute(queries.ORACLES[name]).fetchdf()
    assert len(want) and values(got) == values(want)


def test_interval_join_rounds_seconds_as_its_sql_does(spark, half_seconds):
    same_on(spark, half_seconds, "interval_join_events", ["events"])


def test_trailing_week_rounds_seconds_as_its_sql_does(spark, half_seconds):
    same_on(spark, half_seconds, "trailing_week", ["events"])


def test_analytic_sizes_with_more_cells_than_a_double_tells_from_one(spark, tiny, monkeypatch):
    """Cardinalities of sf0.1 sixty times over: 1 - 1/cells is 1 in doubles."""
    monkeypatch.setattr(sizing, "cardinalities", lambda df, spec: [1_200_000, 60_000, 900_000])
    got = queries.QUERIES["analytic_sizes_psc"](spark, tiny).collect()
    assert len(got) == 8 and all(r.ok for r in got)
    assert round(sizing.closed_form([6, 7], 100)) == round(42 * (1 - (1 - 1 / 42) ** 100)) and sizing.closed_form([], 9) == 1


@pytest.mark.parametrize("name", ["stream_dedup", "stream_session"])
def test_stream_results_of_any_size_stay_off_the_driver(spark, tiny, monkeypatch, name):
    """The memory sink holds every event or session on the driver; the session's own state setting comes back."""
    def refused(*_):
        raise AssertionError("through the driver's memory")

    monkeypatch.setattr(streaming, "run_once", refused)
    setting = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    same_on(spark, tiny, name, ["events"])
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == setting


def test_worked_costs_on_the_published_sizes(spark):
    """Rows processed in cases worked by hand, in millionths."""
    g = fixtures.published_graph(spark)
    want = {("I:psc:scp", 4, 3): 600000000, ("I:ps:sp", 1, 2): 80000000, ("V:ps", 1, 2): 800000000000, ("V:psc", 1, 2): 6000000000000, ("I:ps:ps", 0, 1): 4000000, ("I:ps:sp", 0, 1): 800000000000}
    got = {(r.struct_key, r.group_mask, r.select_mask): r.cost for r in g.edges.join(g.queries, "query_id").collect()}
    assert {k: got[k] for k in want} == want


@pytest.mark.parametrize("name", ["closed_selection", "computable_pairs", "cost_worked_cases", "dependence_psc", "evaluations_table", "frequency_kinds", "guarantee_curve", "hasse_psc", "hidden_index_family", "index_pairs", "indexes_all_psc", "indexes_fat_psc"])
def test_given_tables_are_read(spark, tmp_path, name):
    """Nothing is made up: without the tables there is no result."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        queries.QUERIES[name](spark, str(tmp_path)).collect()


def test_model_against_stored_rows(spark, tiny):
    """Over all constants a prefix leaves the model's rows on average; for single constants it is of that size."""
    got = queries.QUERIES["model_vs_reality"](spark, tiny).toPandas()
    assert len(got) == 27 * 2
    assert got.same.all()
    assert (got.processed >= 1).all()
    assert 0.2 < (got.processed / got.estimate).median() < 5


def test_model_against_stored_rows_where_no_group_repeats(spark, tiny, tmp_path):
    """The top view has as many rows as the raw data; every form is still asked of a structure."""
    lines, orders = f"'{tiny}/lineitem.parquet'", f"'{tiny}/orders.parquet'"
    duckdb.execute(f"COPY (SELECT * FROM {orders}) TO '{tmp_path}/orders.parquet' (FORMAT parquet)")
    once = "QUALIFY row_number() OVER (PARTITION BY l_partkey, l_suppkey, o_custkey ORDER BY l_orderkey, l_linenumber) = 1"
    duckdb.execute(f"COPY (SELECT l.* FROM {lines} l JOIN {orders} ON l_orderkey = o_orderkey {once}) TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    got = queries.QUERIES["model_vs_reality"](spark, str(tmp_path)).toPandas()
    assert len(got) == 27 * 2
    assert got.struct_key.notna().all() and got.same.all()
    whole = got[(got.select_mask == 0) & (got.group_mask == 7)]
    assert (whole.processed == whole.estimate).all()
    plain = workloads.model_vs_reality(spark, str(tmp_path), f"{tmp_path}/views", 2, factor=1.0).toPandas()  # ties go to the raw data
    assert len(plain) == 27 * 2 and plain.same.all() and plain.struct_key.isna().any()


def test_model_against_stored_rows_is_a_small_plan(spark, tiny):
    """Raw data and each used structure are read once for all forms; a union over the forms had 81 scans."""
    plan = queries.QUERIES["model_vs_reality"](spark, tiny)._jdf.queryExecution().optimizedPlan().toString()
    assert 2 <= plan.count("parquet") <= 12


def test_entry_without_the_training_data_part(tmp_path):
    """The entry point imports and lists the other queries where that subpackage is gone."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "slicecube", tmp_path / "slicecube", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], cwd=tmp_path, capture_output=True, text=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
    assert said.returncode == 0, said.stderr
    assert int(said.stdout.split()[0]) == len(queries.QUERIES)
