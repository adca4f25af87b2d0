"""Every registered query of the library at sf0.001: against DuckDB where there is SQL, else rows."""

import math

import duckdb
import pytest

from chanreach import queries, queries_ops, queries_stream  # noqa: F401
from chanreach.sources import networks as nets

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Tested elsewhere, or timings.
SLOW = {"static_sketch", "continuous_time", "static_cascade_sampled"} | {q for q in queries.QUERIES if q.startswith("workload_") and q not in ("workload_w1_datasets", "workload_w13_examples", "workload_w10_ablation")}


def cell(x):
    if x is None or (isinstance(x, float) and math.isnan(x)):
        return "null"
    if isinstance(x, float):
        return f"{x:.5f}"
    return str(x)


def table(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(columns), sorted(tuple(cell(r[i]) for i in order) for r in rows)


@pytest.fixture(scope="session")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - SLOW))
def test_query(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    rows = df.collect()
    if name in queries.ORACLES:
        r = duck.execute(queries.ORACLES[name])
        want = r.fetchall()
        assert table(df.columns, rows) == table([c[0] for c in r.description], want)


def test_numbers_of_the_flagship(spark):
    from chanreach.operators import exact, maximize
    from chanreach.operators import network as nw

    net = nets.events_direct(spark, "/root/testdata/sf0.001")
    got = maximize.greedy(exact.reach_summary(net, nw.window_from_percent(net, 1)), 5).orderBy("pos").collect()
    assert [(r["node"], r["gain"]) for r in got] == [(14, 60), (12, 25), (9, 10), (4, 4), (10, 1)]


def test_entry_and_guard(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(queries.QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_source_filters_and_plans(spark, sf):
    plan = spark._jvm.PythonSQLUtils.explainString(nets.events_direct(spark, sf, "click").df._jdf.queryExecution(), "formatted")
    assert "EqualTo(event_type,click)" in plan and "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz,user_id:bigint,event_type:string,props:string>" in plan


def test_arrivals_of_one_node_scan_forward(spark, sf, monkeypatch):
    """No summary of all pairs is made for one node, or for a sample of nodes."""
    from chanreach.operators import exact

    monkeypatch.setattr(exact, "reach_summary", lambda *a, **b: pytest.fail("all pairs"))
    assert queries.QUERIES["earliest_arrival"](spark, sf).count() > 0
    assert queries.QUERIES["greedy_properties"](spark, sf).first()["checked"] > 0


@pytest.mark.parametrize("name", ["op_recursive_sql", "reach_unlimited_toy", "sql_channels_of", "toy_one_trace", "toy_two_summary", "workload_w13_examples"])
def test_examples_read_a_given_table(spark, sf, name, monkeypatch):
    """Small networks come from conversations, none is made up."""
    read = []
    table_ = nets.table
    monkeypatch.setattr(nets, "table", lambda s, d, t: read.append(t) or table_(s, d, t))
    monkeypatch.setattr(nets, "toy", lambda *a, **b: pytest.fail("made up"))
    queries.QUERIES[name](spark, sf)
    assert read == ["conversations"]
