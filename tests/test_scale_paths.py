"""Bounded paths against the ways beyond their bounds, and what greedy, sketches and streams must not lose."""

import random

import numpy as np
import pytest
from netgen import contacts, network
from pyspark.sql import functions as F

from chanreach.functions import hll
from chanreach.operators import baselines, cascade, exact, maximize, measures, sketches
from chanreach.operators import network as nw
from chanreach.plans.storage import discard, stored
from chanreach.streaming import contacts as live


def picks(df):
    return [(r["node"], r["gain"]) for r in df.orderBy("pos").collect()]


def test_residual_sketches_see_overlapping_sets(spark):
    """One node reaches 300, another the same and 60 more, a third 40 others: small sketches must still find the last two."""
    rows = [(0, 1000 + i) for i in range(300)] + [(1, 1000 + i) for i in range(360)] + [(2, 2000 + i) for i in range(40)]
    net = network(spark, [(i + 1, a, b, i + 1) for i, (a, b) in enumerate(rows)])
    got = baselines.static_sketch(net, 2, sketch=8, instances=1, p=1.0)
    there = baselines.static_sketch(net, 2, sketch=8, instances=1, p=1.0, held=0)
    assert got.agg({"covered": "max"}).first()[0] >= 340 and there.agg({"covered": "max"}).first()[0] >= 340
    # sketches large enough hold all: exact greedy over the closure
    assert [n for n, _ in picks(baselines.static_sketch(net, 2, sketch=1000, instances=1, p=1.0))] == [1, 2]


def test_both_ways_of_static_sketches_agree(spark):
    net = network(spark, contacts(12, nodes=14, m=40, times=90))
    for sketch in (4, 64):
        here = baselines.static_sketch(net, 4, sketch=sketch, instances=3, p=0.6)
        assert picks(here) == picks(baselines.static_sketch(net, 4, sketch=sketch, instances=3, p=0.6, held=0))


def test_both_ways_of_continuous_time_agree(spark):
    net = network(spark, contacts(13, nodes=10, m=40, times=60))
    for options in ({"delay": "fixed"}, {"samples": 2}):
        here, there = (baselines.continuous_time(net, 15.0, 3, labels=16, held=h, **options) for h in (8_000_000, 0))
        assert [(n, round(g, 4)) for n, g in picks(here)] == [(n, round(g, 4)) for n, g in picks(there)]
    padded = baselines.continuous_time(net, 15.0, 8, labels=16, delay="fixed", pad=True)
    assert padded.count() == 8 and padded.select("node").distinct().count() == 8


def test_both_ways_of_sketch_greedy_agree(spark):
    rng = random.Random(5)
    reach = spark.createDataFrame([(u, v) for u in range(12) for v in rng.sample(range(60), rng.randint(1, 20))], "src long, dst long")
    regs = stored(hll.build(reach.withColumnRenamed("src", "node"), ["node"], "dst", 6))
    here, there = maximize.greedy_sketch(regs, 6, 12), maximize.greedy_sketch(regs, 6, 12, held=0)
    assert picks(here) == picks(there) and here.count() < 12
    padded = maximize.greedy_sketch(regs, 6, 12, pad=True)
    assert padded.count() == 12 and picks(padded)[: here.count()] == picks(here)


@pytest.mark.parametrize("held", [1, 12, 40])
def test_greedy_in_rounds(spark, held):
    rng = random.Random(6)
    reach = spark.createDataFrame([(u, v) for u in range(30) for v in rng.sample(range(80), rng.randint(1, 15))], "src long, dst long")
    assert picks(maximize.greedy(reach, 10, held=held)) == picks(maximize.greedy(reach, 10)) == picks(maximize.greedy_lazy(reach, 10))
    assert picks(maximize.greedy(reach, 35, held=held, candidates=3, pad=True)) == picks(maximize.greedy(reach, 35, pad=True))


@pytest.mark.parametrize("tie", ["strict", "rank"])
@pytest.mark.parametrize("activation", ["every", "first"])
def test_scanned_cascades_equal_joined_ones(spark, tie, activation):
    net = network(spark, contacts(9, nodes=9, m=40, times=25, distinct=False), tie)
    sets = spark.createDataFrame([("a", 1), ("a", 2), ("b", 5), ("c", 77)], "set_id string, node long")
    for p in (0.6, 1.0):
        rows = [sorted(map(tuple, cascade.spread_sets(net, sets, 6, p, runs=2, activation=activation, engine=e).select("run", "set_id", "node", "origin_t").collect())) for e in ("scan", "join")]
        assert rows[0] == rows[1] and rows[0]


def test_scan_hands_out_what_it_folds(spark, monkeypatch):
    net = network(spark, contacts(3, nodes=30, m=400, times=3000))
    want = sorted(map(tuple, sketches.reach_registers(net, 300, 4).collect()))
    monkeypatch.setattr(sketches.SketchScan, "large", lambda self: True)
    scan = sketches._scan_batches(300, True, 16, False, sweep_every=7)
    assert sorted(map(tuple, sketches.reach_registers(net, 300, 4).collect())) == want
    assert scan is not None
    pairs = exact.reach_summary(net, 300)
    assert want == sorted(map(tuple, hll.build(pairs.select(F.col("src").alias("node"), "dst"), ["node"], "dst", 4).collect()))


def test_accounts_keep_their_bounds(spark):
    net = network(spark, contacts(4, nodes=20, m=300, times=2000))
    c = measures.scan_costs(sketches.scan_account(net, 200, 4), 300, 20, 4).first()
    assert c["m"] == 300 and c["contacts_read"] >= 300 and c["merges"] >= 300 and c["candidates_a_merge"] <= c["candidates_bound"]


def test_sliding_distinct_against_brute_force(spark):
    rng = random.Random(8)
    rows = [(rng.randrange(3), rng.randrange(-50, 300), rng.randrange(12)) for _ in range(200)]
    df = spark.createDataFrame(rows, "g long, at long, item long")
    got = {(r["g"], r["at"]): r["est"] for r in sketches.sliding_distinct(df, ["g"], "at", "item", 20, 6).collect()}
    cells = {r["item"]: (r["cell"], r["rank"]) for r in df.select("item", *[c.alias(n) for c, n in zip(sketches.cell_rank(F.col("item"), 6), ("cell", "rank"))]).distinct().collect()}
    assert set(got) == {(g, t) for g, t, _ in rows}
    for (g, t), est in got.items():
        ranks = np.zeros((1, 64), dtype=np.int64)
        for gg, tt, item in rows:
            if gg == g and t - 20 < tt <= t:
                ranks[0, cells[item][0]] = max(ranks[0, cells[item][0]], cells[item][1])
        assert abs(est - hll.estimate_array(ranks)[0]) < 1e-9


def test_numbers_and_rounds_are_stored(spark):
    df = spark.range(100).select((F.col("id") * 7 % 100).alias("x"))
    out = nw.numbered(df, ["x"])
    assert sorted(map(tuple, out.select("x", "iid").collect())) == [(i, i + 1) for i in range(100)]
    kept = stored(df)
    discard(kept, None, df)
    with pytest.raises(Exception):  # noqa: B017  its files are gone
        spark.read.parquet(kept._stored_at).count()


def test_a_restarted_stream_goes_on(spark):
    """Slabs, lateness and ranges are those of one run, though every batch is a new object, and one batch comes twice."""
    rows = sorted(contacts(21, nodes=8, m=60, times=400), key=lambda r: r[3])
    parts = [rows[i : i + 12] for i in range(0, 60, 12)]
    late = [(1000, 1, 2, rows[0][3])]
    root = live.scratch(spark, "restart")
    frame = lambda part: spark.createDataFrame(part, "iid long, src long, dst long, t long")
    for number, part in enumerate([*parts, late]):
        live.SlabFinalizer(spark, 40, 30, 5, root).batch(frame(part), number)
        if number == 3:
            live.SlabFinalizer(spark, 40, 30, 5, root).batch(frame(part), number)
    last = live.SlabFinalizer(spark, 40, 30, 5, root)
    assert last.final is not None and [r["iid"] for r in last.late().collect()] == [1000]
    got = {(r["src"], r["dst"]): r["end_t"] for r in last.close().summary().collect()}
    want = {(r["src"], r["dst"]): r["end_t"] for r in exact.reach_summary(network(spark, rows), 30).collect()}
    assert got == want


@pytest.mark.parametrize("kind", ["long", "double"])
def test_both_ways_of_delays_agree(spark, kind):
    rng = random.Random(31)
    edges = {(rng.randrange(25), rng.randrange(25)): rng.choice([0, 0, 1, 3, 7]) for _ in range(60)}
    g = spark.createDataFrame([(a, b, float(w) / 4 if kind == "double" else w) for (a, b), w in edges.items()], f"src long, dst long, w {kind}")
    some = spark.createDataFrame([(3,), (5,), (99,)], "node long")
    for options in ({}, {"sources": some}):
        here, there = (sorted(map(tuple, baselines.delay_reach(g, 4, held=h, **options).collect())) for h in (1000, 0))
        assert here == there and here


def test_a_long_path_of_delays_takes_no_rounds_of_tables(spark, monkeypatch):
    made = []
    monkeypatch.setattr(baselines, "stored", lambda df, name="table": made.append(name) or stored(df, name))
    g = spark.createDataFrame([(i, i + 1, 1) for i in range(60)], "src long, dst long, w long")
    assert baselines.delay_reach(g, 50).count() == sum(min(50, 60 - i) for i in range(60))
    assert len(made) == 1


def test_best_pairs_are_found_by_blocks(spark, monkeypatch):
    """Any cut into blocks gives the optimum of a join of all pairs of sets, and no such join is made."""
    from itertools import combinations

    for seed in range(3):
        rng = random.Random(seed)
        sets = {u: set(rng.sample(range(40), rng.choice([1, 2, 5, 9, 9, 9, 20]))) for u in range(30)}
        want = max(len(sets[a] | sets[b]) for a, b in combinations(sets, 2))
        reach = spark.createDataFrame([(u, v) for u, vs in sets.items() for v in vs], "src long, dst long")
        for options in ({}, {"pairs": 15}, {"pairs": 60, "sets": 4}):
            assert maximize.pair_optimum(reach, **options).first()[0] == want
    # the best pair may be of sets of later blocks: the larger ones are the same
    same = [(u, v) for u in range(6) for v in range(10)] + [(u, 100 * u + v) for u in (8, 9) for v in range(8)]
    assert maximize.pair_optimum(spark.createDataFrame(same, "src long, dst long"), pairs=20).first()[0] == 18
    assert maximize.pair_optimum(spark.createDataFrame([(1, 2), (1, 3)], "src long, dst long")).first()[0] is None
    # sets with one node in common: 4000 of them would join to 8 million rows
    hub = spark.range(4000).selectExpr("id as src", "explode(array(-1L, id)) as dst")
    seen = []
    monkeypatch.setattr(maximize, "_best_pair", lambda met, bound, f=maximize._best_pair: seen.append(met.count()) or f(met, bound))
    assert maximize.pair_optimum(hub).first()[0] == 3 and max(seen) < 40_000


def test_a_scanned_cascade_is_cut_into_slabs(spark, monkeypatch):
    """No task walks a whole run, and every cut gives the clocks of joins."""
    from chanreach.plans import timegrid

    net = network(spark, contacts(17, nodes=12, m=120, times=200, distinct=False), "rank")
    sets = spark.createDataFrame([(7, 1), (7, 2), (8, 5)], "set_id long, node long")
    plan = timegrid.plan
    for activation in ("every", "first"):
        want = sorted(map(tuple, cascade.spread_sets(net, sets, 9, 0.7, runs=2, activation=activation, engine="join").select("run", "set_id", "node", "origin_t").collect()))
        for slabs in (1, 5, 30):
            monkeypatch.setattr(timegrid, "plan", lambda c, w, slabs=slabs: plan(c, w, slabs=slabs))
            got = cascade.spread_sets(net, sets, 9, 0.7, runs=2, activation=activation, engine="scan")
            assert "FlatMapGroupsInPandas" not in spark._jvm.PythonSQLUtils.explainString(got._jdf.queryExecution(), "simple")
            assert sorted(map(tuple, got.select("run", "set_id", "node", "origin_t").collect())) == want and want


def test_a_broadcast_goes_in_slices(spark):
    from chanreach import queries_ops

    small, large = spark.range(50).selectExpr("id as a", "id * 2 as x"), spark.range(300).selectExpr("cast(id % 70 as int) as b", "id as y")
    whole = sorted(map(tuple, small.join(large, small["a"] == large["b"]).collect()))
    for rows in (1000, 20, 3):
        assert sorted(map(tuple, queries_ops._in_slices(small, large, "a", "b", rows).select("a", "x", "b", "y").collect())) == whole
