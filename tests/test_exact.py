import numpy as np
import pytest
from netgen import channels, contacts, network, summary
from pyspark.sql import functions as F

from chanreach.operators import cascade, exact
from chanreach.operators import network as nw
from chanreach.plans import timegrid
from chanreach.queries import GOLD_ONE, GOLD_TWO
from chanreach.sources import networks as nets


def got(df):
    return {(r["src"], r["dst"]): r["end_t"] for r in df.collect()}


@pytest.mark.parametrize("engine", ["slab", "fixpoint", "sweep"])
def test_examples(spark, engine):
    one, two = nets.toy(spark, nets.TOY_ONE), nets.toy(spark, nets.TOY_TWO)
    assert got(exact.reach_summary(one, 3, engine=engine)) == {(a, b): t for a, b, t in GOLD_ONE}
    assert got(exact.reach_summary(two, 3, engine=engine)) == {(a, b): t for a, b, t in GOLD_TWO}


@pytest.mark.parametrize("seed,tie,distinct", [(1, "strict", True), (2, "strict", False), (3, "rank", False), (4, "rank", True)])
def test_engines_match_enumeration(spark, seed, tie, distinct):
    rows = contacts(seed, m=18, distinct=distinct)
    net = network(spark, rows, tie)
    for omega in (1, 6, 15):
        want = summary(rows, omega, tie)
        assert got(exact.reach_summary(net, omega)) == want
        assert got(exact.reach_summary(net, omega, engine="fixpoint")) == want
    assert got(exact.reach_summary(net, 15, engine="sweep", batches=3)) == summary(rows, 15, tie)


@pytest.mark.parametrize("slabs,shards", [(1, 1), (4, 1), (3, 4), (7, 2)])
def test_slabs_and_shards_change_nothing(spark, slabs, shards):
    for seed in (11, 12):
        rows = contacts(seed, m=30, times=60, distinct=False)
        net = network(spark, rows)
        grid = timegrid.plan(net.df, 12, slabs=slabs, shards=shards)
        assert got(exact.reach_summary(net, 12, grid=grid)) == summary(rows, 12)


def test_planner_is_pure_and_covers_the_span():
    g = timegrid.choose(0, 640, 5, 8, 5, np.full(129, 80_000))
    assert g.bounds[0] == 0 and g.bounds[-1] == 641 and list(g.bounds) == sorted(set(g.bounds))
    assert g.halo == 4 and g.tasks >= 8 and not g.dense
    wide = timegrid.choose(0, 640, 641, 8, 641, np.array([1000]))
    assert wide.slabs == 1 and wide.shards == 8


def test_planner_at_a_trillion_contacts():
    """10^12 contacts, evenly and unevenly over time: rows a task and copies stay bounded, or another engine takes over."""
    n, limit = timegrid.BUCKETS, timegrid.CONTACTS_PER_TASK
    rng = np.random.default_rng(0)
    for counts in (np.full(n, 10**12 // n), rng.multinomial(10**12, rng.dirichlet(np.full(n, 20.0)))):
        width = 10_000
        span = n * width
        g = timegrid.choose(0, span - 1, width // 2, 8000, width, counts)
        starts = timegrid.cut(counts, limit)
        read = timegrid.scanned(counts, starts)
        assert g.shards == 1 and not g.dense and g.slabs == len(starts)
        assert read.max() <= 4 * limit and read.sum() <= 2 * counts.sum()
    # one window in 10,000 holds 10^8 contacts: no task should scan that
    assert timegrid.choose(0, 10**10 - 1, 10**6, 8000, 10**6, np.full(10_000, 10**8)).dense


@pytest.mark.parametrize("seed", [1, 2])
def test_joined_bounds_equal_bounds_in_the_plan(spark, monkeypatch, seed):
    rows = contacts(seed, m=30, times=60, distinct=False)
    net = network(spark, rows)
    grid = timegrid.plan(net.df, 4, cores=10)
    assert grid.slabs > 3 and grid.width >= 4
    copies = lambda: sorted(map(tuple, timegrid.distribute(net.df, grid, ["src", "dst", "t", "iid"]).collect()))
    plain = copies()
    monkeypatch.setattr(timegrid, "IN_PLAN", 0)
    monkeypatch.setattr(timegrid, "PARTITIONS", 3)
    assert copies() == plain and got(exact.reach_summary(net, 4)) == summary(rows, 4)


@pytest.mark.parametrize("tie", ["strict", "rank"])
def test_a_dense_window_is_swept(spark, monkeypatch, tie):
    rows = contacts(5, m=24, times=30, distinct=False)
    net = network(spark, rows, tie)
    monkeypatch.setattr(timegrid, "CONTACTS_PER_TASK", 2)
    monkeypatch.setattr(timegrid.plan, "__kwdefaults__", {"contacts_per_task": 2})
    monkeypatch.setattr(timegrid.choose, "__kwdefaults__", {"contacts_per_task": 2})
    assert timegrid.plan(net.df, 12).dense
    assert got(exact.reach_summary(net, 12)) == summary(rows, 12, tie)
    assert got(exact.combine(exact.frontier(net, 12).select("src", "dst", "end_t"))) == summary(rows, 12, tie)


@pytest.mark.parametrize("seed", [3, 7])
def test_rank_ties_hold_everywhere(spark, seed):
    rows = contacts(seed, m=18, times=12, distinct=False)
    net = network(spark, rows, "rank")
    want = summary(rows, 6, "rank")
    assert want != summary(rows, 6)
    some = spark.createDataFrame([(0,), (3,)], "node long")
    assert got(exact.reach_from(net, some, 6)) == {k: t for k, t in want.items() if k[0] in (0, 3)}
    assert got(exact.reach_to(net, some, 6)) == {k: t for k, t in want.items() if k[1] in (0, 3)}
    assert sorted((r["src"], r["dst"], r["start_t"], r["end_t"]) for r in exact.channels(net, 6).collect()) == sorted(channels(rows, 6, "rank"))
    early, late = rows[:9], rows[9:]  # numbered in time order, so a time may be on both sides
    later = exact.reach_summary(network(spark, late, "rank"), 6)
    assert got(exact.prepend(later, network(spark, early).df, 6, "rank")) == want
    known = exact.frontier(network(spark, early, "rank"), 6)
    assert got(exact.combine(exact.append_forward(known, network(spark, late).df, 6, "rank").select("src", "dst", "end_t"))) == want
    for seeds in ([0], [2, 5]):
        active = {r["node"] for r in cascade.run(net, seeds, 5, 1.0).collect()}
        assert active == {v for (u, v) in want if u in seeds} | {s for s in seeds if any(r[1] == s for r in rows)}
    toy = nets.toy(spark, nets.TOY_TIES, "rank")
    assert {r["node"] for r in cascade.run(toy, [0], 3, 1.0).collect()} == {0, 1, 2, 3}
    assert {k[1] for k in got(exact.reach_from(toy, spark.createDataFrame([(0,)], "node long"), 3))} == {1, 2, 3}


def test_windows(spark):
    rows = contacts(21, m=20)
    net = network(spark, rows)
    many = exact.reach_summaries(net, [2, 5, 20])
    for w in (2, 5, 20):
        assert got(many.where(F.col("omega") == w)) == summary(rows, w)
    assert got(exact.reach_summary(net, None)) == summary(rows, 1000)
    small, large = summary(rows, 5), summary(rows, 20)
    assert all(k in large and large[k] <= t for k, t in small.items())
    direct = {(u, v) for _, u, v, _ in rows}
    assert set(got(exact.reach_summary(net, 1))) == direct


def test_restricted_and_reading(spark):
    rows = contacts(31, m=22)
    net = network(spark, rows)
    want = summary(rows, 10)
    some = spark.createDataFrame([(0,), (3,)], "node long")
    assert got(exact.reach_from(net, some, 10)) == {k: t for k, t in want.items() if k[0] in (0, 3)}
    assert got(exact.reach_to(net, some, 10)) == {k: t for k, t in want.items() if k[1] in (0, 3)}
    assert (0, 0) not in got(exact.reach_summary(net, 10, include_self=False))
    sizes = {r["node"]: r["reach"] for r in exact.reach_size(exact.reach_summary(net, 10), nw.nodes(net)).collect()}
    assert sizes == {n: sum(1 for a, _ in want if a == n) for n in {x for r in rows for x in r[1:3]}}
    with pytest.raises(ValueError):
        exact.reach_summary(net, 10, max_pairs=1)


def test_channels(spark):
    rows = contacts(41, m=14)
    net = network(spark, rows)
    found = sorted((r["src"], r["dst"], r["start_t"], r["end_t"]) for r in exact.channels(net, 12).collect())
    assert found == sorted(channels(rows, 12))
    two = nets.toy(spark, nets.TOY_TWO)
    assert sorted((r["duration"], r["end_t"]) for r in exact.channels_between(two, 2, 5, 8).collect()) == [(1, 8), (3, 5)]
    assert exact.channels_between(two, 0, 5, 8).count() == 2


def test_growth(spark):
    rows = contacts(51, m=24)
    cut = rows[12][3]
    early, late = [r for r in rows if r[3] < cut], [r for r in rows if r[3] >= cut]
    later = exact.reach_summary(network(spark, late), 9)
    assert got(exact.prepend(later, network(spark, early).df, 9)) == summary(rows, 9)
    known = exact.frontier(network(spark, early), 9)
    grown = exact.append_forward(known, network(spark, late).df, 9)
    assert got(exact.combine(grown.select("src", "dst", "end_t"))) == summary(rows, 9)
    # an earlier contact changes its own source only
    first = min(r[3] for r in rows) - 1
    more = [(0, 2, 5, first), *rows]
    a, b = summary(rows, 9), summary(more, 9)
    assert {k for k in b if a.get(k) != b[k]} <= {k for k in b if k[0] == 2}


def test_empty_and_nulls(spark):
    empty = nets.toy(spark, nets.TOY_ONE).where("src < 0")
    for engine in ("slab", "fixpoint", "sweep"):
        assert exact.reach_summary(empty, 3, engine=engine).count() == 0
    df = spark.createDataFrame([(1, 2, 3), (None, 2, 3), (1, None, 3), (1, 2, None)], "a long, b long, c long")
    assert nw.build(df, F.col("a"), F.col("b"), F.col("c")).df.count() == 1


def test_trace(spark):
    steps = exact.trace(nets.toy(spark, nets.TOY_ONE), 3)
    assert {r["dst"] for r in steps.where("step = 2 and src = 4").collect()} == {2}
    last = {(r["src"], r["dst"]): r["end_t"] for r in steps.where("step = 8").collect()}
    assert last == {(a, b): t for a, b, t in GOLD_ONE}


@pytest.mark.parametrize("tie,distinct", [("strict", False), ("rank", False), ("strict", True)])
def test_forward_scan_equals_joins(spark, tie, distinct):
    """Sources alone: the scan over slabs with halos, and the frontier grown by joins."""
    for seed in (21, 22):
        rows = contacts(seed, m=24, times=60, distinct=distinct)
        net, some = network(spark, rows, tie), spark.createDataFrame([(0,), (3,), (99,)], "node long")
        want = {k: t for k, t in summary(rows, 9, tie).items() if k[0] in (0, 3)}
        assert got(exact.reach_from(net, some, 9)) == want == got(exact.reach_from(net, some, 9, engine="join"))


def test_oracle_never_broadcasts_a_summary(spark):
    """A scan's result looks small to Spark, whatever it holds."""
    from chanreach.operators.oracle import ExactOracle, seed_frame

    few = network(spark, contacts(5))
    found = ExactOracle(exact.reach_summary(few, 6)).members(seed_frame(spark, [0, 1]))
    narrow = found.sparkSession.range(4).select(F.col("id").alias("src"), F.col("id").alias("dst"))
    small = ExactOracle(narrow).members(seed_frame(spark, [0, 1]))
    for df in (found, small):
        plan = df._jdf.queryExecution().toString()
        assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan
