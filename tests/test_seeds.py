import random

import pytest
from netgen import cascade as plain_cascade
from netgen import contacts, network, summary

from chanreach.operators import baselines, cascade, exact, maximize, measures
from chanreach.operators import network as nw


def reach_rows(spark, seed):
    rng = random.Random(seed)
    return spark.createDataFrame([(u, v) for u in range(12) for v in rng.sample(range(30), rng.randint(1, 9))], "src long, dst long")


def plain_greedy(sets, k):
    sets, covered, out = {u: set(v) for u, v in sets.items()}, set(), []
    size = {u: len(v) for u, v in sets.items()}
    for _ in range(k):
        gain, _, minus = max((len(v - covered), size[u], -u) for u, v in sets.items())
        if not gain:
            break
        covered |= sets[-minus]
        out.append((-minus, gain))
    return out


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_greedy(spark, seed):
    reach = reach_rows(spark, seed)
    sets = {}
    for u, v in reach.collect():
        sets.setdefault(u, set()).add(v)
    want = plain_greedy(sets, 6)
    plain = [(r["node"], r["gain"]) for r in maximize.greedy(reach, 6).orderBy("pos").collect()]
    lazy = [(r["node"], r["gain"]) for r in maximize.greedy_lazy(reach, 6, batch=3).orderBy("pos").collect()]
    assert plain == lazy == want
    best, optimum = maximize.exhaustive(reach, 2)
    assert len(best) == 2 and maximize.pair_optimum(reach).first()[0] == optimum
    two = sum(g for _, g in want[:2])
    assert measures.greedy_ratio(two, optimum) >= 1 - 1 / 2.718281828
    r = maximize.check_properties(reach).first()
    assert r["checked"] > 0 and r["not_monotone"] == 0 and r["not_submodular"] == 0


def test_padding_and_stop(spark):
    reach = spark.createDataFrame([(1, 5), (1, 6), (2, 5), (3, 6)], "src long, dst long")
    assert maximize.greedy(reach, 3).count() == 1
    assert [r["node"] for r in maximize.greedy(reach, 3, pad=True).orderBy("pos").collect()] == [1, 2, 3]


def test_sketch_greedy_is_close(spark):
    from chanreach.functions import hll

    reach = reach_rows(spark, 4)
    regs = hll.build(reach.withColumnRenamed("src", "node"), ["node"], "dst", 9)
    exact_cover = maximize.greedy(reach, 3).agg({"covered": "max"}).first()[0]
    nodes = [r["node"] for r in maximize.greedy_sketch(regs, 9, 3).collect()]
    from chanreach.operators.oracle import ExactOracle

    assert ExactOracle(reach).spread(nodes) >= 0.8 * exact_cover


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_sure_cascade(spark, seed):
    rows = contacts(seed, nodes=9, m=30, times=50, distinct=seed != 3)
    net = network(spark, rows)
    for omega in (3, 10):
        got = {r["node"] for r in cascade.run(net, [0, 4], omega, 1.0).collect()}
        assert got == plain_cascade(rows, {0, 4}, omega)
        # what is active is what the seeds reach in a window one unit wider, and the seeds that send
        pairs = summary(rows, omega + 1)
        assert got == {v for (u, v) in pairs if u in (0, 4)} | {s for s in (0, 4) if any(r[1] == s for r in rows)}


def test_coins_nest(spark):
    net = network(spark, contacts(6, nodes=15, m=60, times=90))
    sets = spark.createDataFrame([("a", 1), ("a", 2)], "set_id string, node long")
    g = cascade.grid(net, sets, [10, 30], [0.3, 0.7, 1.0], runs=3).collect()
    by = {(r["omega"], r["p"], r["run"]): r["spread"] for r in g}
    for run in (1, 2, 3):
        assert by.get((10, 0.3, run), 0) <= by.get((10, 0.7, run), 0) <= by[10, 1.0, run] <= by[30, 1.0, run]
    again = cascade.grid(net.where("true"), sets, [10, 30], [0.3, 0.7, 1.0], runs=3).collect()
    assert sorted(map(tuple, g)) == sorted(map(tuple, again))
    first = cascade.run(net, [1, 2], 10, 1.0, activation="first")
    assert {r["node"] for r in first.collect()} <= {r["node"] for r in cascade.run(net, [1, 2], 10, 1.0).collect()}


def test_degrees_and_static(spark):
    net = network(spark, contacts(7, nodes=10, m=40, times=60))
    smart = [r["node"] for r in baselines.smart_high_degree(net, 3).orderBy("pos").collect()]
    one = [r["node"] for r in maximize.greedy(exact.reach_summary(net, 1), 3).orderBy("pos").collect()]
    assert smart == one
    edges = nw.flatten(net)
    close = {tuple(r) for r in baselines.static_reach(edges).collect()}
    assert {(r["src"], r["dst"]) for r in exact.reach_summary(net, None).collect()} <= close
    assert nw.flatten(net, "count").agg({"w": "sum"}).first()[0] == 40


def test_pagerank(spark):
    edges = spark.createDataFrame([(1, 2), (3, 2), (2, 4)], "src long, dst long")
    ranks = {r["node"]: r["rank"] for r in baselines.pagerank(edges, tol=1e-12, max_iter=200).collect()}
    assert abs(sum(ranks.values()) - 1) < 1e-9 and abs(ranks[1] - ranks[3]) < 1e-9 and ranks[2] > ranks[4]
    loose = {r["node"]: r["rank"] for r in baselines.pagerank(edges).collect()}
    assert sum(abs(ranks[n] - loose[n]) for n in ranks) < 1e-2


def test_static_sketch_counts(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(30)], "src long, dst long")
    est = {r["node"]: r["est"] for r in baselines.bottom_k_estimate(baselines.bottom_k(edges, 8), 8, 1).collect()}
    assert est[30] == 1 and est[26] == 5 and 10 < est[0] < 90
    full = {r["node"]: r["est"] for r in baselines.bottom_k_estimate(baselines.bottom_k(edges, 64), 64, 1).collect()}
    assert all(full[i] == 31 - i for i in range(31))


def test_delays(spark):
    g = spark.createDataFrame([(1, 2, 3.0), (2, 3, 4.0), (1, 3, 9.0), (3, 4, 1.0)], "src long, dst long, w double")
    got = {(r["src"], r["dst"]): r["delay"] for r in baselines.delay_reach(g, 8.0).collect()}
    assert got == {(1, 2): 3, (2, 3): 4, (1, 3): 7, (3, 4): 1, (2, 4): 5, (1, 4): 8}
    net = network(spark, contacts(8, nodes=8, m=20))
    seeds = baselines.continuous_time(net, 20.0, 2, samples=2, labels=16)
    assert 1 <= seeds.count() <= 2
    fixed = baselines.continuous_time(net, 20.0, 1, labels=64, delay="fixed").first()
    assert fixed["gain"] > 0


def test_threshold_and_random(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3)], "src long, dst long")
    got = cascade.run_threshold(edges, spark.createDataFrame([("a", 1)], "set_id string, node long"))
    assert {r["node"] for r in got.collect()} == {1, 2, 3}
    nodes = spark.range(50).withColumnRenamed("id", "node")
    assert rows(baselines.random_seeds(nodes, 5)) == rows(baselines.random_seeds(nodes.repartition(7), 5))


def rows(df):
    return list(map(tuple, df.collect()))


def test_greedy_fetches_packed_columns_in_few_rounds(spark, monkeypatch):
    """No rows as Python objects, and a pick with many stale bounds asks seldom."""
    from pyspark.sql.classic.dataframe import DataFrame as Classic

    rows = [(a, b) for a in range(60) for b in range(10)] + [(a, 100 + a) for a in range(60)]
    reach = spark.createDataFrame(rows, "src long, dst long")
    monkeypatch.setattr(Classic, "toPandas", lambda self: pytest.fail("rows as objects"))
    asked, collect = [], Classic.collect
    want = [(r["pos"], r["node"], r["gain"]) for r in maximize.greedy(reach, 3).collect()]
    monkeypatch.setattr(Classic, "collect", lambda self: asked.append(1) or collect(self))
    assert [(r["pos"], r["node"], r["gain"]) for r in maximize.greedy_lazy(reach, 3, batch=2).collect()] == want
    assert len(asked) < 40
    registers = spark.createDataFrame([(a, c, 1 + (a * c) % 5) for a in range(6) for c in range(0, 16, 1 + a % 3)], "node long, cell int, rank byte")
    here, there = (sorted(maximize.greedy_sketch(registers, 4, 2, held=h).collect()) for h in (1000, 0))
    assert here == there


def test_sets_come_packed(spark, monkeypatch):
    """A pair of near numbers takes some four bytes on its way to the driver; far ones, any."""
    from pyspark.sql.classic.dataframe import DataFrame as Classic

    taken, fetch = [], Classic.toArrow
    monkeypatch.setattr(Classic, "toArrow", lambda self: taken.append(fetch(self)) or taken[-1])
    rows = [(a, a * 7 + b) for a in range(40) for b in range(50)]
    for far in (1, 1 << 25, 1 << 40):
        reach = spark.createDataFrame([(a, b * far - 5) for a, b in rows], "src long, dst long")
        want = plain_greedy({a: {b for x, b in rows if x == a} for a in range(40)}, 6)
        assert [(r["node"], r["gain"]) for r in maximize.greedy(reach, 6).orderBy("pos").collect()] == want
    assert taken[0].nbytes < 6 * len(rows) and taken[-1].nbytes < 10 * len(rows)
