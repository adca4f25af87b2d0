"""Large logs are scanned whole by shards of targets: the same pairs, and none of them is shuffled."""

import numpy as np
import pytest
from netgen import contacts, network, summary

from chanreach.operators import exact, maximize, packed


@pytest.fixture
def whole(monkeypatch):
    monkeypatch.setattr(packed, "WHOLE", (0, 1000))
    monkeypatch.setattr(packed, "CHUNK", 7)


def plan_of(df):
    return df._jdf.queryExecution().toString().split("== Physical Plan ==")[1]


@pytest.mark.parametrize("tie", ["strict", "rank"])
def test_whole_scans_find_the_same(spark, whole, tie):
    for seed in range(3):
        rows = contacts(seed, nodes=9, m=60, times=50, distinct=False)
        net, want = network(spark, rows, tie), summary(rows, 9, tie)
        found = [tuple(r) for r in exact.reach_summary(net, 9).collect()]
        assert sorted(found) == sorted((u, v, e) for (u, v), e in want.items())
        counted = {r["node"]: r["reach"] for r in exact.reach_counts(net, 9).collect()}
        assert counted == {n: sum(1 for a, _ in want if a == n) for n in {x for r in rows for x in r[1:3]}}
        many = [tuple(r) for r in exact.reach_summaries(net, [3, 9, 5]).collect()]
        assert sorted(many) == sorted((w, u, v, e) for w in (3, 5, 9) for (u, v), e in summary(rows, w, tie).items())
        by = {r["place"]: r["pairs"] for r in exact.pairs_arrived(net, 9, [0, 20, 90]).collect()}
        assert by == {i: sum(e <= c for e in want.values()) for i, c in enumerate((0, 20, 90))}


def test_whole_scans_shuffle_no_pairs(spark):
    """A million contacts and more: what is found leaves the tasks as it is asked for."""
    net = exact.InteractionNetwork(spark.range(1_000_002).selectExpr("id as iid", "id % 5000 as src", "(id + 1) % 5000 as dst", "id * 3 as t"))
    for found in (exact.reach_summary(net, 5), exact.reach_summary(net, 5, include_self=False), exact.reach_summaries(net, [2, 5])):
        after = plan_of(found).split("CartesianProduct")
        assert len(after) == 2 and "Exchange" not in after[0] and "hashpartitioning" not in after[1]


def test_pairs_that_come_again_are_held_once():
    held, rng = packed.Held(True, groups=4, most=500), np.random.default_rng(3)
    best = {}
    for _ in range(20):
        src, dst, end = (rng.integers(-n, n, 200) * f for n, f in ((5, 1 << 40), (9, 1), (50, 1)))
        held.add(0, src, dst, np.minimum(end, 0))
        for a, b, e in zip(src.tolist(), dst.tolist(), np.minimum(end, 0).tolist()):
            best[a, b] = min(best.get((a, b), e), e)
        held.compact()
        assert held.entries <= 700 + len(best)
    got = {}
    list(held.finished(lambda w, src, starts, dst, end: got.update({(a, b): e for a, b, e in zip(np.repeat(src, np.diff(np.append(starts, len(dst)))).tolist(), dst.tolist(), end.tolist())}) or (), np.arange(51)))
    assert got == {k: -e for k, e in best.items()}


def test_levels_keep_the_order_of_what_meets():
    """No contact shares a level with a later one that it feeds, but those of one time that do not chain do."""
    rows = sorted(contacts(4, nodes=8, m=80, times=40, distinct=False), key=lambda r: (-r[3], -r[0]))
    u, v, t = ([r[i] for r in rows] for i in (1, 2, 3))
    for strict in (True, False):
        level = packed.leveled(u, v, t, strict)
        for j in range(len(rows)):
            for i in range(j):
                if strict and t[i] == t[j]:
                    assert level[i] == level[j]
                else:
                    assert level[j] > level[i] or u[i] not in (u[j], v[j]) and (level[j] == level[i] or v[i] != u[j] or level[j] >= level[i])


@pytest.mark.parametrize("held", [1, 12, 4_000_000])
def test_greedy_takes_sets_from_whole_scans(spark, whole, held, monkeypatch):
    """Seeds over the summary's own sets: no rows of pairs are made, and parts of a set count together."""
    rows = contacts(5, nodes=40, m=200, times=4000)
    sets, covered, want = {}, set(), []
    for u, v in summary(rows, 300):
        sets.setdefault(u, set()).add(v)
    for _ in range(6):
        best = max(sets, key=lambda u: (len(sets[u] - covered), len(sets[u]), -u))
        want.append((best, len(sets[best] - covered)))
        covered |= sets[best]
    monkeypatch.setattr(packed, "pack_rows", lambda *a: pytest.fail("rows of pairs"))
    monkeypatch.setattr(packed, "PIECE", 3)
    net = network(spark, rows)
    reach = exact.reach_set(exact.reach_summary(net, 300))
    for found in (maximize.greedy(reach, 6, held=held), maximize.greedy(exact.reach_sets(net, 300), 6, held=held), maximize.greedy_lazy(reach, 6, batch=held % 7 + 1)):
        assert [(r["node"], r["gain"]) for r in found.orderBy("pos").collect()] == want
