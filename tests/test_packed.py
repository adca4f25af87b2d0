"""Scans over packed sets: any cut into batches gives the same pairs, and neither state nor shuffle holds a row a pair."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest
from netgen import contacts, network, summary
from pyspark.sql import functions as F

from chanreach import queries
from chanreach.operators import exact, maximize, packed
from chanreach.plans import timegrid


def got(df):
    return {(r["src"], r["dst"]): r["end_t"] for r in df.collect()}


def plan_of(df):
    return df._jdf.queryExecution().toString()


def batches(rows, size=7):
    rows = sorted(rows, key=lambda r: (-r[3], -r[0]))
    for i in range(0, len(rows), size):
        part = rows[i : i + size]
        columns = {"task": [0] * len(part), "slab_lo": [-(1 << 60)] * len(part), "slab_hi": [1 << 60] * len(part), "src": [r[1] for r in part], "dst": [r[2] for r in part], "t": [r[3] for r in part], "own": [True] * len(part), "leaf": [False] * len(part)}
        yield pa.record_batch(columns)


@pytest.mark.parametrize("tie", ["strict", "rank"])
@pytest.mark.parametrize("far", [0, (1 << 40) + 5, -(1 << 35)])
def test_any_batches_give_the_same_pairs(tie, far, monkeypatch):
    """Nodes and times of four and of eight bytes, below 0 too."""
    for seed in range(4):
        rows = [(i, u + (far if u % 2 else 0), v + (far if v % 2 else 0), t * (1 if seed % 2 else 1 << 33)) for i, u, v, t in contacts(seed, nodes=9, m=60, times=50, distinct=False)]
        omega = 9 * (1 if seed % 2 else 1 << 33)
        want = summary(rows, omega, tie)
        for most, piece in ((1, 1), (20, 2), (10_000, 512)):
            monkeypatch.setattr(packed, "PIECE", piece)
            found = list(packed.scan_batches([omega], tie == "strict", most=most)(batches(rows)))
            order = pa.Table.from_batches(found).sort_by([("w", "ascending"), ("src", "ascending")]).combine_chunks()
            out = {}

            def finish(w, src, starts, dst, end, out=out):
                for s, d, e in zip(np.repeat(src, np.diff(np.append(starts, len(dst)))).tolist(), dst.tolist(), end.tolist()):
                    assert (s, d) not in out
                    out[s, d] = e
                return iter(())

            list(packed.merged(finish, most=most)(iter(order.to_batches(max_chunksize=3))))
            assert out == want


def test_state_is_swept_by_its_size():
    """A long chain whose window holds fifty contacts: what is out of the window goes, however few times were scanned."""
    scan, held = packed.SetScan(50, most=2000), 0
    for t in range(20_000, 0, -1):
        list(scan.step(t, [(t, t + 1, True)]))
        held = max(held, scan.held)
    assert held <= 4000 and len(scan.live) <= 4000


@pytest.mark.parametrize("name", ["reach_exact_e2", "reach_no_self", "reach_multi_window", "reach_prepend", "reach_append_forward"])
def test_pairs_are_shuffled_packed(spark, sf, name):
    plan = plan_of(queries.QUERIES[name](spark, sf)).split("== Physical Plan ==")[1]
    assert "hashpartitioning(w" in plan and "hashpartitioning(src" not in plan and "Aggregate" not in plan.split("MapInArrow")[0]


@pytest.mark.parametrize("tie", ["strict", "rank"])
def test_growth_is_scanned(spark, monkeypatch, tie):
    """Prepended and appended contacts take no rounds of joins, whatever the slabs."""
    for f in ("_fix", "spread_forward"):
        monkeypatch.setattr(exact, f, lambda *a, **b: pytest.fail("joins"))
    plan = timegrid.plan
    for seed in (3, 4):
        rows = contacts(seed, nodes=9, m=50, times=60, distinct=False)
        cut = rows[30][3]
        early, late = [r for r in rows if r[3] < cut], [r for r in rows if r[3] >= cut]
        want = summary(rows, 9, tie)
        for slabs in (1, 4, 12):
            monkeypatch.setattr(timegrid, "plan", lambda c, w, slabs=slabs: plan(c, w, slabs=slabs, shards=2))
            later = exact.reach_summary(network(spark, late, tie), 9)
            assert got(exact.prepend(later, network(spark, early).df, 9, tie)) == want
            assert got(exact.append_arrivals(network(spark, early, tie), network(spark, late).df, 9)) == want
            none = network(spark, rows, tie).where("t > 1000").df
            assert got(exact.prepend(later, none, 9, tie)) == summary(late, 9, tie) == got(exact.append_arrivals(network(spark, late, tie), none, 9))


def test_counts_make_no_rows_of_pairs(spark, monkeypatch):
    rows = contacts(8, nodes=12, m=60, times=90)
    net, want = network(spark, rows), summary(rows, 12)
    counted = {r["node"]: r["reach"] for r in exact.reach_counts(net, 12).collect()}
    assert counted == {n: sum(1 for a, _ in want if a == n) for n in {x for r in rows for x in r[1:3]}}
    by = {r["place"]: r["pairs"] for r in exact.pairs_arrived(net, 12, [0, 30, 90]).collect()}
    assert by == {i: len(summary([r for r in rows if r[3] <= c], 12)) for i, c in enumerate((0, 30, 90))}
    many = exact.reach_summaries(net, [3, 12, 7])
    for w in (3, 7, 12):
        assert got(many.where(F.col("omega") == w)) == summary(rows, w)
    monkeypatch.setattr(exact, "reach_summary", lambda *a, **b: pytest.fail("rows of pairs"))
    exact.reach_counts(net, 12).collect()


@pytest.mark.parametrize("held", [1, 12, 4_000_000])
def test_greedy_over_packed_sets(spark, held, monkeypatch):
    """The same picks as over rows, and sets are written once, not once a round."""
    from chanreach.plans.storage import stored

    rows = contacts(5, nodes=40, m=200, times=4000)
    net, made = network(spark, rows), []
    monkeypatch.setattr(maximize, "stored", lambda df, name="table": made.append(name) or stored(df, name))
    picks = lambda df: [(r["node"], r["gain"]) for r in df.orderBy("pos").collect()]
    over_sets = picks(maximize.greedy(exact.reach_sets(net, 300), 6, held=held))
    assert len(over_sets) == 6 and made == ["greedy"]
    sets, covered = {}, set()
    for u, v in summary(rows, 300):
        sets.setdefault(u, set()).add(v)
    for node, gain in over_sets:
        best = max(sets, key=lambda u: (len(sets[u] - covered), len(sets[u]), -u))
        assert (node, gain) == (best, len(sets[best] - covered))
        covered |= sets[best]
    rng = random.Random(1)
    wide = spark.createDataFrame([(u, rng.randrange(1 << 60)) for u in range(9) for _ in range(u + 1)], "src long, dst long")
    assert picks(maximize.greedy(wide, 3, held=held)) == [(8, 9), (7, 8), (6, 7)]
    # a set of several pieces
    large = wide.unionByName(spark.range(1300).selectExpr("99L as src", "id * 3 as dst"))
    assert picks(maximize.greedy(large, 2, held=held)) == [(99, 1300), (8, 9)]


@pytest.mark.parametrize("omegas", [[5], [2, 5]])
def test_partitions_of_the_merge_grow_with_the_contacts(spark, omegas):
    """Whatever Spark's number of shuffle partitions: a partition that holds ever more of the pairs fills an executor."""
    net = exact.InteractionNetwork(spark.range(900_001).selectExpr("id as iid", "id % 5000 as src", "(id + 1) % 5000 as dst", "id * 3 as t"))
    found = exact.reach_summaries(net, omegas) if len(omegas) > 1 else exact.reach_summary(net, omegas[0], include_self=False)
    deals = re.findall(r"hashpartitioning\(w#\d+, src#\d+L, (\d+)\)", plan_of(found).split("== Physical Plan ==")[1])
    assert deals and set(map(int, deals)) == {31}


@pytest.mark.parametrize("tie", ["strict", "rank"])
def test_many_partitions_give_the_same_windows(spark, monkeypatch, tie):
    monkeypatch.setattr(packed, "CONTACTS", 3)
    rows = contacts(6, nodes=9, m=60, times=70, distinct=False)
    many = exact.reach_summaries(network(spark, rows, tie), [2, 11, 5])
    assert {int(n) for n in re.findall(r"hashpartitioning\(w#\d+, src#\d+L, (\d+)\)", plan_of(many))} == {20}
    found = [(r["omega"], r["src"], r["dst"], r["end_t"]) for r in many.collect()]
    assert sorted(found) == sorted((w, u, v, e) for w in (2, 5, 11) for (u, v), e in summary(rows, w, tie).items())
