"""The registered workloads run the whole grid over all compared methods."""

import inspect

import pytest

from chanreach import experiments, queries
from chanreach.operators import exact, network
from chanreach.sources import networks

METHODS = {"reach_exact", "reach_sketch", "pagerank", "high_degree", "smart_high_degree", "static_sketch", "continuous_time"}


@pytest.mark.parametrize("name", sorted(experiments.WORKLOADS))
def test_registered_without_options(spark, monkeypatch, name):
    seen = []
    monkeypatch.setitem(experiments.WORKLOADS, name, lambda spark, d, **options: seen.append(options) or [("W", "n", 0.0, "", "m", 1.0)])
    assert queries.QUERIES[f"workload_{name}"](spark, "d").count() == 1 and seen == [{}]


def test_curves_have_all_methods_windows_and_sizes(spark, sf, monkeypatch):
    picked = spark.createDataFrame([(n,) for n in range(50)], "node long")
    asked = []
    monkeypatch.setattr(experiments, "seeds_by_method", lambda net, w, k, make=experiments.seeds_by_method: dict.fromkeys(make(net, w, k), lambda: picked))
    monkeypatch.setattr(experiments.cascade, "spread_sets", lambda net, sets, w, p, runs: asked.append((w, sets)))
    monkeypatch.setattr(experiments.cascade, "spread", lambda run, keys: spark.createDataFrame([], "set_id string, mean double"))
    experiments.w6_spread_half(spark, sf)
    net = experiments.event_networks(spark, sf)[0]
    assert {network.window_from_percent(net, p) for p in (1, 10, 20)} <= {w for w, _ in asked}
    assert {r["set_id"] for r in asked[0][1].select("set_id").distinct().collect()} == {f"{m}:{n}" for m in METHODS for n in range(5, 51, 5)}


def test_defaults_follow_the_plan():
    of = lambda f: {k: p.default for k, p in inspect.signature(f).parameters.items()}
    assert of(experiments.w2_accuracy)["ks"] == (4, 5, 6, 7, 8, 9) and {1, 10, 20} <= set(of(experiments.w2_accuracy)["percents"])
    assert of(experiments.w8_seed_time)["k"] == 50 and of(experiments.w9_overlap)["k"] == 10 and {0.1, 0.5, 1, 10, 20} <= set(of(experiments.w9_overlap)["percents"])
    assert of(experiments.w5_latency)["sizes"][-1] == 10_000


def test_trace_refuses_what_it_would_cut(spark):
    toy = networks.toy(spark, networks.TOY_ONE)
    m = toy.df.count()
    assert exact.trace(toy, 3, most=m).agg({"step": "max"}).first()[0] == m
    with pytest.raises(ValueError, match="contacts"):
        exact.trace(toy, 3, most=m - 1)
