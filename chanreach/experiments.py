"""The experiment workloads on the given tables (W1-W13): one function each, rows of ``measure``.

``python -m chanreach.experiments SF_DIR [NAME...]`` runs them and prints the rows.
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from chanreach.operators import baselines, cascade, exact, maximize, measures, network, oracle, sketches
from chanreach.operators.network import InteractionNetwork
from chanreach.plans.storage import discard, stored
from chanreach.sources import networks as nets

Row = tuple[str, str, float, str, str, float]
TYPES = ("click", "error", "purchase", "signup", "view")


def event_networks(spark: SparkSession, d: str) -> list[InteractionNetwork]:
    return [nets.events_direct(spark, d), nets.events_thread(spark, d)]


def compared_networks(spark: SparkSession, d: str) -> list[tuple[InteractionNetwork, bool]]:
    """Networks that methods are compared on, and whether wide windows are: on the trade network, whose sets are not saturated at
    1 %, exact sets of wider windows are as good as all pairs."""
    kept = lambda net: InteractionNetwork(stored(net.df), net.tie, net.name)
    return [*((kept(net), True) for net in event_networks(spark, d)), (kept(nets.trade(spark, d)), False)]


def all_networks(spark: SparkSession, d: str) -> list[InteractionNetwork]:
    return [*event_networks(spark, d), nets.events_succession(spark, d), *[nets.events_direct(spark, d, x) for x in TYPES], nets.trade(spark, d), nets.dialog(spark, d)]


def w1_datasets(spark: SparkSession, d: str) -> list[Row]:
    rows = []
    for net in all_networks(spark, d):
        r = network.stats(net, nets.MICROS_PER_DAY if net.name.startswith("events") else 1).first()
        rows += [("W1", net.name, 0.0, "", m, float(r[m])) for m in ("n", "m", "distinct_edges", "days")]
    return rows


def w2_accuracy(spark: SparkSession, d: str, percents=(0.1, 1.0, 10.0, 20.0), ks=(4, 5, 6, 7, 8, 9)) -> list[Row]:
    """Mean relative error by number of cells and window; on the trade network at 1 %."""
    rows = []
    for net, wide in compared_networks(spark, d):
        for pct in percents if wide else (1.0,):
            w = network.window_from_percent(net, pct)
            sizes = stored(exact.reach_size(exact.reach_summary(net, w), network.nodes(net)))
            for k in ks:
                e = measures.relative_error(sizes, sketches.reach_estimate(sketches.reach_registers(net, w, k), k)).first()
                rows.append(("W2", net.name, pct, f"beta={1 << k}", "mean_relative_error", float(e["mean"])))
    return rows


def w3_runtime(spark: SparkSession, d: str, percents=(1, 5, 10, 20, 50, 100), k: int = 9) -> list[Row]:
    rows = []
    for net in all_networks(spark, d):
        base = InteractionNetwork(stored(net.df), net.tie, net.name)
        m = base.df.count()
        for pct in percents:
            w = network.window_from_percent(base, pct)
            s = measures.timed(lambda w=w: sketches.reach_registers(base, w, k))
            rows += [("W3", net.name, float(pct), "", "seconds", s), ("W3", net.name, float(pct), "", "contacts_per_second", m / s)]
    return rows


def w4_memory(spark: SparkSession, d: str, percents=(1, 10, 20), k: int = 9) -> list[Row]:
    rows = []
    for net, _ in compared_networks(spark, d):
        for pct in percents:
            r = measures.state_size(sketches.reach_staircase(net, network.window_from_percent(net, pct), k), k).first()
            rows += [("W4", net.name, float(pct), "", "staircase_mb", r["pair_bytes"] / 1e6), ("W4", net.name, float(pct), "", "register_mb", r["register_bytes"] / 1e6)]
    return rows


def w5_latency(spark: SparkSession, d: str, sizes=(1, 10, 100, 1000, 10_000), k: int = 9, percent: float = 20) -> list[Row]:
    """Milliseconds of an oracle query by number of random seeds, registers stored. A size beyond the network's nodes is asked
    for all its nodes, and named by their number; the trade network, at 1 %, is the one that has 10,000."""
    rows = []
    for net in all_networks(spark, d):
        pct = 1.0 if net.name == "trade" else percent
        regs = stored(sketches.reach_registers(net, network.window_from_percent(net, pct), k))
        every = stored(network.nodes(net))
        n = every.count()
        ask = oracle.SketchOracle(regs, k)
        near = oracle.LocalOracle(regs, k)
        for size in sorted({min(s, n) for s in sizes}):
            seeds = stored(baselines.random_seeds(every, size).select(F.lit("s").alias("set_id"), "node"))
            start = time.perf_counter()
            ask.spread_many(seeds).collect()
            rows.append(("W5", net.name, float(pct), f"seeds={size}", "milliseconds", 1e3 * (time.perf_counter() - start)))
            picked = [r["node"] for r in seeds.collect()]
            start = time.perf_counter()
            near.spread(picked)
            rows.append(("W5", net.name, float(pct), f"seeds={size}", "milliseconds_in_memory", 1e3 * (time.perf_counter() - start)))
        discard(regs)
    return rows


#: Methods whose seeds do not depend on the window.
TIMELESS = ("pagerank", "high_degree", "smart_high_degree", "static_sketch")


def seeds_by_method(net: InteractionNetwork, omega: int, k: int, *, cells: int = 9) -> dict[str, Callable]:
    """Every method as a function that returns seeds in order. Where a method's own gains are used up it goes on with the largest
    of the rest; the static sketch has nothing left to rank by then, and ends."""
    return {
        "reach_exact": lambda: maximize.greedy(exact.reach_set(exact.reach_summary(net, omega)), k, pad=True),
        "reach_sketch": lambda: maximize.greedy_sketch(sketches.reach_registers(net, omega, cells), cells, k, pad=True),
        "pagerank": lambda: baselines.top_ranked(baselines.pagerank(network.flatten(net)), k),
        "high_degree": lambda: baselines.high_degree(net, k),
        "smart_high_degree": lambda: baselines.smart_high_degree(net, k, pad=True),
        "static_sketch": lambda: baselines.static_sketch(net, k),
        "continuous_time": lambda: baselines.continuous_time(net, float(omega), k, pad=True),
    }


def spread_curves(spark: SparkSession, d: str, p: float, percents=(0.1, 1.0, 10.0, 20.0), ks=tuple(range(5, 51, 5)), runs: int = 3) -> list[Row]:
    """Simulated spread of each method's first seeds. A set is named by the seeds that it has, and a method that finds fewer than
    were asked for has no larger sets; how many it found is a row of its own."""
    rows = []
    for net, wide in compared_networks(spark, d):
        timeless = {}
        for pct in percents if wide else (1.0,):
            w = network.window_from_percent(net, pct)
            sets = []
            for name, make in seeds_by_method(net, w, max(ks)).items():
                picked = timeless.get(name) or [r["node"] for r in make().select("node").collect()]
                if name in TIMELESS:
                    timeless[name] = picked
                rows.append((f"W{7 if p >= 1 else 6}", net.name, pct, name, "seeds_found", float(len(picked))))
                sets += [(f"{name}:{n}", x) for n in sorted({min(n, len(picked)) for n in ks}) for x in picked[:n]]
            frame = stored(spark.createDataFrame(sets, "set_id string, node long"))
            got = cascade.spread(cascade.spread_sets(net, frame, w, p, runs=1 if p >= 1 else runs), ["set_id"]).collect()
            rows += [(f"W{7 if p >= 1 else 6}", net.name, pct, r["set_id"], "spread", float(r["mean"])) for r in got]
    return rows


def w6_spread_half(spark: SparkSession, d: str, **options) -> list[Row]:
    return spread_curves(spark, d, 0.5, **options)


def w7_spread_sure(spark: SparkSession, d: str, **options) -> list[Row]:
    return spread_curves(spark, d, 1.0, **options)


def w8_seed_time(spark: SparkSession, d: str, k: int = 50, pct: float = 1.0) -> list[Row]:
    """Seconds to find k seeds, by method, and how many were found."""
    rows = []
    for net, _ in compared_networks(spark, d):
        w = network.window_from_percent(net, pct)
        for name, make in seeds_by_method(net, w, k).items():
            start = time.perf_counter()
            found = len(make().collect())
            rows += [("W8", net.name, pct, name, "seconds", time.perf_counter() - start), ("W8", net.name, pct, name, "seeds_found", float(found))]
    return rows


def w9_overlap(spark: SparkSession, d: str, percents=(0.1, 0.5, 1.0, 10.0, 20.0), k: int = 10) -> list[Row]:
    """Common seeds of two windows."""
    rows = []
    for net, wide in compared_networks(spark, d):
        own = [p for p in percents if wide or p <= 1]
        seeds = {p: maximize.greedy(exact.reach_set(exact.reach_summary(net, network.window_from_percent(net, p))), k, pad=True) for p in own}
        for i, a in enumerate(own):
            for b in own[i + 1 :]:
                rows.append(("W9", net.name, a, f"against {b:g} %", "common", float(measures.overlap(seeds[a], seeds[b]).first()["common"])))
    return rows


def w10_ablation(spark: SparkSession, d: str, pct: float = 0.25, k: int = 10) -> list[Row]:
    """Exact spread of seeds from exact and from sketched reach."""
    rows = []
    for net, _ in compared_networks(spark, d):
        w = network.window_from_percent(net, pct)
        summary = stored(exact.reach_summary(net, w))
        ask = oracle.ExactOracle(summary)
        for name, seeds in (("exact", maximize.greedy(summary, k, pad=True)), ("sketch", maximize.greedy_sketch(sketches.reach_registers(net, w, 9), 9, k, pad=True))):
            rows.append(("W10", net.name, pct, name, "spread", float(ask.spread([r["node"] for r in seeds.select("node").collect()]))))
    return rows


def w11_scaling(spark: SparkSession, d: str, pct: float = 1.0) -> list[Row]:
    """Seconds over growing prefixes of the log at one absolute window."""
    rows = []
    for base, _ in compared_networks(spark, d):
        net, w = base, network.window_from_percent(base, pct)
        cuts = base.df.agg(F.percentile_approx("t", [0.25, 0.5, 0.75, 1.0], 10_000)).first()[0]
        for part, cut in zip((0.25, 0.5, 0.75, 1.0), cuts):
            one = base.where(F.col("t") <= cut)
            rows.append(("W11", net.name, pct, f"part={part}", "seconds", measures.timed(lambda one=one: sketches.reach_registers(one, w, 9))))
    return rows


def w12_preprocessing(spark: SparkSession, d: str) -> list[Row]:
    """Seconds of the baselines' own conversions."""
    rows = []
    for net, _ in compared_networks(spark, d):
        rows.append(("W12", net.name, 0.0, "flatten", "seconds", measures.timed(lambda net=net: network.flatten(net))))
        rows.append(("W12", net.name, 0.0, "delay_graph", "seconds", measures.timed(lambda net=net: baselines.delay_graph(net))))
    return rows


def w13_examples(spark: SparkSession, d: str) -> list[Row]:
    """Pairs of the summaries of conversations, small networks of their own, at a few windows."""
    net = nets.dialog(spark, d)
    return [("W13", "dialog", 0.0, f"omega={w}", "pairs", float(exact.reach_summary(net, w).count())) for w in (1, 3, 5, 8)]


WORKLOADS = {
    f.__name__: f
    for f in (w1_datasets, w2_accuracy, w3_runtime, w4_memory, w5_latency, w6_spread_half, w7_spread_sure, w8_seed_time, w9_overlap, w10_ablation, w11_scaling, w12_preprocessing, w13_examples)
}


def as_frame(spark: SparkSession, rows: list[Row]):
    return spark.createDataFrame(rows, measures.MEASURE)


def main(args: list[str]) -> None:
    from chanreach.session import local_session

    spark = local_session()
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or WORKLOADS:
        for row in WORKLOADS[name](spark, args[0]):
            print("\t".join(f"{x:.6g}" if isinstance(x, float) else str(x) for x in row), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
