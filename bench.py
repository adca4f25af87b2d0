"""Times headline queries; prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose input and cores."""

from __future__ import annotations

import json
import os
import sys
import time

from chanreach.operators import baselines, exact, maximize, network, oracle, sketches
from chanreach.operators.network import InteractionNetwork
from chanreach.plans.storage import stored
from chanreach.session import local_session
from chanreach.sources import networks as nets

DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = local_session(CPUS, int(CPUS) if CPUS.isdigit() else 8)
    spark.sparkContext.setLogLevel("ERROR")
    exact.reach_summary(nets.toy(spark, nets.TOY_ONE), 3).collect()  # starts the workers

    def kept(net: InteractionNetwork) -> InteractionNetwork:
        return InteractionNetwork(stored(net.df), net.tie, net.name)

    thread, direct, trade = kept(nets.events_thread(spark, DIR)), kept(nets.events_direct(spark, DIR)), kept(nets.trade(spark, DIR))
    w = {net.name: network.window_from_percent(net, 1) for net in (thread, direct, trade)}
    low = network.window_from_percent(thread, 0.1)
    regs = stored(sketches.reach_registers(thread, w[thread.name], 9))
    seeds = stored(baselines.random_seeds(network.nodes(thread), 1000).selectExpr("'s' as set_id", "node"))
    work = {
        "build_trade": lambda: nets.trade(spark, DIR).df,
        "sketch_thread_1pct": lambda: sketches.reach_registers(thread, w[thread.name], 9),
        "sketch_direct_1pct": lambda: sketches.reach_registers(direct, w[direct.name], 9),
        "sketch_trade_3days": lambda: sketches.reach_registers(trade, 3, 9),
        "exact_thread_low": lambda: exact.reach_summary(thread, low),
        "exact_direct_1pct": lambda: exact.reach_summary(direct, w[direct.name]),
        "exact_trade_3days": lambda: exact.reach_summary(trade, 3),
        "sketch_trade_1pct": lambda: sketches.reach_registers(trade, w[trade.name], 9),
        "sketch_thread_20pct": lambda: sketches.reach_registers(thread, network.window_from_percent(thread, 20), 9),
        "seeds50_sketch_thread": lambda: maximize.greedy_sketch(sketches.reach_registers(thread, w[thread.name], 9), 9, 50, pad=True),
        "seeds50_smart_degree_thread": lambda: baselines.smart_high_degree(thread, 50),
        "seeds50_degree_thread": lambda: baselines.high_degree(thread, 50),
        "seeds50_pagerank_thread": lambda: baselines.top_ranked(baselines.pagerank(network.flatten(thread)), 50),
        "oracle_1000_seeds": lambda: oracle.SketchOracle(regs, 9).spread_many(seeds),
    }
    near, picked = oracle.LocalOracle(regs, 9), [r["node"] for r in seeds.collect()]
    many = stored(sketches.reach_registers(trade, w[trade.name], 9))
    wide, ten_thousand = oracle.LocalOracle(many, 9), [r["node"] for r in baselines.random_seeds(network.nodes(trade), 10_000).collect()]
    times, found = {}, {}
    for name, make in work.items():
        start = time.perf_counter()
        if name.startswith("seeds50"):
            found[name] = len(make().collect())
        else:
            make().write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - start, 3)
        print(name, times[name], found.get(name, ""), file=sys.stderr, flush=True)
    start = time.perf_counter()
    near.spread(picked)
    times["oracle_1000_seeds_in_memory"] = round(time.perf_counter() - start, 6)
    start = time.perf_counter()
    wide.spread(ten_thousand)
    times["oracle_10000_seeds_in_memory"] = round(time.perf_counter() - start, 6)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "seeds_found": found, "sf": DIR.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
