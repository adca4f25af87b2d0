"""Random spread over the log itself, and its static relatives.

A seed's clock is set whenever it sends (``every``) or when it first sends (``first``). A contact passes on with probability p,
from an active sender whose clock is at most ``omega`` old; the receiver inherits the clock, and of several the latest. Coins
are hashes of (contact, run, seed), so a run is the same on any cluster and in any order.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chanreach.operators.exact import MAX_ROUNDS, spread_forward
from chanreach.operators.network import InteractionNetwork
from chanreach.plans import timegrid
from chanreach.plans.storage import discard, stored


def coin(seed: int, *parts: str) -> Column:
    """A number in [0, 1) from the columns and the seed (M15e); 60 bits of a digest that other engines have too."""
    text = F.concat_ws("|", *[F.col(p).cast("string") for p in parts], F.lit(str(seed)))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long") / F.lit(float(1 << 60))


def runs_of(df: DataFrame, runs: int) -> DataFrame:
    return df.withColumn("run", F.explode(F.sequence(F.lit(1), F.lit(runs))))


def live_contacts(net: InteractionNetwork, p: float | Column, runs: int, seed: int) -> DataFrame:
    """Contacts of each run whose coin falls; decided in the scan, so only live rows travel."""
    rows = runs_of(net.df, runs)
    sure = isinstance(p, (int, float)) and p >= 1
    return rows if sure else rows.where(coin(seed, "iid", "run") < p)


def spread_sets(
    net: InteractionNetwork, seed_sets: DataFrame, omega: int, p: float | Column, *, runs: int = 1, seed: int = 42, activation: str = "every", engine: str = "auto"
) -> DataFrame:
    """run, set_id, node, origin_t: active nodes with their latest clock (M15, M15g). ``seed_sets``: set_id, node.

    ``scan`` walks each slab of time with its halo from first to last live contact, with the clocks that start in the slab: of
    all runs and sets, but only of nodes they reach. ``join`` lets clocks spread by rounds of joins. ``auto`` scans, but for
    windows too full for a task."""
    if activation not in ("every", "first"):
        raise ValueError(f"no activation {activation}")
    live = live_contacts(net, p, runs, seed)
    mine = seed_sets.select("set_id", F.col("node").alias("src")).distinct()
    sends = net.df.join(mine, "src").groupBy("set_id", F.col("src").alias("node"))
    # sending activates a seed whatever the coin says
    active = sends.agg((F.max if activation == "every" else F.min)("t").alias("origin_t"))
    if engine in ("auto", "scan"):
        grid = timegrid.plan(net.df, omega + 1)
        if engine == "scan" or grid is None or not grid.dense:
            return _scanned(net, live, active, mine, omega, activation, runs, grid)
    if activation == "every":
        base = live.join(mine, "src").select("run", "set_id", F.col("dst").alias("node"), F.col("t").alias("origin_t"), F.col("t").alias("at_t"), F.col("iid").alias("at_i"))
    else:
        # just before its first contact, which thus can pass on
        base = runs_of(active, runs).select("run", "set_id", "node", "origin_t", (F.col("origin_t") - 1).alias("at_t"), F.lit(0).cast("long").alias("at_i"))
    # elapsed time up to and including omega
    grown = spread_forward(live.select("run", "iid", "src", "dst", "t"), base, omega + 1, ["run", "set_id"], net.tie == "strict")
    both = grown.select("run", "set_id", "node", "origin_t").unionByName(runs_of(active, runs).select("run", "set_id", "node", "origin_t"))
    return both.groupBy("run", "set_id", "node").agg(F.max("origin_t").alias("origin_t"))


def _scanned(net: InteractionNetwork, live: DataFrame, active: DataFrame, mine: DataFrame, omega: int, activation: str, runs: int, grid: timegrid.Grid | None) -> DataFrame:
    every = activation == "every"
    alone = runs_of(active, runs).select("run", "set_id", "node", "origin_t")
    if grid is None:
        return alone
    # per sender that is a seed: its sets, and when each of them may start there
    start = F.struct("set_id", F.lit(None).cast("long").alias("origin")) if every else F.struct("set_id", F.col("origin_t").alias("origin"))
    seeds = (mine.withColumnRenamed("src", "node") if every else active).groupBy(F.col("node").alias("src")).agg(F.collect_list(start).alias("starts"))
    contacts = live.join(seeds, "src", "left")
    tasks = timegrid.distribute(contacts, replace(grid, shards=1), ["run", "iid", "src", "dst", "t", "starts"], descending=False)
    kind = dict(active.dtypes)["set_id"]
    rows = tasks.mapInPandas(_cascade_batches(omega, net.tie == "strict", every), f"run int, set_id {kind}, node long, origin_t long")
    return rows.unionByName(alone).groupBy("run", "set_id", "node").agg(F.max("origin_t").alias("origin_t"))


def _cascade_batches(omega: int, strict: bool, every: bool, sweep_above: int = 1_000_000):
    """Per task: for every run and node the sets that are active there, each with its latest clock."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        clocks: dict[tuple, dict] = {}
        best: dict[tuple, int] = {}
        task, now, pending, limit = None, None, [], sweep_above

        def carried(r: int, u: int, t: int, starts, lo: int, hi: int) -> dict:
            have = clocks.get((r, u))
            good = {s: o for s, o in have.items() if t - o <= omega} if have else {}
            if starts is not None:
                for x in starts:
                    # a set starts anew with every contact, or with its first only, and in the slab of that contact
                    origin = t if every else x["origin"]
                    if lo <= origin < hi and t - origin <= omega:
                        good[x["set_id"]] = max(origin, good.get(x["set_id"], origin))
            return good

        def flush() -> None:
            nonlocal pending
            brought = []
            for r, u, v, starts, lo, hi in pending:
                got = carried(r, u, now, starts, lo, hi)
                if got:
                    brought.append((r, v, got))
            pending = []
            for r, v, got in brought:
                have = clocks.setdefault((r, v), {})
                for s, o in got.items():
                    if o > have.get(s, o - 1):
                        have[s] = o
                        if o > best.get((r, s, v), o - 1):
                            best[r, s, v] = o

        def out() -> pd.DataFrame:
            nonlocal best
            rows = [(*k, o) for k, o in best.items()]
            best = {}
            return pd.DataFrame(rows, columns=["run", "set_id", "node", "origin_t"])

        for pdf in batches:
            for tk, lo, hi, r, u, v, t, starts in zip(*(pdf[c].tolist() for c in ("task", "slab_lo", "slab_hi", "run", "src", "dst", "t", "starts"))):
                if tk != task:
                    flush()
                    clocks, task, now = {}, tk, None
                if t != now or not strict:
                    if pending:
                        flush()
                        if len(best) > 500_000:
                            yield out()
                        if len(clocks) > limit:
                            clocks = {x: kept for x, have in clocks.items() if (kept := {s: o for s, o in have.items() if t - o <= omega})}
                            limit = max(sweep_above, 2 * len(clocks))
                    now = t
                if starts is None and (r, u) not in clocks:
                    continue
                pending.append((r, u, v, starts, lo, hi))
        flush()
        yield out()

    return run


def run(net: InteractionNetwork, seeds: list[int], omega: int, p: float | Column, **options) -> DataFrame:
    """run, node, origin_t for one set of seeds."""
    sets = net.df.sparkSession.createDataFrame([("set", int(s)) for s in seeds], "set_id string, node long")
    return spread_sets(net, sets, omega, p, **options).drop("set_id")


def spread(result: DataFrame, by: list[str] = ()) -> DataFrame:
    """Mean and deviation of the number of active nodes over runs (M15f)."""
    per = result.groupBy(*by, "run").agg(F.count(F.lit(1)).alias("active"))
    return per.groupBy(*by).agg(F.avg("active").alias("mean"), F.stddev("active").alias("deviation"), F.count(F.lit(1)).alias("runs"))


def grid(net: InteractionNetwork, seed_sets: DataFrame, omegas: list[int], ps: list[float], *, runs: int = 1, seed: int = 42, activation: str = "every") -> DataFrame:
    """omega, p, set_id, run, spread for every combination (M15g). Coins are shared over p, so a run's live contacts at a
    smaller p are among those at a larger."""
    out = None
    for omega in omegas:
        for p in ps:
            found = spread_sets(net, seed_sets, omega, p, runs=runs, seed=seed, activation=activation)
            part = found.groupBy("set_id", "run").agg(F.count(F.lit(1)).alias("spread"))
            part = part.select(F.lit(omega).cast("long").alias("omega"), F.lit(float(p)).alias("p"), "set_id", "run", "spread")
            out = part if out is None else out.unionByName(part)
    return out


def sender_probability(net: InteractionNetwork, salt: str = "p") -> DataFrame:
    """src, p: a fixed pseudo-random probability per sender (M15d)."""
    u = F.conv(F.substring(F.md5(F.concat_ws("|", F.col("src").cast("string"), F.lit(salt)).cast("binary")), 1, 15), 16, 10).cast("long") / F.lit(float(1 << 60))
    return net.df.select("src").distinct().select("src", u.alias("p"))


def closure(edges: DataFrame, base: DataFrame, keys: list[str]) -> DataFrame:
    """Rows (keys..., node) that ``base`` grows to along edges (shared keys..., src, dst); semi-naive, every round stored."""
    shared = [k for k in keys if k in edges.columns]
    edges = stored(edges.select(*shared, "src", "dst").distinct(), "closure-edges")
    known = stored(base.select(*keys, "node").distinct(), "closure")
    delta = known
    for _ in range(MAX_ROUNDS):
        new = edges.join(delta.withColumnRenamed("node", "src"), [*shared, "src"]).select(*keys, F.col("dst").alias("node")).distinct()
        new = stored(new.join(known, [*keys, "node"], "left_anti"), "closure-delta")
        if new.isEmpty():
            break
        larger = stored(known.unionByName(new), "closure")
        discard(known, delta)
        known, delta = larger, new
    else:
        raise RuntimeError("the closure did not settle")
    discard(edges)
    return known


def run_static(edges: DataFrame, seed_sets: DataFrame, p: float, *, runs: int = 1, seed: int = 42) -> DataFrame:
    """run, set_id, node: independent cascade on static edges (B8): each edge is live once per run."""
    live = runs_of(edges.select("src", "dst").distinct(), runs)
    live = live if p >= 1 else live.where(coin(seed, "src", "dst", "run") < p)
    return closure(live, runs_of(seed_sets, runs), ["run", "set_id"])


def run_threshold(edges: DataFrame, seed_sets: DataFrame, *, runs: int = 1, seed: int = 42) -> DataFrame:
    """run, set_id, node: linear threshold on static edges (B9): a node turns once the share of its active in-neighbours
    reaches its random threshold."""
    degree = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("in_degree"))
    known = stored(runs_of(seed_sets, runs).select("run", "set_id", "node").distinct(), "threshold")
    for _ in range(MAX_ROUNDS):
        hit = edges.join(known.withColumnRenamed("node", "src"), "src").groupBy("run", "set_id", "dst").agg(F.count(F.lit(1)).alias("active"))
        new = hit.join(degree, "dst").where(F.col("active") / F.col("in_degree") >= coin(seed, "dst", "run")).select("run", "set_id", F.col("dst").alias("node"))
        new = stored(new.join(known, ["run", "set_id", "node"], "left_anti"), "threshold-new")
        if new.isEmpty():
            return known
        known = stored(known.unionByName(new), "threshold")
    raise RuntimeError("the cascade did not settle")
