"""Exact reach summaries and channels.

A channel is a chain of contacts whose times strictly increase; it lasts last - first + 1. The reach summary of a node has,
for every node some channel of at most ``omega`` leads to, the earliest arrival. Three engines give the same summary:

``slab``      one backward scan per slab of time and shard of targets, in Arrow batches (default);
``fixpoint``  semi-naive joins in Catalyst only, every round stored;
``sweep``     the fixpoint in batches of time from last to first, its live state a table: for windows too full for one task,
              where ``slab`` turns to it by itself.

Both tie rules hold everywhere: ``strict`` contacts of equal time never chain, ``rank`` ones do in the order of their iid.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chanreach.operators import packed
from chanreach.operators.network import InteractionNetwork, nodes
from chanreach.plans import timegrid
from chanreach.plans.storage import discard, stored

SUMMARY = "src long, dst long, end_t long"
FRONTIER = "src long, dst long, start_t long, end_t long"
MAX_ROUNDS = 10_000


# --- engine: slab ---


class BackwardScan:
    """State of one task: for every node its live targets with their earliest arrivals, contacts given last first."""

    def __init__(self, omega: int, strict: bool):
        self.omega, self.strict = omega, strict
        self.live: dict[int, dict[int, int]] = {}

    def step(self, t: int, pairs: list[tuple[int, int, bool]]) -> Iterator[tuple[int, int, int]]:
        """All contacts (src, dst, dst belongs to the shard) of one time; what improves as (src, target, end)."""
        latest = t + self.omega  # an arrival counts below this
        if self.strict and len(pairs) > 1:
            # equal times do not chain: what every contact imports is read before any is applied
            found = [(u, self._imported(v, latest)) for u, v, _ in pairs]
        else:
            found = None
        for k, (u, v, own) in enumerate(pairs):
            imported = found[k][1] if found else self._imported(v, latest)
            have = self.live.get(u)
            if have is None:
                have = self.live[u] = {}
            if own and have.get(v, latest) > t:
                have[v] = t
                yield u, v, t
            for z, end in imported:
                old = have.get(z)
                if old is None or end < old:
                    have[z] = end
                    yield u, z, end

    def _imported(self, v: int, latest: int) -> list[tuple[int, int]]:
        """Live entries of the receiver; stale ones are dropped on the way."""
        entries = self.live.get(v)
        if not entries:
            return []
        good = [(z, e) for z, e in entries.items() if e < latest]
        if 2 * len(good) < len(entries):
            self.live[v] = dict(good)
        return good

    def sweep(self, t: int) -> None:
        """Forgets what no earlier contact can use."""
        latest = t + self.omega
        self.live = {u: kept for u, entries in self.live.items() if (kept := {z: e for z, e in entries.items() if e < latest})}


def _packed(net: InteractionNetwork, omegas: list[int], grid: timegrid.Grid | None, *, leaves: DataFrame | None = None, forward: bool = False, frontier: bool = False, ends: bool = True) -> DataFrame:
    """What the tasks of a scan find, packed; or rows of a frontier. ``leaves`` (src, dst, t, iid) are known pairs beside the
    contacts that lead nowhere further: a scan meets them first."""
    spark = net.df.sparkSession
    schema = packed.FRONTIER if frontier else packed.PACKED
    contacts = net.df.select("src", "dst", "t", "iid").withColumn("leaf", F.lit(False))
    if leaves is not None:
        contacts = contacts.unionByName(leaves.select("src", "dst", "t", "iid").withColumn("leaf", F.lit(True)))
    grid = grid or timegrid.plan(contacts, max(omegas))
    if grid is None:
        return spark.createDataFrame([], schema)
    whole = contacts if leaves is None and not forward and not frontier and packed.WHOLE[0] < grid.contacts <= packed.WHOLE[1] else None
    contacts = contacts.withColumn("own_shard", F.pmod(F.xxhash64("src" if forward else "dst"), F.lit(grid.shards)).cast("int"))
    tasks = timegrid.distribute(contacts, grid, ["src", "dst", "t", "iid", "own_shard", "leaf"], descending=not forward)
    rows = tasks.select("task", "slab_lo", "slab_hi", "src", "dst", "t", (F.col("own_shard") == F.col("shard")).alias("own"), "leaf")
    found = rows.mapInArrow(packed.scan_batches(omegas, net.tie == "strict", forward=forward, frontier=frontier, ends=ends), schema)
    found = packed.found_in(found, grid.contacts)
    return found if whole is None else packed.scanned_whole(found, whole, omegas, net.tie == "strict")


def slab_summary(net: InteractionNetwork, omega: int, grid: timegrid.Grid | None = None) -> DataFrame:
    scan = _packed(net, [omega], grid)
    return packed.scan_of(packed.summary(scan), scan)


# --- engines: fixpoint and sweep ---


def non_dominated(frontier: DataFrame, keys: list[str], carry: list[str] = ()) -> DataFrame:
    """Of the (start_t, end_t) pairs of a key, those that no other beats by starting no earlier and ending no later."""
    order = Window.partitionBy(*keys).orderBy(F.col("start_t").desc(), F.col("end_t"))
    before = F.min("end_t").over(order.rowsBetween(Window.unboundedPreceding, -1))
    return frontier.withColumn("best", before).where(F.col("best").isNull() | (F.col("end_t") < F.col("best"))).select(*keys, "start_t", "end_t", *carry)


def _later(c: str, f: str, strict: bool) -> str:
    return f"{f}.start_t > {c}.t" if strict else f"({f}.start_t > {c}.t or ({f}.start_t = {c}.t and {f}.start_i > {c}.iid))"


def _fix(contacts: DataFrame, omega: int, strict: bool, state: DataFrame | None, base: DataFrame | None = None) -> DataFrame:
    """Frontier (src, dst, start_t, end_t, start_i) of all channels whose first contact is in ``contacts`` and which go on in
    ``contacts`` or in ``state``. A bucket of omega time units turns the range join into an equi-join with one neighbour."""
    c = contacts.select("iid", F.col("src").alias("u"), F.col("dst").alias("v"), "t")
    c = stored(c.withColumn("bucket", F.explode(F.array(F.floor(F.col("t") / omega), F.floor(F.col("t") / omega) + 1))), "fix-contacts")
    keys = ["src", "dst"]
    direct = (contacts if base is None else base).select("src", "dst", F.col("t").alias("start_t"), F.col("t").alias("end_t"), F.col("iid").alias("start_i"), F.lit(0).alias("gen"))

    def extended(f: DataFrame, gen: int) -> DataFrame:
        f = f.select(F.col("src").alias("v"), F.col("dst").alias("z"), "start_t", "end_t", "start_i", F.floor(F.col("start_t") / omega).alias("bucket"))
        hop = c.alias("c").join(f.alias("f"), ["v", "bucket"]).where(f"{_later('c', 'f', strict)} and f.end_t - c.t < {omega}")
        return hop.select(F.col("u").alias("src"), F.col("z").alias("dst"), F.col("t").alias("start_t"), F.col("end_t"), F.col("iid").alias("start_i"), F.lit(gen).alias("gen"))

    def pruned(f: DataFrame) -> DataFrame:
        order = Window.partitionBy(*keys).orderBy(F.col("start_t").desc(), *([] if strict else [F.col("start_i").desc()]), F.col("end_t"), "gen")
        before = F.min("end_t").over(order.rowsBetween(Window.unboundedPreceding, -1))
        return f.withColumn("best", before).where(F.col("best").isNull() | (F.col("end_t") < F.col("best"))).drop("best")

    first = direct if state is None else direct.unionByName(extended(state, 0))
    known, older = stored(pruned(first), "fix-round"), None
    for gen in range(1, MAX_ROUNDS):
        delta = known.where(F.col("gen") == gen - 1)
        if delta.isEmpty():
            break
        new = stored(pruned(known.unionByName(extended(delta, gen))), "fix-round")
        discard(older)
        older, known = known, new
    else:
        raise RuntimeError("the fixpoint did not settle")
    discard(older, c)
    return known.drop("gen")


def frontier(net: InteractionNetwork, omega: int | None, *, engine: str = "slab", grid: timegrid.Grid | None = None, batches: int = 4) -> DataFrame:
    """(src, dst, start_t, end_t): per pair the channels that start latest and end earliest."""
    w = net.omega(omega)
    if engine == "slab":
        grid = grid or timegrid.plan(net.df, w)
        if grid is None or not grid.dense:
            return non_dominated(_packed(net, [w], grid, frontier=True).distinct(), ["src", "dst"])
        engine, batches = "sweep", _batches(net)
    if engine == "fixpoint":
        return non_dominated(_fix(net.df, w, net.tie == "strict", None).select("src", "dst", "start_t", "end_t").distinct(), ["src", "dst"])
    if engine == "sweep":
        return non_dominated(_sweep(net, w, batches).distinct(), ["src", "dst"])
    raise ValueError(engine)


def reach_summary(net: InteractionNetwork, omega: int | None, *, engine: str = "slab", include_self: bool = True, grid: timegrid.Grid | None = None, batches: int = 4, max_pairs: int | None = None) -> DataFrame:
    """src, dst, end_t: earliest arrival over channels of at most ``omega`` (M5); None: any duration (M5d). ``include_self``
    keeps nodes that reach themselves through a cycle (M5e). ``max_pairs`` refuses results that no exact run should make."""
    w = net.omega(omega)
    if engine == "slab":
        grid = grid or timegrid.plan(net.df, w)
        if grid is not None and grid.dense:
            engine, batches = "sweep", _batches(net)
    if engine == "slab":
        out = slab_summary(net, w, grid)
    elif engine == "fixpoint":
        out = combine(_fix(net.df, w, net.tie == "strict", None))
    elif engine == "sweep":
        out = combine(_sweep(net, w, batches))
    else:
        raise ValueError(f"no engine {engine}")
    if max_pairs is not None:
        out = stored(out, "summary")
        if out.count() > max_pairs:
            raise ValueError(f"more than {max_pairs} pairs: use the sketch")
    return out if include_self else out.where("src <> dst")


def combine(found: DataFrame) -> DataFrame:
    """Lowest arrival per pair."""
    return found.groupBy("src", "dst").agg(F.min("end_t").alias("end_t"))


def extend_backward(summary: DataFrame, contacts: DataFrame, omega: int) -> DataFrame:
    """What contacts (src, dst, t) earlier than everything in ``summary`` import from their receivers."""
    s = summary.select(F.col("src").alias("dst"), F.col("dst").alias("z"), "end_t")
    return contacts.join(s, "dst").where(F.col("end_t") - F.col("t") < omega).select("src", F.col("z").alias("dst"), "end_t")


def _batches(net: InteractionNetwork, contacts: int = 20_000_000) -> int:
    return min(1000, max(4, -(-net.df.count() // contacts)))


def _sweep(net: InteractionNetwork, omega: int, batches: int) -> DataFrame:
    """(src, dst, start_t, end_t) of every batch, last first."""
    row = net.df.agg(F.min("t"), F.max("t"), F.percentile_approx("t", [i / batches for i in range(1, batches)] or [0.5], 10_000)).first()
    spark = net.df.sparkSession
    if row[0] is None:
        return spark.createDataFrame([], FRONTIER)
    cuts = sorted({row[0], *[x for x in (row[2] if batches > 1 else []) if x > row[0]], row[1] + 1})
    state, found = None, None
    for lo, hi in reversed(list(zip(cuts[:-1], cuts[1:]))):
        part = _fix(net.df.where(f"t >= {lo} and t < {hi}"), omega, net.tie == "strict", state)
        piece = part.select("src", "dst", "start_t", "end_t")
        found = piece if found is None else found.unionByName(piece)
        # what an earlier contact can still use: all of it starts later than that contact, so one arrival a pair is enough
        alive = part if state is None else part.unionByName(state)
        least = alive.where(F.col("end_t") < lo - 1 + omega).groupBy("src", "dst").agg(F.min(F.struct("end_t", "start_t", "start_i")).alias("m"))
        state, before = stored(least.select("src", "dst", "m.start_t", "m.end_t", "m.start_i"), "sweep-state"), state
        discard(before)
    return found


def reach_summaries(net: InteractionNetwork, omegas: list[int], **options) -> DataFrame:
    """omega, src, dst, end_t for several windows at the cost of the largest (M5g): an arrival that a scan of the largest finds
    counts for every window that its own channel fits, and none that another window needs is left out."""
    if not options:
        grid = timegrid.plan(net.df, max(omegas))
        if grid is None or not grid.dense:
            return packed.summaries(_packed(net, list(omegas), grid), list(omegas))
    f = frontier(net, max(omegas), **options)
    per = f.withColumn("omega", F.explode(F.array(*[F.lit(w).cast("long") for w in omegas]))).where("end_t - start_t < omega")
    return per.groupBy("omega", "src", "dst").agg(F.min("end_t").alias("end_t"))


def reach_to(net: InteractionNetwork, targets: DataFrame, omega: int | None) -> DataFrame:
    """Summary rows of given targets (node) only, without all-pairs work (M5f)."""
    w = net.omega(omega)
    base = net.df.join(targets.select(F.col("node").alias("dst")).distinct(), "dst", "left_semi")
    return combine(_fix(net.df, w, net.tie == "strict", None, base))


def spread_forward(contacts: DataFrame, base: DataFrame, limit: int, keys: list[str], strict: bool = True) -> DataFrame:
    """Rows (keys..., node, origin_t, at_t) that ``base`` (keys..., node, origin_t, at_t, at_i) grows to over contacts (keys'
    contacts..., iid, src, dst, t): a contact after ``at_t`` - or, by rank, of equal time and an iid after ``at_i`` - and less than
    ``limit`` after ``origin_t`` passes the origin on. Per key and node the rows that start latest and arrive earliest are
    kept. ``contacts`` may carry some of ``keys``."""
    shared = [k for k in keys if k in contacts.columns]
    rest = [k for k in keys if k not in shared]
    c = contacts.select(*shared, "iid", "src", "dst", "t")
    # origins share a bucket of ``limit`` units with the contact, or are in the one before
    c = stored(c.withColumn("bucket", F.explode(F.array(F.floor(F.col("t") / limit), F.floor(F.col("t") / limit) - 1))), "spread-contacts")
    full = [*keys, "node"]
    arrival = F.struct("at_t", "at_i")
    order = Window.partitionBy(*full).orderBy(F.col("origin_t").desc(), "at_t", "at_i", "gen")
    before = F.min(arrival).over(order.rowsBetween(Window.unboundedPreceding, -1))
    after = "t > at_t" if strict else "(t > at_t or (t = at_t and iid > at_i))"

    def pruned(f: DataFrame) -> DataFrame:
        return f.withColumn("best", before).where(F.col("best").isNull() | (arrival < F.col("best"))).drop("best")

    # of equal times the iid counts by rank only
    end = F.lit(0).cast("long") if strict else F.col("iid")
    start = F.lit(0).cast("long").alias("at_i") if strict else F.col("at_i")
    known, older = stored(pruned(base.select(*full, "origin_t", "at_t", start, F.lit(0).alias("gen"))), "spread-round"), None
    for gen in range(1, MAX_ROUNDS):
        delta = known.where(F.col("gen") == gen - 1)
        if delta.isEmpty():
            break
        d = delta.select(*keys, F.col("node").alias("src"), "origin_t", "at_t", "at_i", F.floor(F.col("origin_t") / limit).alias("bucket"))
        hop = c.join(d, [*shared, "src", "bucket"]).where(f"{after} and t - origin_t < {limit}")
        new = hop.select(*shared, *rest, F.col("dst").alias("node"), "origin_t", F.col("t").alias("at_t"), end.alias("at_i"), F.lit(gen).alias("gen"))
        new = stored(pruned(known.unionByName(new)), "spread-round")
        discard(older)
        older, known = known, new
    else:
        raise RuntimeError("the spread did not settle")
    discard(older, c)
    return known.drop("gen", "at_i")


class ForwardScan:
    """State of one task: for every node the sources that reach it, each with the latest start, contacts given first to last."""

    def __init__(self, omega: int):
        self.omega = omega
        self.live: dict[int, dict[int, int]] = {}
        self.held, self.limit = 0, 100_000

    def step(self, t: int, pairs: list[tuple[int, int, bool]]) -> Iterator[tuple[int, int]]:
        """All contacts (sender, receiver, sender starts here) of one time; who is reached, as (source, node)."""
        for v, brought in [(v, self._carried(u, t, own)) for u, v, own in pairs]:
            if not brought:
                continue
            have = self.live.setdefault(v, {})
            before = len(have)
            for s, start in brought:
                if start > have.get(s, start - 1):
                    have[s] = start
                yield s, v
            self.held += len(have) - before
        if self.held > self.limit:
            self.live = {v: kept for v, starts in self.live.items() if (kept := {s: a for s, a in starts.items() if t - a < self.omega})}
            self.held = sum(map(len, self.live.values()))
            self.limit = max(100_000, 2 * self.held)

    def _carried(self, u: int, t: int, own: bool) -> list[tuple[int, int]]:
        starts = self.live.get(u)
        good = [(s, a) for s, a in starts.items() if t - a < self.omega and not (own and s == u)] if starts else []
        return [*good, (u, t)] if own else good


def _forward_batches(omega: int, strict: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scan, task, now, pending = None, None, None, []
        best: dict[tuple[int, int], int] = {}

        def flush() -> None:
            nonlocal pending
            if pending:
                for pair in scan.step(now, pending):
                    best.setdefault(pair, now)
                pending = []

        def out() -> pd.DataFrame:
            nonlocal best
            k = np.array(list(best), dtype=np.int64).reshape(-1, 2)
            frame = pd.DataFrame({"src": k[:, 0], "dst": k[:, 1], "end_t": np.fromiter(best.values(), np.int64, len(best))})
            best = {}
            return frame

        for pdf in batches:
            starts = pdf["starts"] & (pdf["slab_lo"] <= pdf["t"]) & (pdf["t"] < pdf["slab_hi"])
            for tk, u, v, t, own in zip(*(pdf[c].tolist() for c in ("task", "src", "dst", "t")), starts.tolist()):
                if tk != task:
                    flush()
                    if task is not None:
                        yield out()
                    scan, task, now = ForwardScan(omega), tk, None
                if t != now or not strict:
                    flush()
                    now = t
                    if len(best) > 1_000_000:
                        yield out()
                pending.append((u, v, own))
        if scan is not None:
            flush()
        yield out()

    return run


def reach_from(net: InteractionNetwork, sources: DataFrame, omega: int | None, *, engine: str = "scan") -> DataFrame:
    """Summary rows of given sources (node) only (M5f). ``scan`` walks each slab with its halo from first to last contact, with the
    starts of these sources alone; ``join`` grows a forward frontier from their contacts, as windows too full for a task do."""
    w = net.omega(omega)
    if engine == "scan":
        grid = timegrid.plan(net.df, w)
        if grid is None:
            return net.df.sparkSession.createDataFrame([], SUMMARY)
        if not grid.dense:
            own = F.broadcast(sources.select(F.col("node").alias("src")).distinct().withColumn("starts", F.lit(True)))
            contacts = net.df.join(own, "src", "left").withColumn("starts", F.coalesce("starts", F.lit(False)))
            tasks = timegrid.distribute(contacts, replace(grid, shards=1), ["src", "dst", "t", "iid", "starts"], descending=False)
            return combine(tasks.mapInPandas(_forward_batches(w, net.tie == "strict"), SUMMARY))
    elif engine != "join":
        raise ValueError(f"no engine {engine}")
    own = net.df.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")
    base = own.select(F.col("src").alias("source"), F.col("dst").alias("node"), F.col("t").alias("origin_t"), F.col("t").alias("at_t"), F.col("iid").alias("at_i"))
    f = spread_forward(net.df, base, w, ["source"], net.tie == "strict")
    return f.groupBy(F.col("source").alias("src"), F.col("node").alias("dst")).agg(F.min("at_t").alias("end_t"))


# --- reading summaries ---


def reach_set(summary: DataFrame) -> DataFrame:
    """src, dst (M6)."""
    return packed.scan_of(summary.select("src", "dst"), getattr(summary, "_scan", None))


def reach_size(summary: DataFrame, all_nodes: DataFrame) -> DataFrame:
    """node, reach for every node, 0 without channels (M7)."""
    size = summary.groupBy("src").agg(F.count(F.lit(1)).alias("reach"))
    return all_nodes.join(size, all_nodes["node"] == size["src"], "left").select("node", F.coalesce("reach", F.lit(0)).alias("reach"))


def _packed_summary(net: InteractionNetwork, omega: int, ends: bool = True) -> DataFrame:
    grid = timegrid.plan(net.df, omega)
    if grid is not None and grid.dense:
        return packed.found_in(_packed_rows(reach_summary(net, omega, grid=grid)), grid.contacts)
    return _packed(net, [omega], grid, ends=ends)


def _packed_rows(summary: DataFrame) -> DataFrame:
    return summary.select(*[F.col(c).cast("long") for c in ("src", "dst", "end_t")]).mapInArrow(packed.pack_rows, packed.PACKED)


def reach_counts(net: InteractionNetwork, omega: int | None) -> DataFrame:
    """As ``reach_size``; sets are counted where they are merged, no pair is a row."""
    size = packed.sizes(_packed_summary(net, net.omega(omega), ends=False))
    all_nodes = nodes(net)
    return all_nodes.join(size, all_nodes["node"] == size["src"], "left").select("node", F.coalesce("reach", F.lit(0).cast("long")).alias("reach"))


def reach_sets(net: InteractionNetwork, omega: int | None) -> DataFrame:
    """The summary's sets, a packed row a source."""
    return packed.sets(_packed_summary(net, net.omega(omega), ends=False))


def pairs_arrived(net: InteractionNetwork, omega: int | None, cuts: list[int]) -> DataFrame:
    """place, pairs: how many pairs some channel joins that has ended by ``cuts[place]``. Those are the pairs of the log up to that
    time, so one scan counts for all prefixes."""
    counts = packed.arrived(_packed_summary(net, net.omega(omega)), cuts)
    return counts.groupBy("place").agg(F.sum("pairs").alias("pairs"))


def earliest_arrival(summary: DataFrame, u: int, v: int) -> DataFrame:
    return summary.where((F.col("src") == u) & (F.col("dst") == v)).select("end_t")


def as_maps(summary: DataFrame) -> DataFrame:
    """src, reached: map of target to earliest arrival (M18); one row per source, for export."""
    pairs = F.map_from_entries(F.sort_array(F.collect_list(F.struct("dst", "end_t"))))
    return summary.groupBy("src").agg(pairs.alias("reached"))


# --- channels ---


def channels(net: InteractionNetwork, omega: int | None, max_hops: int | None = None, sources: list[int] | None = None, limit: int | None = None) -> DataFrame:
    """Every channel of at most ``omega`` (M4): src, dst, start_t, end_t, duration, hops, path. Output-sensitive. A channel meets
    the contacts that may follow by node and by the bucket of its start."""
    w = net.omega(omega)
    c = net.df.select("iid", "src", "dst", "t")
    step = F.struct("src", "dst", "t")
    first = c.where(F.col("src").isin(sources)) if sources else c
    level = first.select("src", "dst", F.col("t").alias("start_t"), F.col("t").alias("end_t"), F.col("iid").alias("end_i"), F.lit(1).alias("hops"), F.array(step).alias("path"))
    nxt = c.select(F.col("src").alias("dst"), F.col("dst").alias("to"), "t", "iid", F.explode(F.array(F.floor(F.col("t") / w), F.floor(F.col("t") / w) - 1)).alias("bucket"))
    after = "t > end_t" if net.tie == "strict" else "(t > end_t or (t = end_t and iid > end_i))"
    out, hops = None, 1
    while True:
        level = stored(level, "channels")
        out = level if out is None else out.unionByName(level)
        if level.isEmpty() or hops == max_hops:
            break
        hop = level.withColumn("bucket", F.floor(F.col("start_t") / w)).join(nxt, ["dst", "bucket"]).where(f"{after} and t - start_t < {w}")
        more = F.concat("path", F.array(F.struct(F.col("dst").alias("src"), F.col("to").alias("dst"), "t")))
        hops += 1
        level = hop.select("src", F.col("to").alias("dst"), "start_t", F.col("t").alias("end_t"), F.col("iid").alias("end_i"), F.lit(hops).alias("hops"), more.alias("path"))
    out = out.select("src", "dst", "start_t", "end_t", (F.col("end_t") - F.col("start_t") + 1).alias("duration"), "hops", "path")
    return out.limit(limit) if limit else out


def channels_between(net: InteractionNetwork, u: int, v: int, omega: int | None, **options) -> DataFrame:
    return channels(net, omega, sources=[u], **options).where(F.col("dst") == v)


def trace(net: InteractionNetwork, omega: int, most: int = 1000) -> DataFrame:
    """Summary after every contact of the backward scan (M5c): step, t, src, dst, end_t. More than ``most`` contacts are refused."""
    rows, now = [], {}
    scan = BackwardScan(omega, net.tie == "strict")
    contacts = sorted(map(tuple, net.df.select("t", "iid", "src", "dst").limit(most + 1).collect()), reverse=True)
    if len(contacts) > most:
        raise ValueError(f"a trace of more than {most} contacts")
    for step, (t, _, u, v) in enumerate(contacts, 1):
        for a, z, end in scan.step(t, [(u, v, True)]):
            now[a, z] = end
        rows += [(step, t, a, z, e) for (a, z), e in sorted(now.items())]
    return net.df.sparkSession.createDataFrame(rows, "step int, t long, src long, dst long, end_t long")


# --- growing summaries ---


def prepend(summary: DataFrame, contacts: DataFrame, omega: int, tie: str = "strict") -> DataFrame:
    """Summary after contacts earlier than all before were added (M8): only their sources change. The scan of the new contacts
    meets the old pairs that they may use first; where a window is too full for a task, joins go on from them."""
    last = contacts.agg(F.max("t")).first()[0]
    if last is None:
        return combine(summary)
    # an old pair's first contact is later than every new one, so its place among starts is its arrival, after all of that time
    near = summary.where(F.col("end_t") - last < omega).select("src", "dst", F.col("end_t").alias("t"), F.lit(1 << 62).alias("iid"))
    grid = timegrid.plan(contacts.select("t").unionByName(near.select("t")), omega)
    if grid.dense:
        state = summary.select("src", "dst", F.col("end_t").alias("start_t"), "end_t", F.lit(1 << 62).alias("start_i"))
        return combine(summary.select("src", "dst", "end_t").unionByName(_fix_over_state(contacts, omega, tie == "strict", state)))
    new = _packed(InteractionNetwork(contacts, tie), [omega], grid, leaves=near)
    return packed.summary(packed.together(new, _packed_rows(summary)))


def _fix_over_state(contacts: DataFrame, omega: int, strict: bool, state: DataFrame) -> DataFrame:
    return _fix(contacts, omega, strict, state).select("src", "dst", "end_t")


def append_forward(known: DataFrame, contacts: DataFrame, omega: int, tie: str = "strict") -> DataFrame:
    """Frontier after contacts later than all before were added (M8a): everyone whose channel ends at a sender may change, so the
    cost of one contact has no bound; kept to show why the scan runs backwards (B11)."""
    # what is known ended before every new contact, also before those of the same time
    base = known.select(F.col("src").alias("source"), F.col("dst").alias("node"), F.col("start_t").alias("origin_t"), F.col("end_t").alias("at_t"), F.lit(-(1 << 62)).alias("at_i"))
    own = contacts.select(F.col("src").alias("source"), F.col("dst").alias("node"), F.col("t").alias("origin_t"), F.col("t").alias("at_t"), F.col("iid").alias("at_i"))
    grown = spread_forward(contacts, base.unionByName(own), omega, ["source"], tie == "strict")
    return grown.select(F.col("source").alias("src"), F.col("node").alias("dst"), F.col("origin_t").alias("start_t"), F.col("at_t").alias("end_t"))


def append_arrivals(early: InteractionNetwork, contacts: DataFrame, omega: int | None) -> DataFrame:
    """Summary of ``early`` after contacts later than all of it were appended (M8a). Known channels that start within the window of
    the first new contact are carried on by a scan from first to last, which needs the latest start of a pair."""
    w = early.omega(omega)
    first = contacts.agg(F.min("t")).first()[0]
    if first is None:
        return reach_summary(early, w)
    open_ = frontier(early.where(F.col("t") > first - w), w).groupBy("src", "dst").agg(F.max("start_t").alias("t"))
    open_ = stored(open_.withColumn("iid", F.lit(-(1 << 62))), "open")
    grid = timegrid.plan(contacts.select("t").unionByName(open_.select("t")), w)
    if grid.dense:
        known = frontier(early, w)
        grown = append_forward(known.where(F.col("start_t") > first - w), contacts, w, early.tie)
        return combine(known.select("src", "dst", "end_t").unionByName(grown.select("src", "dst", "end_t")))
    grown = _packed(InteractionNetwork(contacts, early.tie), [w], grid, leaves=open_, forward=True)
    return packed.summary(packed.together(_packed_summary(early, w), grown))
