"""Time-versioned sketches: per node and cell a staircase of (rank, end_t) pairs.

A pair beats another if its rank is no lower and its time no later. What is kept per cell is the staircase of unbeaten pairs:
ranks rise strictly with time. So the same sketch answers "how many distinct targets by time T" for every T.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chanreach.functions import hll
from chanreach.functions.hashing import cell_rank
from chanreach.operators import exact
from chanreach.operators.network import InteractionNetwork
from chanreach.plans import timegrid

STAIRCASE = "node long, cell int, rank byte, end_t long"
REGISTERS = "node long, cell int, rank byte"


def staircase(pairs: DataFrame, keys: list[str] = ("node", "cell")) -> DataFrame:
    """Unbeaten (rank, end_t) pairs of each cell (M11a): a running maximum of the rank in time order."""
    order = Window.partitionBy(*keys).orderBy("end_t", F.col("rank").desc()).rowsBetween(Window.unboundedPreceding, -1)
    best = F.coalesce(F.max("rank").over(order), F.lit(0))
    return pairs.withColumn("best", best).where("rank > best").select(*keys, "rank", "end_t")


def add(sketch: DataFrame, node: int, cell: int, rank: int, t: int) -> DataFrame:
    """One pair more."""
    row = sketch.sparkSession.createDataFrame([(node, cell, rank, t)], STAIRCASE)
    return staircase(sketch.unionByName(row))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Union of two sketches."""
    return staircase(a.unionByName(b))


def merge_within(a: DataFrame, b: DataFrame, t: int, omega: int) -> DataFrame:
    """``a`` with the pairs of ``b`` that end within ``omega`` of ``t``."""
    return merge(a, b.where(F.col("end_t") - t < omega))


def expire(sketch: DataFrame, now: int, omega: int) -> DataFrame:
    """Without pairs that a contact at ``now`` or before cannot use (M11d); only ever for the state of a scan."""
    return sketch.where(F.col("end_t") - now < omega)


def estimate_at(sketch: DataFrame, t: int, omega: int, k: int) -> DataFrame:
    """Distinct targets per node reached in [t, t + omega - 1] (M11e)."""
    live = sketch.where(F.col("end_t").between(t, t + omega - 1))
    return hll.estimate(live.groupBy("node", "cell").agg(F.max("rank").alias("rank")), ["node"], k)


# --- the scan ---


#: Bits of a key: rank, place of the time, cell.
RANK_BITS, TIME_BITS = 6, 32
_LATEST = (1 << TIME_BITS) - 1


class SketchScan:
    """State of one task: for every node one sorted array of keys (cell, time, falling rank), for one block of cells.

    Contacts come last first, so times are numbered as they appear, and a key holds the number counted down: keys of a cell
    sort by rising time. Two sorted arrays merge by a stable sort, which finds the runs; a running maximum of (cell, rank)
    then drops what is beaten. Contacts of one time are merged together. What goes stale is folded into ``peak`` (the highest
    rank of each cell), which is handed out once it has grown large."""

    def __init__(self, omega: int, strict: bool, cells: int, keep_all: bool):
        self.omega, self.strict, self.cells, self.keep_all = omega, strict, cells, keep_all
        self.live: dict[int, np.ndarray] = {}
        self.peak: dict[int, np.ndarray] = {}
        self.dropped: list[tuple[int, np.ndarray]] = []
        self.times: list[int] = []
        self.oldest = 0  # the first number whose time is still within the window
        self.contacts = self.adds = self.merges = self.candidates = self.held = self.longest = 0

    def step(self, t: int, contacts: list[tuple[int, int, int, bool]]) -> None:
        """All contacts (src, dst, code of dst, code is in the block) of one time; codes are cell * 64 + rank."""
        self.times.append(t)
        while self.times[self.oldest] >= t + self.omega:
            self.oldest += 1
        now = _LATEST - (len(self.times) - 1)
        self.contacts += len(contacts)
        if len(contacts) > 4 and self.strict:
            self._together(contacts, now)
            return
        found = [self._imported(v) for _, v, _, _ in contacts] if self.strict and len(contacts) > 1 else None
        for i, (u, v, code, own) in enumerate(contacts):
            new = found[i] if found else self._imported(v)
            if own:
                self.adds += 1
                new = np.concatenate((new, [self._key(code, now)]))
            if len(new):
                self.merges += 1
                self.candidates += len(new)
                have = self.live.get(u)
                if have is None:
                    self._put(u, new if not own else self._unbeaten(np.sort(new, kind="stable")))
                else:
                    both = np.concatenate((have, new))
                    both.sort(kind="stable")
                    self._put(u, self._unbeaten(both))

    def _together(self, contacts: list[tuple[int, int, int, bool]], now: int) -> None:
        """Contacts of one time: all imports are read first, then one sort merges them into all senders."""
        nothing = np.zeros(0, np.int64)
        senders: dict[int, int] = {}
        parts, owner = [], []
        for u, v, code, own in contacts:
            i = senders.setdefault(u, len(senders))
            new = self._imported(v)
            if own:
                self.adds += 1
                parts.append([self._key(code, now)])
                owner.append((i, 1))
            if len(new):
                parts.append(new)
                owner.append((i, len(new)))
            if own or len(new):
                self.merges += 1
                self.candidates += own + len(new)
        if not parts:
            return
        touched = {i for i, _ in owner}
        for u, i in senders.items():
            if i in touched:
                have = self.live.get(u, nothing)
                parts.append(have)
                owner.append((i, len(have)))
        keys = np.concatenate(parts).astype(np.int64)
        who = np.repeat([i for i, _ in owner], [n for _, n in owner])
        order = np.lexsort((keys, who))
        keys, who = keys[order], who[order]
        code = self._codes(keys) + (who << 32)
        keep = np.ones(len(keys), bool)
        keep[1:] = code[1:] > np.maximum.accumulate(code)[:-1]
        keys, who = keys[keep], who[keep]
        edges = np.searchsorted(who, np.arange(len(senders) + 1))
        for u, i in senders.items():
            if edges[i + 1] > edges[i]:
                # a copy, so that the large array is not kept alive by its slices
                self._put(u, keys[edges[i] : edges[i + 1]].copy())

    def _put(self, u: int, keys: np.ndarray) -> None:
        old = self.live.get(u)
        self.held += len(keys) - (len(old) if old is not None else 0)
        self.longest = max(self.longest, self.held)
        self.live[u] = keys

    @staticmethod
    def _key(code: int, now: int) -> int:
        return ((code >> RANK_BITS) << (TIME_BITS + RANK_BITS)) | (now << RANK_BITS) | (63 - (code & 63))

    @staticmethod
    def _codes(keys: np.ndarray) -> np.ndarray:
        return ((keys >> (TIME_BITS + RANK_BITS)) << RANK_BITS) | (63 - (keys & 63))

    def _unbeaten(self, keys: np.ndarray) -> np.ndarray:
        code = self._codes(keys)
        keep = np.ones(len(keys), bool)
        keep[1:] = code[1:] > np.maximum.accumulate(code)[:-1]
        return keys[keep]

    def _imported(self, v: int) -> np.ndarray:
        """What the receiver has within the window; the rest of it goes to ``peak``."""
        keys = self.live.get(v)
        if keys is None:
            return np.zeros(0, np.int64)
        if self.oldest:
            good = ((keys >> RANK_BITS) & _LATEST) <= _LATEST - self.oldest
            if not good.all():
                self._fold(v, keys[~good])
                keys = keys[good]
                self._put(v, keys)
        return keys

    def _fold(self, u: int, keys: np.ndarray) -> None:
        if self.keep_all:
            self.dropped.append((u, keys))
            return
        peak = self.peak.get(u)
        if peak is None:
            peak = self.peak[u] = np.zeros(self.cells, np.int8)
        code = self._codes(keys)
        # ranks of a cell rise with the keys, so the last one written is the highest
        cell, rank = code >> RANK_BITS, (code & 63).astype(np.int8)
        peak[cell] = np.maximum(peak[cell], rank) if len(cell) == 1 or (cell[1:] != cell[:-1]).all() else _highest(peak, cell, rank)

    def sweep(self) -> None:
        """Forgets what no earlier contact can use."""
        for v in list(self.live):
            if not len(self._imported(v)):
                del self.live[v]

    def large(self) -> bool:
        return len(self.peak) * self.cells > 1 << 26 or sum(len(k) for _, k in self.dropped[-1:]) and len(self.dropped) > 200_000

    def taken(self, base: int, last: bool) -> Iterator[np.ndarray]:
        """Rows (node, cell, rank) or (node, cell, rank, end) of what was folded; with ``last``, of all."""
        if last:
            for u, keys in self.live.items():
                self._fold(u, keys)
            self.live = {}
        if self.keep_all:
            times = np.array(self.times, dtype=np.int64)
            for u, keys in self.dropped:
                code, place = self._codes(keys), _LATEST - ((keys >> RANK_BITS) & _LATEST)
                yield np.stack([np.full(len(keys), u), (code >> RANK_BITS) + base, code & 63, times[place]], 1)
            self.dropped = []
        else:
            for u, peak in self.peak.items():
                c = np.flatnonzero(peak)
                yield np.stack([np.full(len(c), u), c + base, peak[c].astype(np.int64)], 1)
            self.peak = {}


def _highest(peak: np.ndarray, cell: np.ndarray, rank: np.ndarray) -> np.ndarray:
    top = peak.copy()
    np.maximum.at(top, cell, rank)
    return top[cell]


ACCOUNT = "slab_lo long, block int, contacts long, adds long, merges long, candidates long, longest long"


def _scan_batches(omega: int, strict: bool, block: int, keep_all: bool, account: bool = False, sweep_every: int = 50_000):
    names = ["node", "cell", "rank", "end_t"] if keep_all else ["node", "cell", "rank"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scan, task, lo, base = None, None, 0, 0
        now, pending, steps = None, [], 0

        def out(last: bool) -> Iterator[pd.DataFrame]:
            if account:
                if last:
                    row = (lo, base // block, scan.contacts, scan.adds, scan.merges, scan.candidates, scan.longest)
                    yield pd.DataFrame([row], columns=[c.split()[0] for c in ACCOUNT.split(", ")])
                return
            rows: list[np.ndarray] = []
            for part in scan.taken(base, last):
                rows.append(part)
                if len(rows) == 512:
                    yield pd.DataFrame(np.concatenate(rows), columns=names)
                    rows = []
            if rows:
                yield pd.DataFrame(np.concatenate(rows), columns=names)

        for pdf in batches:
            for tk, sh, a, u, v, t, cell, rank in zip(*(pdf[c].tolist() for c in ("task", "shard", "slab_lo", "src", "dst", "t", "dst_cell", "dst_rank"))):
                if tk != task:
                    if scan is not None:
                        if pending:
                            scan.step(now, pending)
                        yield from out(True)
                    scan, task, lo, base, now, pending = SketchScan(omega, strict, block, keep_all), tk, a, sh * block, None, []
                if t != now or not strict:
                    if pending:
                        scan.step(now, pending)
                    now, pending, steps = t, [], steps + 1
                    if steps % sweep_every == 0:
                        scan.sweep()
                    if steps % 256 == 0 and scan.large():
                        yield from out(False)
                pending.append((u, v, (cell - base) * 64 + rank, base <= cell < base + block))
        if scan is not None:
            if pending:
                scan.step(now, pending)
            yield from out(True)

    return run


def _reach(net: InteractionNetwork, omega: int | None, k: int, algo: str, grid: timegrid.Grid | None, keep_all: bool, account: bool = False) -> DataFrame:
    w = net.omega(omega)
    schema = ACCOUNT if account else STAIRCASE if keep_all else REGISTERS
    grid = grid or timegrid.plan(net.df, w)
    if grid is None:
        return net.df.sparkSession.createDataFrame([], schema)
    cells = 1 << k
    # blocks of cells are the shards; a power of two of them divides the cells evenly
    shards = 1 << min(k, max(0, (grid.shards - 1).bit_length()))
    grid = replace(grid, shards=shards)
    cell, rank = cell_rank(F.col("dst"), k, algo)
    contacts = net.df.withColumn("dst_cell", cell).withColumn("dst_rank", rank.cast("int"))
    tasks = timegrid.distribute(contacts, grid, ["src", "dst", "t", "iid", "dst_cell", "dst_rank"])
    return tasks.mapInPandas(_scan_batches(w, net.tie == "strict", cells // shards, keep_all, account), schema)


def scan_account(net: InteractionNetwork, omega: int | None, k: int = 9, *, algo: str = "xxhash64", grid: timegrid.Grid | None = None) -> DataFrame:
    """What a scan does (C10), a row per task: contacts read, pairs added, merges, candidate pairs that merges looked at, and the
    most pairs held at once."""
    return _reach(net, omega, k, algo, grid, False, True)


def reach_registers(net: InteractionNetwork, omega: int | None, k: int = 9, *, algo: str = "xxhash64", grid: timegrid.Grid | None = None) -> DataFrame:
    """node, cell, rank: a plain sketch of every node's reach set, from one backward scan of versioned sketches (M12). Equal to
    hashing the exact reach sets, without ever holding them."""
    return hll.merge_all(_reach(net, omega, k, algo, grid, False), ["node"])


def reach_staircase(net: InteractionNetwork, omega: int | None, k: int = 9, *, algo: str = "xxhash64", grid: timegrid.Grid | None = None) -> DataFrame:
    """node, cell, rank, end_t: the unbeaten (rank, earliest arrival) pairs of every reach set."""
    return staircase(_reach(net, omega, k, algo, grid, True))


def reach_registers_relational(net: InteractionNetwork, omega: int | None, k: int = 9, *, algo: str = "xxhash64") -> DataFrame:
    """The same registers by joins only, for cross-checks: exact pairs, hashed."""
    pairs = exact.reach_summary(net, omega, engine="fixpoint")
    return hll.build(pairs.select(F.col("src").alias("node"), "dst"), ["node"], "dst", k, algo)


def from_summary(summary: DataFrame, k: int, algo: str = "xxhash64") -> DataFrame:
    """Staircase of exact pairs (the invariant that reach_staircase is held against)."""
    cell, rank = cell_rank(F.col("dst"), k, algo)
    return staircase(summary.select(F.col("src").alias("node"), cell.alias("cell"), rank.alias("rank"), "end_t"))


def reach_estimate(registers: DataFrame, k: int) -> DataFrame:
    """node, est."""
    return hll.estimate(registers, ["node"], k)


def sliding_distinct(df: DataFrame, group: list[str], ts: str, item: str, omega: int, k: int, algo: str = "xxhash64") -> DataFrame:
    """Per row, the estimated number of distinct items of its group in the trailing window of ``omega`` units.

    The staircase looks backwards here: per cell, of two pairs the newer and higher-ranked one wins, so a cell keeps few pairs
    and no row meets another. Each group's rows are cut into chunks of time with a halo of one window, as a scan's slabs are,
    and a sorted pass over a chunk keeps the staircases."""
    cell, rank = cell_rank(F.col(item), k, algo)
    keys = [f"g{i}" for i in range(len(group))]
    rows = df.select(*[F.col(c).alias(g) for c, g in zip(group, keys)], F.col(ts).cast("long").alias("at"), cell.alias("cell"), rank.cast("int").alias("rank"))
    # chunks of at least eight windows: a row goes to its own, and to the next one's halo
    chunk = 8 * omega
    own, last = F.floor(F.col("at") / chunk), F.floor((F.col("at") + omega - 1) / chunk)
    rows = rows.withColumn("chunk", F.explode(F.sequence(own, last))).withColumn("own", F.col("chunk") == own)
    cells = 1 << k
    kinds = dict(rows.dtypes)
    schema = ", ".join([*(f"{g} {kinds[g]}" for g in keys), "at long, est double"])
    spread = rows.repartition(*keys, "chunk").sortWithinPartitions(*keys, "chunk", "at")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, ranks, newest, waiting, now, found = None, None, None, [], None, []

        def answer() -> None:
            # rows of one time count together
            if waiting and any(w[2] for w in waiting):
                found.append((*key[:-1], now, float(hll.estimate_array(ranks[None, :])[0])))

        for pdf in batches:
            for row in zip(*(pdf[c].tolist() for c in (*keys, "chunk", "at", "cell", "rank", "own"))):
                mine, (at, c, r, is_own) = row[: len(keys) + 1], row[len(keys) + 1 :]
                if mine != key or at != now:
                    answer()
                    if mine != key:
                        key, ranks, newest = mine, np.zeros(cells, np.int64), {}
                    now, waiting = at, []
                    for cc in [cc for cc, pairs in newest.items() if pairs[0][0] <= at - omega]:
                        pairs = [p for p in newest[cc] if p[0] > at - omega]
                        ranks[cc] = pairs[0][1] if pairs else 0
                        if pairs:
                            newest[cc] = pairs
                        else:
                            del newest[cc]
                # (time, rank), oldest and highest first: a newer pair drops those that rank no higher
                pairs = newest.setdefault(c, [])
                while pairs and pairs[-1][1] <= r:
                    pairs.pop()
                pairs.append((at, r))
                ranks[c] = pairs[0][1]
                waiting.append((c, r, is_own))
                if len(found) > 50_000:
                    yield pd.DataFrame(found, columns=[*keys, "at", "est"])
                    found.clear()
        answer()
        yield pd.DataFrame(found, columns=[*keys, "at", "est"])

    out = spread.mapInPandas(run, schema)
    return out.select(*[F.col(g).alias(c) for c, g in zip(group, keys)], "at", "est")
