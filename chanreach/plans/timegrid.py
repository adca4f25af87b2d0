"""Slabs of time, halos and shards: how a backward scan is divided so that every part is exact (section 4.3).

A channel that starts in a slab [lo, hi) of a window omega ends before hi + omega - 1, so slab and halo hold all of it. Targets
(or sketch cells) never interact, so shards of them are independent. Slabs are cut from a histogram of the log in buckets no
shorter than the window, so a task scans its share of the contacts and at most one bucket more, and a contact is copied to two
slabs at most. Shards only fill idle cores: each of them reads all contacts of its slab. Where even one window holds more than
a task should scan, the grid is ``dense`` and another engine has to take over.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CONTACTS_PER_TASK = 2_000_000
#: Buckets of the histogram, at most; so many small rows come to the driver and are broadcast.
BUCKETS = 1 << 20
#: Above so many slabs their bounds are joined, not written into the plan.
IN_PLAN = 64
#: Above so many tasks, one partition scans several tasks one after the other.
PARTITIONS = 16_384


@dataclass(frozen=True)
class Grid:
    bounds: tuple[int, ...]  # slab i is [bounds[i], bounds[i+1])
    shards: int
    halo: int
    width: int = 0  # of the buckets that bounds are cut from; 0: any bounds
    dense: bool = False
    contacts: int = 0  # of the log, where it was counted

    @property
    def slabs(self) -> int:
        return len(self.bounds) - 1

    @property
    def tasks(self) -> int:
        return self.slabs * self.shards


def cut(counts: np.ndarray, target: int) -> np.ndarray:
    """First buckets of runs of at most ``target`` contacts, or of one bucket."""
    total = np.concatenate([[0], np.cumsum(counts)])
    starts, at = [0], 0
    while True:
        at = max(at + 1, int(np.searchsorted(total, total[at] + target, side="right")) - 1)
        if at >= len(counts):
            return np.array(starts)
        starts.append(at)


def choose(lo: int, hi: int, omega: int, cores: int, width: int, counts: np.ndarray, *, contacts_per_task: int = CONTACTS_PER_TASK) -> Grid:
    """A pure function of the histogram ``counts`` of buckets of ``width`` time units from ``lo`` on."""
    counts = np.asarray(counts, dtype=np.int64)
    target = max(1, min(contacts_per_task, -(-int(counts.sum()) // cores)))
    starts = cut(counts, target)
    bounds = (*(lo + int(s) * width for s in starts), hi + 1)
    halo = max(0, omega - 1)
    return Grid(bounds, max(1, -(-cores // len(starts))), halo, width, int(scanned(counts, starts, halo > 0).max()) > 4 * contacts_per_task, int(counts.sum()))


def scanned(counts: np.ndarray, starts: np.ndarray, halo: bool = True) -> np.ndarray:
    """Contacts that each slab's tasks read, at most: its own buckets and, for the halo, the one that follows."""
    counts = np.asarray(counts, dtype=np.int64)
    own = np.add.reduceat(counts, starts)
    after = np.append(counts[starts[1:]], 0) if halo else 0
    return own + after


def plan(contacts: DataFrame, omega: int, cores: int | None = None, slabs: int | None = None, shards: int | None = None, *, contacts_per_task: int = CONTACTS_PER_TASK) -> Grid | None:
    """Two aggregates over the contacts; None without any. ``slabs`` and ``shards`` overrule the choice."""
    cores = cores or contacts.sparkSession.sparkContext.defaultParallelism
    m, lo, hi = contacts.agg(F.count(F.lit(1)), F.min("t"), F.max("t")).first()
    if not m:
        return None
    span = hi - lo + 1
    least = 1 if slabs else omega
    # some 64 buckets a slab are fine enough
    slabs_wanted = max(cores, -(-m // contacts_per_task))
    width = max(least, -(-span // min(BUCKETS, max(1024, 64 * slabs_wanted))))
    found = contacts.groupBy(F.floor((F.col("t") - lo) / width).cast("long").alias("b")).agg(F.count(F.lit(1)).alias("n")).toPandas()
    counts = np.zeros(-(-span // width), dtype=np.int64)
    counts[found["b"].to_numpy()] = found["n"].to_numpy()
    if slabs:
        total = np.cumsum(counts)
        cuts = sorted({lo + (int(np.searchsorted(total, m * i / slabs)) + 1) * width for i in range(1, slabs)})
        return Grid((lo, *[c for c in cuts if lo < c <= hi], hi + 1), shards or 1, max(0, omega - 1), contacts=m)
    grid = choose(lo, hi, omega, cores, width, counts, contacts_per_task=contacts_per_task)
    return replace(grid, shards=shards) if shards else grid


def distribute(contacts: DataFrame, grid: Grid, columns: list[str], descending: bool = True) -> DataFrame:
    """Contacts copied to every slab whose halo reaches them and to every shard, in time order; a partition holds whole tasks."""
    if grid.width and grid.slabs > IN_PLAN:
        spread = _by_bucket(contacts, grid)
    else:
        bounds = F.array(*[F.lit(b) for b in grid.bounds])
        # slab i holds t if bounds[i] <= t < bounds[i+1] + halo
        slab_of = lambda t: F.size(F.filter(bounds, lambda b: b <= t)) - 1
        first, last = F.greatest(slab_of(F.col("t") - grid.halo), F.lit(0)), F.least(slab_of(F.col("t")), F.lit(grid.slabs - 1))
        spread = contacts.withColumn("slab", F.explode(F.sequence(first, last)))
        spread = spread.withColumn("slab_lo", F.element_at(bounds, F.col("slab") + 1)).withColumn("slab_hi", F.element_at(bounds, F.col("slab") + 2))
    spread = spread.withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(grid.shards - 1)))).withColumn("task", F.col("slab") * grid.shards + F.col("shard"))
    order = [F.col("t").desc(), F.col("iid").desc()] if descending else [F.col("t"), F.col("iid")]
    keyed = spread.select("task", "shard", "slab_lo", "slab_hi", *columns)
    parts = min(grid.tasks, PARTITIONS)
    part = F.floor(F.col("task").cast("long") * parts / grid.tasks).cast("int")
    return keyed.repartitionById(parts, part).sortWithinPartitions("task", *order)


def _by_bucket(contacts: DataFrame, grid: Grid) -> DataFrame:
    """Slabs by a broadcast table of buckets (at most BUCKETS rows). Slabs are whole buckets no shorter than the window, so a
    contact's halo copy goes to the slab before its own, or nowhere."""
    import pandas as pd

    spark = contacts.sparkSession
    bounds = np.array(grid.bounds, dtype=np.int64)
    first = (bounds[:-1] - bounds[0]) // grid.width
    n = int(-(-(bounds[-1] - bounds[0]) // grid.width))
    slab = np.searchsorted(first, np.arange(n), side="right") - 1
    table = spark.createDataFrame(pd.DataFrame({"bucket": np.arange(n), "own": slab.astype(np.int32), "own_lo": bounds[slab], "own_hi": bounds[slab + 1], "before_lo": bounds[np.maximum(slab - 1, 0)]}))
    bucket: Column = F.floor((F.col("t") - int(bounds[0])) / grid.width).cast("long")
    placed = contacts.withColumn("bucket", bucket).join(F.broadcast(table), "bucket").drop("bucket")
    place = lambda i, lo, hi: F.struct(i.alias("slab"), lo.alias("slab_lo"), hi.alias("slab_hi"))
    own = place(F.col("own"), F.col("own_lo"), F.col("own_hi"))
    near = place(F.col("own") - 1, F.col("before_lo"), F.col("own_lo"))
    copies = F.when((F.col("own") > 0) & (F.col("t") - F.col("own_lo") < grid.halo), F.array(own, near)).otherwise(F.array(own))
    return placed.withColumn("at", F.explode(copies)).select(*contacts.columns, "at.*")
