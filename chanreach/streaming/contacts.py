"""Live forms (S1-S9): slabs that become final behind a watermark, and operators that can run forward.

Reach summaries cannot: a later contact may change any node. So a stream is cut into slabs, and a slab [lo, hi) is final once
no contact before hi + omega - 1 can still come; only then is it scanned backwards, with its halo.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from chanreach.functions import hll
from chanreach.operators import exact
from chanreach.operators.network import InteractionNetwork
from chanreach.plans import timegrid
from chanreach.plans.storage import scratch
from chanreach.session import ship
from chanreach.sources.networks import micros, topic

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def split_by_day(spark: SparkSession, sf_dir: str, last: int = 0) -> str:
    """The events as one file a day, to play them as a stream in the order of days; the first ``last`` days come at the end."""
    path = scratch(spark, "event-days")
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("day", F.to_date("ts"))
    e.repartition("day").sortWithinPartitions("ts").write.partitionBy("day").parquet(path)
    # a stream takes files by their time
    jvm = spark._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())
    days = sorted(str(x.getPath()) for x in fs.listStatus(root) if x.isDirectory())
    for i, day in enumerate(days[last:] + days[:last]):
        for f in fs.listStatus(jvm.org.apache.hadoop.fs.Path(day)):
            fs.setTimes(f.getPath(), 1_600_000_000_000 + i * 60_000, -1)
    return path


def read_events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """Contacts (iid, src, dst, t, at) from event files."""
    reader = ship(spark).readStream.schema(EVENTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    e = reader.parquet(path)
    return e.select(
        F.col("event_id").alias("iid"), F.col("user_id").alias("src"), topic().alias("dst"), micros("ts").alias("t"), F.col("ts").cast("timestamp").alias("at"), "event_type"
    )


def drain(stream: DataFrame, mode: str = "append", name: str = "drained") -> DataFrame:
    """Runs a stream over what is there and returns its rows; batches go to the shared folder, once each."""
    spark = stream.sparkSession
    out = scratch(spark, name)
    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/empty")

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch-{number}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", scratch(spark, name + "-state")).trigger(availableNow=True).foreachBatch(write).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(out)


class SlabFinalizer:
    """Appends contacts to a log and scans the slabs that have become final (S1-S4). A slab's summary is written to a folder
    of its own, so a repeated batch overwrites the same rows; contacts older than a final slab go to a side table.

    What is known of the log - the latest time seen, the first slab, the first slab that is not final - is written to the folder
    with every batch, and read from there by whoever goes on: a restarted query treats the same contacts as late and writes the
    same ranges, and a batch that is repeated starts from what the batch before it left."""

    def __init__(self, spark: SparkSession, slab: int, omega: int, lateness: int, root: str | None = None):
        self.spark, self.slab, self.omega, self.lateness = spark, slab, omega, lateness
        self.root = root or scratch(spark, "slabs")
        self.seen: int | None = None
        self.final: int | None = None  # slabs below this number are final
        self.first: int | None = None
        self.number: int | None = None
        self._resume(1 << 62)

    def _resume(self, before: int) -> None:
        """What the latest batch below ``before`` left."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/progress")
        fs = path.getFileSystem(self.spark._jsparkSession.sessionState().newHadoopConf())
        rows = self.spark.read.parquet(f"{self.root}/progress").where(F.col("batch") < before).orderBy(F.col("batch").desc()).limit(1).collect() if fs.exists(path) else []
        self.number, self.seen, self.final, self.first = (rows[0]["batch"], rows[0]["seen"], rows[0]["final"], rows[0]["first"]) if rows else (None, None, None, None)

    def _record(self, number: int) -> None:
        row = [(self.seen, self.final, self.first)]
        self.spark.createDataFrame(row, "seen long, final long, first long").coalesce(1).write.mode("overwrite").parquet(f"{self.root}/progress/batch={number}")
        self.number = number

    def batch(self, contacts: DataFrame, number: int) -> None:
        if self.number is not None and self.number >= number:
            self._resume(number)
        contacts = contacts.select("iid", "src", "dst", "t").withColumn("slab", F.floor(F.col("t") / self.slab)).persist()
        row = contacts.agg(F.min("slab"), F.max("t")).first()
        if row[0] is None:
            contacts.unpersist()
            return
        late = F.col("slab") < (self.final if self.final is not None else -(1 << 60))
        contacts.where(late).write.mode("overwrite").parquet(f"{self.root}/late/batch={number}")
        contacts.where(~late).write.mode("overwrite").parquet(f"{self.root}/log/batch={number}")
        contacts.unpersist()
        self.seen = max(self.seen or row[1], row[1])
        if self.final is None:
            self.first = row[0] if self.first is None else min(self.first, row[0])
        # the watermark is ours: the largest time seen less the allowed lateness
        self.finalize((self.seen - self.lateness - self.omega + 1) // self.slab)
        self._record(number)

    def finalize(self, upto: int) -> None:
        start = self.final if self.final is not None else self.first
        if start is None or upto <= start:
            return
        log = self.spark.read.option("basePath", f"{self.root}/log").parquet(f"{self.root}/log")
        lo, hi = start * self.slab, upto * self.slab
        part = log.where(F.col("slab").between(start, (hi + self.omega) // self.slab) & (F.col("t") < hi + self.omega - 1)).select("iid", "src", "dst", "t")
        grid = timegrid.Grid(tuple(range(lo, hi + 1, self.slab)), 1, self.omega - 1)
        found = exact.slab_summary(InteractionNetwork(part), self.omega, grid)
        found.write.mode("overwrite").parquet(f"{self.root}/final/slabs={start}-{upto}")
        self.final = upto

    def summary(self) -> DataFrame:
        return exact.combine(self.spark.read.parquet(f"{self.root}/final").select("src", "dst", "end_t"))

    def late(self) -> DataFrame:
        """Contacts that came after their slab was final."""
        return self.spark.read.parquet(f"{self.root}/late").select("iid", "src", "dst", "t")

    def run(self, stream: DataFrame) -> SlabFinalizer:
        q = stream.writeStream.option("checkpointLocation", f"{self.root}/state").trigger(availableNow=True).foreachBatch(self.batch).start()
        q.awaitTermination()
        return self

    def close(self) -> SlabFinalizer:
        """No more contacts will come: all slabs are final."""
        if self.seen is not None:
            self.finalize(self.seen // self.slab + 1)
            self._record((self.number or 0) + 1 if self.number is not None else 0)
        return self


# --- reports and joins (S2, S5, S8) ---


def hourly_counts(stream: DataFrame, lateness: str = "1 hour") -> DataFrame:
    return stream.withWatermark("at", lateness).groupBy(F.window("at", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding_counts(stream: DataFrame, lateness: str = "1 hour") -> DataFrame:
    return stream.withWatermark("at", lateness).groupBy(F.window("at", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))


def session_counts(stream: DataFrame, gap: str = "2 hours", lateness: str = "1 hour") -> DataFrame:
    return stream.withWatermark("at", lateness).groupBy("src", F.session_window("at", gap)).agg(F.count(F.lit(1)).alias("n"))


def distinct_contacts(stream: DataFrame, lateness: str = "1 hour") -> DataFrame:
    """Each iid once within the watermark."""
    return stream.withWatermark("at", lateness).dropDuplicatesWithinWatermark(["iid"])


def with_static(stream: DataFrame, attributes: DataFrame, key: str) -> DataFrame:
    return stream.join(attributes, key, "left")


def followed(a: DataFrame, b: DataFrame, minutes: int = 10, lateness: str = "1 hour") -> DataFrame:
    """Live two-hop channels: a contact, then within minutes one that its receiver sends."""
    x = a.select(F.col("iid").alias("first"), F.col("dst").alias("node"), F.col("at").alias("at1")).withWatermark("at1", lateness)
    y = b.select(F.col("iid").alias("second"), F.col("src").alias("node2"), F.col("at").alias("at2")).withWatermark("at2", lateness)
    near = f"node = node2 and at2 > at1 and at2 < at1 + interval {minutes} minutes"
    return x.join(y, F.expr(near)).select("first", "second")


# --- stateful operators (S6, S7) ---


def live_cascade(stream: DataFrame, seeds: list[int], omega: int, runs: int = 1) -> DataFrame:
    """run, node, origin_t as nodes turn active (S6). ``stream``: contacts whose coin fell, in time order over batches. State
    per run: the nodes whose clock is at most ``omega`` old."""
    seed_set = set(seeds)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        clock: dict[int, int] = pickle.loads(state.get[0]) if state.exists else {}
        rows = pd.concat(list(batches)).sort_values(["t", "iid"])
        out, last = [], None
        pending: list[tuple[int, int]] = []
        for u, v, t in zip(rows["src"].tolist(), rows["dst"].tolist(), rows["t"].tolist()):
            if t != last:
                for w, o in pending:
                    if o > clock.get(w, -1):
                        clock[w] = o
                pending, last = [], t
            if u in seed_set:
                if t > clock.get(u, -1):
                    clock[u] = t
                out.append((key[0], u, t))
            o = clock.get(u)
            if o is not None and t - o <= omega:
                pending.append((v, o))
                out.append((key[0], v, o))
        for w, o in pending:
            if o > clock.get(w, -1):
                clock[w] = o
        if last is not None:
            clock = {w: o for w, o in clock.items() if last - o <= omega}
        state.update((pickle.dumps(clock),))
        found = pd.DataFrame(out, columns=["run", "node", "origin_t"])
        yield found.groupby(["run", "node"], as_index=False)["origin_t"].max() if len(found) else found.astype({"run": "int32", "node": "int64", "origin_t": "int64"})

    per_run = stream.withColumn("run", F.explode(F.sequence(F.lit(1), F.lit(runs))))
    return per_run.groupBy("run").applyInPandasWithState(step, "run int, node long, origin_t long", "clock binary", "append", GroupStateTimeout.NoTimeout)


def live_distinct(stream: DataFrame, omega: int, k: int) -> DataFrame:
    """src, t, est: estimated distinct targets of each sender in the trailing window after each batch (S7), from a staircase
    that looks backwards: of two pairs the newer and higher-ranked wins. ``stream`` carries cell and rank."""
    cells = 1 << k

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        pairs: list[tuple[int, int, int]] = pickle.loads(state.get[0]) if state.exists else []
        rows = pd.concat(list(batches))
        pairs += list(zip(rows["cell"].tolist(), rows["rank"].tolist(), rows["t"].tolist()))
        now = max(t for _, _, t in pairs)
        best: dict[int, int] = {}
        kept = []
        # newest first; what is older must rank higher to matter
        for c, r, t in sorted((p for p in pairs if now - p[2] < omega), key=lambda p: (-p[2], -p[1])):
            if r > best.get(c, 0):
                best[c] = r
                kept.append((c, r, t))
        state.update((pickle.dumps(kept),))
        ranks = np.zeros(cells, dtype=np.int64)
        for c, r in best.items():
            ranks[c] = r
        yield pd.DataFrame({"src": [key[0]], "t": [now], "est": [float(hll.estimate_array(ranks[None, :])[0])]})

    return stream.groupBy("src").applyInPandasWithState(step, "src long, t long, est double", "pairs binary", "append", GroupStateTimeout.NoTimeout)
