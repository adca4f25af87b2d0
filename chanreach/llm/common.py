"""Shared helpers of the training-data operators: tables, scratch folder, id hashing, components."""

from __future__ import annotations

import gc
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from chanreach.plans.storage import scratch, scratch_root, stored  # noqa: F401  the operators take them from here
from chanreach.session import ship

#: Words are runs of anything but blank and the control characters 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def id_crc(col: str = "doc_id") -> Column:
    """crc32 of the id written as text; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(col).cast("string"), F.lit("")).cast("binary"))


def word_count(text: Column) -> Column:
    """Number of words, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def words(text: str) -> list[bytes]:
    """The words of a text in UTF-8. Splitting bytes knows exactly the blanks of WORD; splitting text knows more."""
    return text.encode("utf-8", "surrogatepass").split()


def lower_words(text: str) -> list[bytes]:
    """As words(), with A-Z (and nothing else) lower-cased."""
    return text.encode("utf-8", "surrogatepass").lower().split()


class Remembered(dict):
    """A dictionary that makes what it lacks: ``map(remembered.__getitem__, keys)`` looks keys up in one pass. Its bytes are
    bounded: keys longer than ``longest`` are made anew each time, and at ``most`` keys it starts over."""

    def __init__(self, make, most: int = 300_000, longest: int = 256):
        super().__init__()
        self.make, self.most, self.longest = make, most, longest

    def __missing__(self, key):
        value = self.make(key)
        if len(key) <= self.longest:
            if len(self) >= self.most:
                self.clear()
            self[key] = value
        return value


class Places(dict):
    """Numbers keys in the order they come; ``new`` has those since it was last taken, ``held`` counts the keys' bytes."""

    def __init__(self):
        super().__init__()
        self.new: list = []
        self.held = 0

    def __missing__(self, key):
        n = self[key] = len(self)
        self.new.append(key)
        self.held += len(key) + 64
        return n

    def clear(self) -> None:
        super().clear()
        self.held = 0

    def taken(self) -> list:
        new, self.new = self.new, []
        return new


_MEMOS: dict[str, object] = {}


def memo(name: str, make):
    """What a Python worker remembers between batches and tasks, one operator at a time: a worker that goes on to
    another operator forgets, so that a pipeline's operators do not add up in memory."""
    if name not in _MEMOS:
        _MEMOS.clear()
        gc.collect()
        _MEMOS[name] = make()
    return _MEMOS[name]


def fresh(name: str, taken: list[str]) -> str:
    """A column name that none of ``taken`` clashes with, whatever their case."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name += "_"
    return name


def dealt(rows: DataFrame, keys: list[str], member: list[str], most: int, salts: int = 128) -> DataFrame:
    """``rows`` with ``parts`` and ``slot``: a group of more than ``most`` rows is cut into parts by a hash of ``member``, so
    that no task ever holds a hot group. Counts combine before they travel, and only those of hot groups travel back, to keys
    that carry a salt: the rows of a hot key meet them in many tasks."""
    hot = rows.groupBy(*keys).agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("hot_parts")).where("hot_parts > 1")
    hot = hot.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    salted = rows.withColumn("salt", F.pmod(F.xxhash64(F.lit("salt"), *member), F.lit(salts)).cast("int"))
    both = salted.join(hot, [*keys, "salt"], "left").withColumn("parts", F.coalesce("hot_parts", F.lit(1))).drop("salt", "hot_parts")
    return both.withColumn("slot", F.pmod(F.xxhash64(F.lit("slot"), *member), F.col("parts")).cast("int"))


def map_frames(df: DataFrame, run, schema: str, rows: int = 1024) -> DataFrame:
    """``mapInPandas`` in small frames: only ``rows`` texts at a time are Python objects, whatever the session's batch size,
    and whole numbers stay whole where there are nulls."""
    ship(df.sparkSession)
    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def small() -> Iterator[pd.DataFrame]:
            for b in batches:
                for k in range(0, b.num_rows, rows):
                    yield b.slice(k, rows).to_pandas(types_mapper={pa.int64(): pd.Int64Dtype()}.get)

        for frame in run(small()):
            yield pa.RecordBatch.from_pandas(frame, schema=arrow, preserve_index=False)

    return df.mapInArrow(go, schema)


def components(edges: DataFrame, name: str, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); component: the smallest node that links reach.

    Alternates "large star" and "small star": each round points every node's neighbours at the smallest node
    around, so a chain shortens by half. A node's neighbours are only aggregated to their minimum, never listed.
    """
    cur = stored(
        edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(),
        f"{name}-edges",
    )
    nodes = cur.select(F.col("a").alias("node")).union(cur.select(F.col("b").alias("node"))).distinct()
    last = None
    for _ in range(max_rounds):
        both = cur.union(cur.select("b", "a"))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        # large star: neighbours above a are hung on the smallest around a
        large = (
            both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        ).union(low.where("a <> m").select("a", F.col("m").alias("b"))).distinct()
        # small star: neighbours below a, and a itself, are hung on the smallest of them
        lower = large.groupBy("a").agg(F.min("b").alias("m"))
        small = (
            large.join(lower, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
            .union(lower.select("a", F.col("m").alias("b")))
        ).distinct()
        cur = stored(small, f"{name}-round")
        state = cur.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if state == last:
            break
        last = state
    else:
        raise RuntimeError("components did not settle")
    return nodes.join(cur.groupBy("a").agg(F.min("b").alias("m")), nodes["node"] == F.col("a"), "left").select(
        "node", F.coalesce("m", "node").alias("component")
    )


def roots(parents: DataFrame, name: str, max_rounds: int = 60) -> DataFrame:
    """(node, component) for rows (a, b) of at most one b below each a: pointers are doubled until they point at roots. Only
    pointers that still move are joined."""
    cur = stored(parents.select("a", "b"), f"{name}-pointers")
    for _ in range(max_rounds):
        up = cur.select(F.col("a").alias("b"), F.col("b").alias("above"))
        moved = stored(cur.join(up, "b").select("a", F.col("above").alias("b")), f"{name}-moved")
        if moved.isEmpty():
            return cur.select(F.col("a").alias("node"), F.col("b").alias("component"))
        cur = stored(cur.unionByName(moved).groupBy("a").agg(F.min("b").alias("b")), f"{name}-pointers")
    raise RuntimeError("pointers did not settle")


def absorbed(comp: DataFrame, edges: DataFrame, name: str) -> DataFrame:
    """``comp`` (node, component) after further edges (a, b): components are contracted first, so only their edges count."""
    ends = edges
    for end in ("a", "b"):
        own = comp.select(F.col("node").alias(end), F.col("component").alias(f"c{end}"))
        ends = ends.join(own, end, "left").withColumn(f"c{end}", F.coalesce(f"c{end}", end))
    merged = stored(components(ends.select(F.col("ca").alias("a"), F.col("cb").alias("b")), name), f"{name}-merged")
    new = merged.withColumnsRenamed({"node": "old", "component": "new"})
    moved = comp.join(new, comp["component"] == new["old"], "left").select("node", F.coalesce("new", "component").alias("component"))
    return stored(moved.unionByName(merged.where("node <> component")), f"{name}-comp")
