"""How many distinct nodes do given seeds reach together."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chanreach.functions import hll


def seed_frame(spark: SparkSession, seeds: list[int], set_id: str = "set") -> DataFrame:
    return spark.createDataFrame([(set_id, int(s)) for s in seeds], "set_id string, node long")


@dataclass
class ExactOracle:
    """Over a reach summary (src, dst, ...). ``include_seeds`` also counts the seeds themselves (M13d)."""

    summary: DataFrame
    include_seeds: bool = False

    def members(self, seed_sets: DataFrame) -> DataFrame:
        """set_id, dst: the union of the reach sets."""
        # a scan's result is far larger than Spark takes it for, so it must not be broadcast
        summary = self.summary.select(F.col("src").alias("node"), "dst").hint("merge")
        reached = seed_sets.join(summary, "node").select("set_id", "dst")
        return (reached.unionByName(seed_sets.select("set_id", F.col("node").alias("dst"))) if self.include_seeds else reached).distinct()

    def spread_many(self, seed_sets: DataFrame) -> DataFrame:
        """set_id, spread (M13b); 0 for sets that reach nothing."""
        found = self.members(seed_sets).groupBy("set_id").agg(F.count(F.lit(1)).alias("spread"))
        return seed_sets.select("set_id").distinct().join(found, "set_id", "left").select("set_id", F.coalesce("spread", F.lit(0)).alias("spread"))

    def spread(self, seeds: list[int]) -> int:
        return self.spread_many(seed_frame(self.summary.sparkSession, seeds)).first()["spread"] if seeds else 0


@dataclass
class SketchOracle:
    """Over registers (node, cell, rank): at most 2^k rows per seed are read."""

    registers: DataFrame
    k: int

    def spread_many(self, seed_sets: DataFrame) -> DataFrame:
        union = hll.merge_all(seed_sets.join(self.registers, "node"), ["set_id"])
        found = hll.estimate(union, ["set_id"], self.k, "spread")
        return seed_sets.select("set_id").distinct().join(found, "set_id", "left").select("set_id", F.coalesce("spread", F.lit(0.0)).alias("spread"))

    def spread(self, seeds: list[int]) -> float:
        return self.spread_many(seed_frame(self.registers.sparkSession, seeds)).first()["spread"] if seeds else 0.0


class LocalOracle:
    """The sketch oracle for answers within milliseconds: registers in the driver's memory, after a check of their size. Beyond
    ``max_bytes`` the distributed oracle is the way."""

    def __init__(self, registers: DataFrame, k: int, max_bytes: int = 1 << 28):
        nodes = registers.select("node").distinct().count()
        if 4 * (nodes << k) > max_bytes:
            raise ValueError(f"{nodes} nodes of {1 << k} cells are more than {max_bytes} bytes: use SketchOracle")
        # packed before it travels: four bytes a filled cell, as was checked
        codes = F.collect_list((F.col("cell") * 64 + F.col("rank")).cast("int")).alias("codes")
        rows = registers.groupBy("node").agg(codes).toPandas().sort_values("node")
        self.ids = rows["node"].to_numpy(dtype=np.int64)
        self.ranks = np.zeros((len(rows), 1 << k), dtype=np.int8)
        for own, found in zip(self.ranks, rows["codes"]):
            found = np.asarray(found, dtype=np.int64)
            own[found >> 6] = found & 63

    def spread(self, seeds: list[int]) -> float:
        known = np.asarray(seeds, dtype=np.int64)
        at = np.searchsorted(self.ids, known)
        at = at[(at < len(self.ids)) & (self.ids[np.minimum(at, len(self.ids) - 1)] == known)] if len(self.ids) else at[:0]
        return float(hll.estimate_array(self.ranks[at].max(0)[None, :])[0]) if len(at) else 0.0


def save(registers: DataFrame, k: int, path: str) -> None:
    """Packed registers, one binary per node, in node order so that files skip."""
    packed = hll.pack(registers, ["node"], k)
    packed.repartitionByRange("node").sortWithinPartitions("node").write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    return hll.unpack(spark.read.parquet(path), ["node"])
