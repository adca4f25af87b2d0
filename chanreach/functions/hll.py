"""HyperLogLog registers in long form (group..., cell, rank) and packed."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chanreach.functions.hashing import cell_rank

#: The published bias constants of the estimator by number of cells.
ALPHA = {16: 0.673, 32: 0.697, 64: 0.709}


def alpha(cells: int) -> float:
    return ALPHA.get(cells, 0.7213 / (1 + 1.079 / cells))


def build(df: DataFrame, group: list[str], item: str, k: int, algo: str = "xxhash64") -> DataFrame:
    """Registers per group: highest rank per cell. Map-side aggregation keeps at most 2^k rows per group and task."""
    cell, rank = cell_rank(F.col(item), k, algo)
    return df.select(*group, cell.alias("cell"), rank.alias("rank")).groupBy(*group, "cell").agg(F.max("rank").alias("rank"))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Union of the counted sets: cell-wise maximum."""
    group = [c for c in a.columns if c != "rank"]
    return a.unionByName(b).groupBy(*group).agg(F.max("rank").alias("rank"))


def merge_all(df: DataFrame, group: list[str] | None = None) -> DataFrame:
    return df.groupBy(*(group or []), "cell").agg(F.max("rank").alias("rank"))


def estimate_of(inverse_sum: Column, filled: Column, k: int) -> Column:
    """Harmonic-mean estimator with linear counting for small sets (M10b), from the sum of 2^-rank over filled cells."""
    cells = 1 << k
    empty = F.lit(float(cells)) - filled
    raw = F.lit(alpha(cells) * cells * cells) / (inverse_sum + empty)
    return F.when((raw <= 2.5 * cells) & (empty > 0), F.lit(float(cells)) * F.log(F.lit(float(cells)) / empty)).otherwise(raw)


def estimate(registers: DataFrame, group: list[str], k: int, out: str = "est") -> DataFrame:
    """One estimate per group; sums of powers of two are exact, so order cannot change it."""
    sums = registers.groupBy(*group).agg(F.sum(F.pow(F.lit(2.0), -F.col("rank"))).alias("inverse"), F.count(F.lit(1)).cast("double").alias("filled"))
    return sums.select(*group, estimate_of(F.col("inverse"), F.col("filled"), k).alias(out))


def pack(registers: DataFrame, group: list[str], k: int) -> DataFrame:
    """One binary of 2^k bytes per group, empty cells 0 (for storage and look-ups)."""
    cells = 1 << k
    ranks = F.map_from_entries(F.collect_list(F.struct("cell", F.col("rank").cast("int"))))
    filled = F.transform(F.sequence(F.lit(0), F.lit(cells - 1)), lambda i: F.lpad(F.hex(F.coalesce(F.try_element_at("ranks", i), F.lit(0)).cast("long")), 2, "0"))
    return registers.groupBy(*group).agg(ranks.alias("ranks")).select(*group, F.lit(k).alias("k"), F.unhex(F.array_join(filled, "")).alias("regs"))


def unpack(packed: DataFrame, group: list[str]) -> DataFrame:
    rank = F.expr("cast(conv(hex(substring(regs, cell + 1, 1)), 16, 10) as tinyint)")
    cells = F.expr("explode(sequence(0, shiftleft(1, k) - 1))").alias("cell")
    return packed.select(*group, "regs", cells).select(*group, "cell", rank.alias("rank")).where("rank > 0")


#: 2^-rank; an empty cell counts as 1.
_INVERSE = 2.0 ** -np.arange(64.0)


def estimate_array(ranks: np.ndarray) -> np.ndarray:
    """The estimator on ranks[..., cells], for kernels."""
    cells = ranks.shape[-1]
    empty = (ranks == 0).sum(-1)
    raw = alpha(cells) * cells * cells / _INVERSE[ranks].sum(-1)
    small = (raw <= 2.5 * cells) & (empty > 0)
    return np.where(small, cells * np.log(cells / np.maximum(empty, 1)), raw)


def standard_error(k: int) -> float:
    return 1.04 / math.sqrt(1 << k)
