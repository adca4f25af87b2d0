"""Cell and rank of an item as column expressions (M9). Both hashes are cut to 60 bits."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 60


def hash60(item: Column, algo: str = "xxhash64") -> Column:
    """60 bits as a long: ``md5_60`` also exists in other engines, ``xxhash64`` is faster."""
    if algo == "md5_60":
        return F.conv(F.substring(F.md5(item.cast("string").cast("binary")), 1, 15), 16, 10).cast("long")
    if algo == "xxhash64":
        return F.xxhash64(item).bitwiseAND(F.lit((1 << BITS) - 1))
    raise ValueError(f"no hash {algo}")


def cell_rank(item: Column, k: int, algo: str = "xxhash64") -> tuple[Column, Column]:
    """(cell: the first k bits, rank: place of the lowest set bit of the rest counted from 1; all zero is one more than it holds)."""
    return split_bits(hash60(item, algo), k, BITS)


def split_bits(h: Column, k: int, bits: int) -> tuple[Column, Column]:
    rest = h.bitwiseAND(F.lit((1 << (bits - k)) - 1))
    lowest = F.bit_count(rest.bitwiseAND(-rest) - 1) + 1
    return F.shiftright(h, bits - k).cast("int"), F.when(rest == 0, bits - k + 1).otherwise(lowest).cast("tinyint")
