"""Interaction networks: rows (iid, src, dst, t) and what describes them."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chanreach.plans.storage import stored
from chanreach.session import ship

#: Tie rules: contacts of equal time never chain, or chain in the order of their iid.
TIES = ("strict", "rank")


@dataclass(frozen=True)
class InteractionNetwork:
    """Directed, time-stamped contacts. ``df`` has iid, src, dst, t, all long; order is never assumed."""

    df: DataFrame
    tie: str = "strict"
    name: str = "network"

    def __post_init__(self) -> None:
        if self.tie not in TIES:
            raise ValueError(f"tie must be one of {TIES}")
        ship(self.df.sparkSession)

    def where(self, condition: Column | str) -> InteractionNetwork:
        return replace(self, df=self.df.where(condition))

    def with_tie(self, tie: str) -> InteractionNetwork:
        return replace(self, tie=tie)

    def span(self) -> int:
        """max t - min t + 1; 0 without contacts. Parquet statistics answer it where the scan is plain."""
        lo, hi = self.df.agg(F.min("t"), F.max("t")).first()
        return 0 if lo is None else hi - lo + 1

    def omega(self, omega: int | None) -> int:
        return omega if omega is not None else max(1, self.span())


def build(df: DataFrame, src: Column, dst: Column, t: Column, iid: Column | None = None, *, self_loops: bool = True, tie: str = "strict", name: str = "network") -> InteractionNetwork:
    """A network from any table and three expressions (M1). Rows with a null end or time are left out. Without ``iid`` the
    distinct contacts are numbered in (t, src, dst) order."""
    rows = df.select(*([iid.cast("long").alias("iid")] if iid is not None else []), src.cast("long").alias("src"), dst.cast("long").alias("dst"), t.cast("long").alias("t"))
    rows = rows.where(F.col("src").isNotNull() & F.col("dst").isNotNull() & F.col("t").isNotNull())
    if not self_loops:
        rows = rows.where("src <> dst")
    if iid is None:
        rows = numbered(rows.distinct(), ["t", "src", "dst"])
    return InteractionNetwork(rows.select("iid", "src", "dst", "t"), tie, name)


def numbered(df: DataFrame, order: list[str], out: str = "iid") -> DataFrame:
    """Numbers rows from 1 in ``order`` without one task seeing them all: ranges, a count per range, numbers inside."""
    spark = df.sparkSession
    # stored, so both passes see the same ranges, also after an executor was lost
    ranged = stored(df.repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), *order).withColumn("part", F.spark_partition_id()), "numbered")
    counts = sorted((r["part"], r["count"]) for r in ranged.groupBy("part").count().collect())
    before, total = [], 0
    for part, n in counts:
        before.append((part, total))
        total += n
    offsets = F.broadcast(spark.createDataFrame(before or [(0, 0)], "part int, before long"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy(*order))
    return ranged.join(offsets, "part").withColumn(out, F.col("before") + inside).drop("part", "before")


def validate(df: DataFrame) -> DataFrame:
    """One row: rows, nulls, negative times, self-contacts and rows that share a time with an earlier one (M2)."""
    null = F.col("src").isNull() | F.col("dst").isNull() | F.col("t").isNull()
    return df.agg(
        F.count(F.lit(1)).alias("m"), F.count_if(null).alias("nulls"), F.count_if(F.col("t") < 0).alias("negative"),
        F.count_if(F.col("src") == F.col("dst")).alias("self_contacts"), (F.count("t") - F.count_distinct("t")).alias("tied"),
    )


def window_from_percent(net: InteractionNetwork, percent: float) -> int:
    """Whole time units of a percentage of the span, at least 1 (M3)."""
    hundredths = round(percent * 10_000)
    return max(1, net.span() * hundredths // 1_000_000)


def nodes(net: InteractionNetwork) -> DataFrame:
    return net.df.select(F.explode(F.array("src", "dst")).alias("node")).distinct()


def stats(net: InteractionNetwork, units_per_day: int = 1) -> DataFrame:
    """network, n, m, distinct_edges, self_contacts, days."""
    ends = net.df.select("t", "src", "dst", F.explode(F.array("src", "dst")).alias("node"))
    return ends.agg(
        F.count_distinct("node").alias("n"), F.floor(F.count(F.lit(1)) / 2).cast("long").alias("m"), F.count_distinct("src", "dst").alias("distinct_edges"),
        F.floor(F.count_if(F.col("src") == F.col("dst")) / 2).cast("long").alias("self_contacts"), F.floor((F.max("t") - F.min("t")) / units_per_day + 1).cast("long").alias("days"),
    ).select(F.lit(net.name).alias("network"), "*")


def reversed_view(net: InteractionNetwork) -> DataFrame:
    """Last contact first (M8b); for display."""
    return net.df.orderBy(F.col("t").desc(), F.col("iid").desc())


def flatten(net: InteractionNetwork, weight: str | None = None) -> DataFrame:
    """Static edges: times and repeats dropped, or counted (B1)."""
    if weight == "count":
        return net.df.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))
    return net.df.select("src", "dst").distinct()
