"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from chanreach.functions import hll

MEASURE = "workload string, network string, omega_pct double, param string, metric string, value double"


def relative_error(exact_sizes: DataFrame, estimates: DataFrame) -> DataFrame:
    """nodes, mean, p50, p95, worst of |est - true| / true over nodes with a reach (C1). Inputs: (node, reach), (node, est)."""
    both = exact_sizes.where("reach > 0").join(estimates, "node", "left").select((F.abs(F.coalesce("est", F.lit(0.0)) - F.col("reach")) / F.col("reach")).alias("e"))
    return both.agg(
        F.count(F.lit(1)).alias("nodes"), F.avg("e").alias("mean"), F.percentile_approx("e", 0.5, 10_000).alias("p50"), F.percentile_approx("e", 0.95, 10_000).alias("p95"), F.max("e").alias("worst")
    )


def spread_error(exact_spread: DataFrame, sketch_spread: DataFrame) -> DataFrame:
    """set_id, spread, est, error."""
    est = sketch_spread.select("set_id", F.col("spread").alias("est"))
    return exact_spread.join(est, "set_id").select("set_id", "spread", "est", (F.abs(F.col("est") - F.col("spread")) / F.greatest(F.col("spread"), F.lit(1))).alias("error"))


def state_size(staircases: DataFrame, k: int) -> DataFrame:
    """nodes, pairs, pair_bytes (a rank and a time each), register_bytes."""
    return staircases.agg(F.count_distinct("node").alias("nodes"), F.count(F.lit(1)).alias("pairs")).select(
        "nodes", "pairs", (F.col("pairs") * 9).alias("pair_bytes"), (F.col("nodes") * (1 << k)).alias("register_bytes")
    )


def staircase_length(staircases: DataFrame) -> DataFrame:
    """cells, mean, longest over the cells in use."""
    per = staircases.groupBy("node", "cell").agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.count(F.lit(1)).alias("cells"), F.avg("n").alias("mean"), F.max("n").alias("longest"))


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Seeds (node) that both have."""
    return a.select("node").join(b.select("node"), "node", "left_semi").agg(F.count(F.lit(1)).alias("common"))


def greedy_ratio(greedy_spread: float, optimum: float) -> float:
    """Share of the optimum."""
    return greedy_spread / optimum if optimum else 1.0


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to compute all rows, results thrown away (C4)."""
    start = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def run_profile(df: DataFrame, name: str = "profile") -> tuple[DataFrame, Observation]:
    """``df`` with its rows counted as they pass (C10): no extra job."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def scan_costs(account: DataFrame, m: int, n: int, k: int, shards: int = 1) -> DataFrame:
    """One row from the tasks' accounts of a sketch scan (C10): contacts of the log, contacts read, copies of a contact, pairs
    added, merges, candidate pairs a merge, and what a merge's candidates are bounded by: the cells of a sketch times the
    expected length of a staircase over n items."""
    total = account.agg(*[F.sum(c).alias(c) for c in ("contacts", "adds", "merges", "candidates")], F.max("longest").alias("longest"), F.count(F.lit(1)).alias("tasks"))
    return total.select(
        F.lit(m).cast("long").alias("m"), F.col("contacts").alias("contacts_read"), (F.col("contacts") / m).alias("copies"), "adds", "merges",
        (F.col("candidates") / F.col("merges")).alias("candidates_a_merge"), F.lit((1 << k) * harmonic(n) + 1).alias("candidates_bound"), "longest", "tasks",
    )


def harmonic(n: int) -> float:
    """The bound on a staircase's expected length for n items."""
    return sum(1.0 / i for i in range(1, n + 1))


def expected_error(k: int) -> float:
    return hll.standard_error(k)
