"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Documents of a source fall into hash-permuted blocks. A source takes whole blocks in permuted order up to its target,
and documents of one boundary block for the rest; a target above the source's size starts a second pass. The number of
blocks each output shard gets from each source comes from a binary tree: a node halves its shards and draws, without
replacement, how many blocks of each source go left. Shards then take disjoint runs of the permuted blocks.

Defined cases: a null text has size 0; a null source is a source of its own, sorted last; an empty table gives no rows;
repeated rows are mixed as separate rows; sources without words take nothing; further columns are carried along.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored, word_count

WEIGHTS = (3.0, 1.0, 2.0)
_NULL = "\U0010ffff\U0010ffff"


def targets(sizes: list[int], weights: list[float], share: float, most: float) -> list[float]:
    """Word targets: ``share`` of all words by weight; none above ``most`` times its size, the excess reshared."""
    left, open_ = share * sum(sizes), [i for i, n in enumerate(sizes)]
    out = [0.0] * len(sizes)
    while open_:
        unit = left / sum(weights[i] for i in open_)
        above = [i for i in open_ if unit * weights[i] > most * sizes[i]]
        if not above:
            for i in open_:
                out[i] = unit * weights[i]
            break
        for i in above:
            out[i] = most * sizes[i]
            left -= out[i]
        open_ = [i for i in open_ if i not in set(above)]
    return out


def split_tree(quota: list[int], shards: int, seed: int) -> np.ndarray:
    """blocks[source, shard]: exact column shares of ``quota``, drawn by halving the shards."""
    out = np.zeros((len(quota), shards), dtype=np.int64)
    todo = [(0, shards, np.asarray(quota, dtype=np.int64))]
    while todo:
        lo, hi, have = todo.pop()
        if hi - lo == 1 or not have.sum():
            out[:, lo] = have
            continue
        mid = (lo + hi) // 2
        n_left = int(have.sum()) * (mid - lo) // (hi - lo)
        rng = np.random.default_rng([seed, lo, hi])
        left = rng.multivariate_hypergeometric(have, n_left, method="marginals") if have.sum() < 10**9 else _wide(rng, have, n_left)
        todo += [(lo, mid, left), (mid, hi, have - left)]
    return out


def _wide(rng: np.random.Generator, have: np.ndarray, n_left: int) -> np.ndarray:
    """The same distribution beyond the generator's range: every unit goes left by a coin of its own, then units chosen evenly
    without replacement change sides until the number is right. Given their number, both steps leave an even draw."""
    left = rng.binomial(have, n_left / int(have.sum()))
    off = n_left - int(left.sum())
    pool = have - left if off > 0 else left
    edges = np.cumsum(pool)
    picked = np.zeros(0, dtype=np.int64)
    while len(picked) < abs(off):
        # about the root of the number of units, so repeats are rare; they are drawn again
        picked = np.unique(np.concatenate([picked, rng.integers(0, int(edges[-1]), abs(off) - len(picked))]))
    moved = np.bincount(np.searchsorted(edges, picked, side="right"), minlength=len(have)).astype(np.int64)
    return left + np.sign(off) * moved


def _decide(
    docs: DataFrame,
    weights: tuple[float, ...] = WEIGHTS,
    share: float = 1.5,
    most: float = 2.0,
    blocks_per_source: int = 1024,
    docs_per_block: int = 20_000,
    shard_words: int = 50_000_000,
    seed: int = 17,
    max_sources: int = 1_000_000,
    broadcast_rows: int = 500_000,
):
    """(sizes of the documents, function that deals copies and shards to rows with doc_id and source).

    Only one row per source comes to the driver; more than ``max_sources`` is refused.
    """
    slim = stored(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    key = F.coalesce(F.col("source").cast("string"), F.lit(_NULL))
    found = slim.groupBy(key.alias("mix_key")).agg(F.sum("size").alias("n"), F.count(F.lit(1)).alias("rows")).limit(max_sources + 1).collect()
    if len(found) > max_sources:
        raise ValueError(f"more than {max_sources} sources")
    # a block stays about as small however large a source is
    blocks = max([blocks_per_source, *[-(-r["rows"] // docs_per_block) for r in found]])

    def keyed(rows: DataFrame) -> DataFrame:
        block = F.pmod(F.xxhash64(F.lit(seed), F.col("doc_id")), F.lit(blocks)).cast("int")
        return rows.withColumn("mix_key", key).withColumn("mix_block", block)

    base = keyed(slim)
    # null last whatever the other names are; Python orders by code point
    found = sorted(((r["mix_key"], int(r["n"])) for r in found), key=lambda x: (x[0] == _NULL, x[0]))
    names, sizes = [k for k, _ in found], [n for _, n in found]
    goal = targets(sizes, [weights[i % len(weights)] for i in range(len(sizes))], share, most)
    spark = docs.sparkSession
    plan = spark.createDataFrame(
        [(k, n, float(t)) for k, n, t in zip(names, sizes, goal)], "mix_key string, source_size long, target double"
    )

    # one row per block: the words before it in permuted order decide whether a pass takes all, part or none of it
    per = base.groupBy("mix_key", "mix_block").agg(F.sum("size").alias("block_size"))
    turn = Window.partitionBy("mix_key").orderBy(F.xxhash64(F.lit(seed + 1), "mix_key", "mix_block"), "mix_block")
    before = F.coalesce(F.sum("block_size").over(turn.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    per = (
        per.join(plan, "mix_key")
        .withColumn("turn", F.row_number().over(turn))
        .withColumn("full", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0))
        .withColumn("rest", F.col("target") - F.col("full") * F.col("source_size") - before)
        .withColumn("part", F.when(F.col("rest") <= 0, "none").when(F.col("rest") >= F.col("block_size"), "all").otherwise("some"))
    )
    per = stored(per, "mix-blocks")
    taken = (F.col("part") != "none").cast("int")
    units = per.groupBy("mix_key").agg(F.sum(F.col("full") + taken).alias("q"), F.count(F.lit(1)).alias("n")).collect()
    quota = {r["mix_key"]: int(r["q"]) for r in units}
    shards = max(1, math.ceil(sum(goal) / shard_words))
    tree = split_tree([quota.get(k, 0) for k in names], shards, seed)
    ends = spark.createDataFrame(
        [(k, np.cumsum(row).tolist()) for k, row in zip(names, tree)], "mix_key string, ends array<long>"
    )
    # a block's units, in permuted order over the passes: pass p of the block at this turn is unit p * blocks + turn
    per = (
        per.withColumn("blocks", F.count(F.lit(1)).over(Window.partitionBy("mix_key"))).join(ends, "mix_key")
        .withColumn("units", F.expr("transform(sequence(0, cast(full as int)), p -> p * blocks + turn)"))
        .withColumn("unit_shards", F.expr("transform(units, u -> size(filter(ends, e -> e < u)))"))
        .select("mix_key", "mix_block", "source_size", "target", "full", "rest", "part", "unit_shards")
    )
    if sum(r["n"] for r in units) <= broadcast_rows:
        per = F.broadcast(per)

    # inside the boundary block documents go by permuted order; rows of one doc_id stay together
    inside = Window.partitionBy("mix_key", "mix_block").orderBy(F.xxhash64(F.lit(seed + 2), "doc_id"), "doc_id")
    upto = F.sum("size").over(inside.rangeBetween(Window.unboundedPreceding, Window.currentRow))
    placed = base.join(per, ["mix_key", "mix_block"])
    edge = placed.where("part = 'some'").withColumn("more", (upto <= F.col("rest")).cast("int"))
    edge = stored(edge.select("mix_key", "doc_id", "size", "rest", "more"), "mix-edge")
    # one document of about the size of the gap that is left tops a source up
    gaps = edge.groupBy("mix_key").agg((F.max("rest") - F.sum(F.col("size") * F.col("more"))).alias("gap")).where("gap > 0")
    free = placed.where("part = 'none'").select("mix_key", "doc_id", "size").unionByName(
        edge.where("more = 0").select("mix_key", "doc_id", "size")
    )
    fill = (
        free.join(F.broadcast(gaps), "mix_key").groupBy("mix_key", "doc_id").agg(F.sum("size").alias("size"), F.max("gap").alias("gap"))
        .where(F.abs(F.col("size") - F.col("gap")) < F.col("gap"))
        .groupBy("mix_key")
        .agg(F.min(F.struct(F.abs(F.col("size") - F.col("gap")), F.xxhash64(F.lit(seed + 2), "doc_id"), "doc_id")).alias("best"))
        .select("mix_key", F.col("best.doc_id").alias("doc_id"), F.lit(1).alias("filled"))
    )
    fill = F.broadcast(stored(fill, "mix-fill"))
    chosen = edge.select("mix_key", "doc_id", "more").distinct()

    def deal(rows: DataFrame) -> DataFrame:
        joined = keyed(rows).join(per, ["mix_key", "mix_block"])
        whole = joined.where("part <> 'some'").withColumn("more", (F.col("part") == "all").cast("int"))
        some = joined.where("part = 'some'").join(chosen, (joined["mix_key"] == chosen["mix_key"]) & joined["doc_id"].eqNullSafe(chosen["doc_id"])).drop(
            chosen["mix_key"], chosen["doc_id"]
        )
        out = whole.unionByName(some)
        out = out.join(fill, (out["mix_key"] == fill["mix_key"]) & out["doc_id"].eqNullSafe(fill["doc_id"]), "left").drop(
            fill["mix_key"], fill["doc_id"]
        )
        spare = F.array(F.pmod(F.xxhash64(F.lit(seed + 4), "doc_id"), F.lit(shards)).cast("int"))
        copies = (F.col("full") + F.col("more") + F.coalesce("filled", F.lit(0))).cast("int")
        return out.withColumn("copies", copies).withColumn(
            "shards",
            F.concat(F.slice("unit_shards", 1, (F.col("full") + F.col("more")).cast("int")), F.when(F.col("filled") == 1, spare).otherwise(F.array().cast("array<int>"))),
        )

    return slim, deal


def mix(docs: DataFrame, **options) -> DataFrame:
    """Per row of ``docs``: doc_id, source, size, source_size, target, copies, taken, shards (one id per copy)."""
    slim, deal = _decide(docs, **options)
    taken = (F.col("size") * F.col("copies")).cast("long").alias("taken")
    return deal(slim).select("doc_id", "source", "size", "source_size", "target", "copies", taken, "shards")


def mixed_rows(docs: DataFrame, *, seed: int = 17, **options) -> DataFrame:
    """The mixed corpus itself: one row per copy, dealt to its shard and shuffled inside it; columns of ``docs``."""
    _, deal = _decide(docs, seed=seed, **options)
    own = [F.col(f"row.{c}").alias(c) for c in docs.columns]
    rows = docs.select("doc_id", "source", F.struct(*docs.columns).alias("row"))
    return (
        deal(rows)
        .select("row", "doc_id", F.posexplode("shards").alias("mix_pass", "mix_shard"))
        .repartition("mix_shard", F.pmod(F.xxhash64("doc_id"), F.lit(16)))
        .sortWithinPartitions("mix_shard", F.xxhash64(F.lit(seed + 3), "doc_id", "mix_pass"))
        .select(*own)
    )
