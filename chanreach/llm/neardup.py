"""Near-duplicate documents: MinHash bands find candidates, sequential Bayesian tests prune them on batches of signature
positions, and full shingle sets confirm every link.

Documents of equal shingle sets form one class and are represented by their smallest doc_id, so copies are never compared.
Within a band's bucket each member is first compared with the smallest one only. Members whose confirmed links leave them in
different components of one bucket are then compared with each other block by block, where they lie, and only edges that join
components leave a block. So a link is missed only if no band meets (5e-6 at the threshold itself) or by the test's
chosen miss probability.

Defined cases: null and empty texts, and texts of blanks, have an empty set and link with nothing; a text of fewer words
than a shingle is one shingle; repeated rows and equal texts are one class; rows that share a doc_id are one node; a null
doc_id takes the component of its class without being its name, and its row is kept only if it has none; an empty table
gives no rows; texts of any length are shingled whole; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from math import comb

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import Remembered, absorbed, dealt, fresh, lower_words, map_frames, memo, roots, stored

SHINGLE = 5
BANDS, ROWS = 32, 4
POSITIONS = BANDS * ROWS
BATCH = 32
#: Odd multipliers that spread 64-bit hashes.
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


@lru_cache(maxsize=1)
def _permutations() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240229)
    return rng.integers(0, 1 << 32, POSITIONS, dtype=np.uint32), rng.integers(0, 1 << 31, POSITIONS, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def shingles(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles."""
    ws = lower_words(text) if text else []
    if not ws:
        return np.zeros(0, np.uint64)
    known = memo("shingles", lambda: Remembered(xxhash.xxh3_64_intdigest))
    h = np.fromiter(map(known.__getitem__, ws), np.uint64, len(ws))
    n = min(size, len(ws))
    mixed = np.full(len(h) - n + 1, n, dtype=np.uint64)
    for k in range(n):
        mixed = (mixed ^ h[k : len(h) - n + 1 + k]) * _A
        mixed ^= mixed >> np.uint64(29)
    return np.unique(mixed * _B)


def signature(shingle_set: np.ndarray) -> np.ndarray:
    """16 bits of each position's minimum."""
    flip, times = _permutations()
    x = (shingle_set >> np.uint64(32)).astype(np.uint32)
    low = np.full(POSITIONS, 0xFFFFFFFF, dtype=np.uint32)
    for k in range(0, len(x), 256):
        part = (x[k : k + 256, None] ^ flip) * times
        part ^= part >> np.uint32(15)
        np.minimum(low, (part * np.uint32(0x2C1B3C6D)).min(0), out=low)
    return (low >> np.uint32(8)).astype(np.uint16)


@lru_cache(maxsize=8)
def least_matches(threshold: float, miss: float) -> tuple[int, ...]:
    """After each batch of positions, the fewest matches at which similarity may still reach the threshold: with a flat
    prior, P(similarity >= t | m of n match) = P(Binomial(n + 1, t) <= m)."""
    out = []
    for n in range(BATCH, POSITIONS + 1, BATCH):
        tail, m = 0.0, -1
        while tail < miss:
            m += 1
            tail += comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        out.append(m)
    return tuple(out)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both > 0 and 100 * both >= percent * (len(a) + len(b) - both)


PRINTS = "doc_id long, n_shingles long, set_hi long, set_lo long, sig binary"


def prints(docs: DataFrame) -> DataFrame:
    """Per row: size, a 128-bit key of its set, and signature (null for the empty set)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for doc, text in zip(pdf["doc_id"], pdf["text"]):
                s = shingles(text)
                key = xxhash.xxh3_128_digest(s.tobytes())
                hi, lo = np.frombuffer(key, dtype=np.int64).tolist()
                rows.append((doc, len(s), hi, lo, signature(s).tobytes() if len(s) else None))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in PRINTS.split(", ")]).astype({"doc_id": "Int64"})

    return map_frames(docs.select("doc_id", "text"), run, PRINTS)


def _tested(pairs: DataFrame, sigs: DataFrame, threshold: float, miss: float) -> DataFrame:
    """(a, b, matches) of the pairs that survive the sequential test."""
    need = least_matches(threshold, miss)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if not len(pdf):
                continue
            x = np.frombuffer(b"".join(map(bytes, pdf["sig_a"])), np.uint16).reshape(-1, POSITIONS)
            y = np.frombuffer(b"".join(map(bytes, pdf["sig_b"])), np.uint16).reshape(-1, POSITIONS)
            live, m = np.arange(len(pdf)), np.zeros(len(pdf), dtype=np.int64)
            for k, least in enumerate(need):
                at = slice(k * BATCH, (k + 1) * BATCH)
                m = m + (x[live, at] == y[live, at]).sum(1)
                live, m = live[m >= least], m[m >= least]
            yield pd.DataFrame({"a": pdf["a"].to_numpy()[live], "b": pdf["b"].to_numpy()[live], "matches": m})

    left = pairs.join(sigs.select(F.col("doc_id").alias("a"), F.col("sig").alias("sig_a")), "a")
    both = left.join(sigs.select(F.col("doc_id").alias("b"), F.col("sig").alias("sig_b")), "b")
    return both.select("a", "b", "sig_a", "sig_b").mapInPandas(run, "a long, b long, matches long").groupBy("a", "b").agg(F.max("matches").alias("matches"))


def _confirmed(pairs: DataFrame, texts: DataFrame, percent: int, members: int = 256) -> DataFrame:
    """(a, b) of the pairs whose full sets link. Pairs are grouped by b; a hot b is split, its text sent to each part."""
    pairs = pairs.select("a", "b")
    left = dealt(pairs, ["b"], ["a"], members).select("a", "b", "slot").join(texts.select(F.col("doc_id").alias("a"), "text"), "a")
    size = pairs.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / members).cast("int").alias("parts"))
    centre = size.join(texts.select(F.col("doc_id").alias("b"), "text"), "b").select(
        F.col("b").alias("centre"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("text").alias("centre_text")
    )

    def run(own: pd.DataFrame, centres: pd.DataFrame) -> pd.DataFrame:
        sets = [shingles(t) for t in centres["centre_text"]]
        keep = [i for i, t in enumerate(own["text"]) if any(similar(s, x, percent) for x in [shingles(t)] for s in sets)]
        return own.iloc[keep][["a", "b"]]

    return left.groupBy("b", "slot").cogroup(centre.groupBy("centre", "part")).applyInPandas(run, "a long, b long").distinct()


def _labelled(nodes: DataFrame, comp: DataFrame) -> DataFrame:
    """``nodes`` (doc_id, ...) with their component, themselves where they have no link."""
    return nodes.join(comp.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))


def _across(buckets: DataFrame, sigs: DataFrame, texts: DataFrame, threshold: float, miss: float, percent: int, block: int = 512) -> DataFrame:
    """Links (a, b) between different components that share a bucket: members meet block against block. Signatures are tested
    first, a pair counts in the first band that it shares, and full sets confirm on the spot; what leaves a block is one edge a
    component at most, which connects what the block's links connect."""
    need = least_matches(threshold, miss)
    rows = dealt(buckets, ["band", "key"], ["doc_id"], block).withColumnsRenamed({"parts": "blocks", "slot": "own"})
    rows = rows.join(sigs.select("doc_id", "sig"), "doc_id").join(texts.select("doc_id", "text"), "doc_id")
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.select("band", "key", "doc_id", "component", "own", "sig", "text", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.frombuffer(b"".join(map(bytes, pdf["sig"])), np.uint16).reshape(-1, POSITIONS)
        doc, comp, own = pdf["doc_id"].to_numpy(), pdf["component"].to_numpy(), pdf["own"].to_numpy()
        lo, hi, band = pdf["lo"].iloc[0], pdf["hi"].iloc[0], int(pdf["band"].iloc[0])
        first, second = np.flatnonzero(own == lo), np.flatnonzero(own == hi)
        alive = []
        for k in range(0, len(first), 64):
            i, j = np.nonzero(comp[first[k : k + 64], None] != comp[second][None, :])
            i, j = first[k : k + 64][i], second[j]
            if lo == hi:
                i, j = i[i < j], j[i < j]
            m = np.zeros(len(i), dtype=np.int64)
            for n, least in enumerate(need):
                at = slice(n * BATCH, (n + 1) * BATCH)
                m = m + (x[i, at] == x[j, at]).sum(1)
                live = m >= least
                i, j, m = i[live], j[live], m[live]
            for earlier in range(band):
                at = slice(earlier * ROWS, (earlier + 1) * ROWS)
                new = ~(x[i, at] == x[j, at]).all(1)
                i, j, m = i[new], j[new], m[new]
            alive.append(np.stack([m, i, j], 1))
        pairs = np.concatenate(alive) if alive else np.zeros((0, 3), dtype=np.int64)
        top = np.arange(len(pdf))
        # members of one component are connected already
        for c in np.unique(comp):
            same = np.flatnonzero(comp == c)
            top[same] = same[0]
        sets: dict[int, np.ndarray] = {}
        texts_ = pdf["text"].tolist()
        for m, i, j in pairs[np.argsort(-pairs[:, 0], kind="stable")].tolist():
            ri, rj = _top(top, i), _top(top, j)
            if ri == rj:
                continue
            for k in (i, j):
                if k not in sets:
                    sets[k] = shingles(texts_[k])
            if similar(sets[i], sets[j], percent):
                top[max(ri, rj)] = min(ri, rj)
        # one edge for each component that joined another
        starts = [int(np.flatnonzero(comp == c)[0]) for c in np.unique(comp)]
        joined = [(k, _top(top, k)) for k in starts if _top(top, k) != k]
        return pd.DataFrame({"a": doc[[k for k, _ in joined]], "b": doc[[t for _, t in joined]]}) if joined else pd.DataFrame({"a": [], "b": []}, dtype="int64")

    return rows.groupBy("band", "key", "lo", "hi").applyInPandas(run, "a long, b long").distinct()


def _top(top: np.ndarray, k: int) -> int:
    while top[k] != k:
        top[k] = top[top[k]]
        k = top[k]
    return int(k)


def link(docs: DataFrame, *, percent: int = 75, miss: float = 1e-6) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``docs``."""
    ship(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    own = stored(prints(docs), "near-prints")
    full = own.where("n_shingles > 0 and doc_id is not null")
    classes = stored(full.groupBy("set_hi", "set_lo").agg(F.min("doc_id").alias("rep")), "near-classes")
    # representatives with their signatures; rows that share both id and set are one
    reps = classes.select(F.col("rep").alias("doc_id"), "set_hi", "set_lo")
    sigs = full.join(reps, ["doc_id", "set_hi", "set_lo"], "left_semi").dropDuplicates(["doc_id", "set_hi", "set_lo"])
    sigs = stored(sigs.select("doc_id", "sig"), "near-signatures")
    wide = 2 * ROWS
    keys = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda i: F.struct(i.alias("band"), F.xxhash64(F.substring(F.col("sig"), i * wide + 1, F.lit(wide))).alias("key")))
    banded = sigs.select("doc_id", F.explode(keys).alias("k")).select("doc_id", "k.band", "k.key").distinct()
    low = banded.groupBy("band", "key").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("band", "key", "low")
    # stored, so that the join is one of two plain exchanges and a hot bucket's rows are split there
    low = stored(low, "near-low")
    # only buckets that hold more than one document go on
    shared = stored(banded.join(low, ["band", "key"]), "near-buckets")
    threshold = percent / 100
    involved = shared.select("doc_id").distinct()
    texts = stored(docs.join(involved, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]), "near-texts")

    def confirmed(pairs: DataFrame) -> DataFrame:
        return stored(_confirmed(stored(_tested(pairs, sigs, threshold, miss), "near-alive"), texts, percent), "near-links")

    # each member first meets the smallest document that it shares most buckets with
    met = shared.where("doc_id > low").groupBy(F.col("doc_id").alias("a"), F.col("low").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    best = met.groupBy("a").agg(F.max(F.struct("n", (-F.col("b")).alias("minus"))).alias("m")).select("a", (-F.col("m.minus")).alias("b"))
    best = stored(best, "near-first")
    links = confirmed(best)
    # every link points at a smaller document, at most one from each
    comp = stored(roots(links, "near"), "near-comp")

    # then the smallest of every bucket whose members are still apart
    open_ = _open(shared, comp)
    others = open_.where("component <> low_component").select(F.col("doc_id").alias("a"), F.col("low").alias("b")).distinct()
    others = stored(others.join(best, ["a", "b"], "left_anti"), "near-second")
    found = confirmed(others)
    if not found.isEmpty():
        comp = absorbed(comp, found, "near")
        open_ = _open(open_.select("band", "key", "doc_id", "low"), comp)

    # what is apart even then: every pair across components is tested, once for buckets of the same members
    same = open_.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("doc_id").cast("decimal(38,0)")).alias("members"))
    same = same.where("n > 2").groupBy("n", "members").agg(F.min(F.struct("band", "key")).alias("k")).select("k.band", "k.key")
    open_ = stored(open_.join(same, ["band", "key"]).select("band", "key", "doc_id", "component"), "near-across")
    if not open_.isEmpty():
        found = stored(_across(open_, sigs, texts, threshold, miss, percent), "near-links")
        comp = absorbed(comp, found, "near")

    named = _labelled(classes.withColumnRenamed("rep", "doc_id"), comp).select("set_hi", "set_lo", "component")
    # rows that share an id are one node: their classes' components are the same by then, or the smaller one names them
    out = own.join(named, ["set_hi", "set_lo"], "left").withColumn("component", F.when(F.col("n_shingles") > 0, F.col("component")))
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.col("component").isNull()).alias("kept"))


def _open(buckets: DataFrame, comp: DataFrame) -> DataFrame:
    """Rows (band, key, doc_id, low, component, low_component) of the buckets that hold more than one component."""
    marked = stored(_labelled(buckets.select("band", "key", "doc_id", "low"), comp), "near-marked")
    per = marked.groupBy("band", "key").agg(F.min("component").alias("c0"), F.max("component").alias("c1"), F.min_by("component", "doc_id").alias("low_component"))
    per = stored(per.where("c0 < c1").select("band", "key", "low_component"), "near-apart")
    return stored(marked.join(per, ["band", "key"]), "near-open")


def kept_rows(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one document of each group: that of the smallest doc_id. Of rows that repeat id and text one stays;
    rows without an id are never dropped."""
    found = link(docs, **options)
    names = found.where("kept and doc_id is not null").select("doc_id").distinct()
    turn = fresh("turn", docs.columns)
    # columns of any type compare by how they are written
    one = Window.partitionBy("doc_id", "text").orderBy(F.to_json(F.struct(*[F.col(f"`{c}`") for c in docs.columns])))
    named = docs.join(names, "doc_id", "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns]).withColumn(turn, F.row_number().over(one)).where(F.col(turn) == 1).drop(turn)
    return named.unionByName(docs.where("doc_id is null"))
