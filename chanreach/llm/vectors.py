"""Near-duplicate embeddings by iterative quantisation and multi-index Hamming tables, reranked with the original vectors.

A rotation of the principal axes is learned on a bounded sample by alternating between codes and rotation, so that signs
become balanced bits. Codes are cut into substrings and every substring is a table of its own; vectors that share an entry of
any table are candidates. How often bits agree is measured: sampled vectors get partners at exactly the threshold, in random
directions and towards other vectors, coded as all vectors are. The substring's width weighs rows against the size of entries;
rotations are added until all but the allowed share of either kind of pair shares an entry, whatever the mean and the width.

Inside an entry members meet block against block: whole codes are compared first, and only members that have a partner within
the Hamming radius fetch their original vectors, whose exact cosine in double precision decides. A pair counts in the first
table that it shares. Links are counted and contracted where they are found, so no list of pairs is ever made, and entries
have no cap. Equal vectors are one class and never meet each other.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing; vectors of
different lengths never link; repeated rows are vectors of their own in one class; a null vec_id counts as a vector, has its
class's component, and is kept only if no numbered vector is linked; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import components, stored

MAX_BITS = 64
#: Codes that are compared whole before vectors are fetched.
SCREENED = 8
#: A row of a table costs about as much as so many comparisons of codes.
ROW_COST = 256


@dataclass
class Codes:
    """Mean, one projection per rotation, and how codes are cut."""

    mean: np.ndarray
    projections: list[np.ndarray]
    bits: int
    width: int  # 0: one entry holds all
    radius: float = 1.0  # share of the screened bits that a pair at the threshold may differ in

    @property
    def per_code(self) -> int:
        return max(1, self.bits // self.width) if self.width else 1

    @property
    def screened(self) -> int:
        return min(SCREENED, len(self.projections))

    @property
    def tables(self) -> int:
        return self.per_code * len(self.projections)

    def encode(self, unit: np.ndarray) -> np.ndarray:
        """uint64[vectors, rotations]."""
        weight = np.uint64(1) << np.arange(self.bits, dtype=np.uint64)
        return np.stack([(((unit - self.mean) @ p > 0) * weight).sum(1, dtype=np.uint64) for p in self.projections], 1)

    def entry(self, codes: np.ndarray, table: int) -> np.ndarray:
        shift, mask = np.uint64(table % self.per_code * self.width), np.uint64((1 << self.width) - 1)
        return (codes[..., table // self.per_code] >> shift) & mask


def quantise(sample: np.ndarray, seed: int, rounds: int = 40) -> np.ndarray:
    """Projection to bits: principal axes times the rotation that brings the sample closest to its signs."""
    centred = sample - sample.mean(0)
    _, axes = np.linalg.eigh(centred.T @ centred)
    axes = axes[:, ::-1][:, :MAX_BITS]
    y = centred @ axes
    bits = y.shape[1]
    rotation = np.linalg.qr(np.random.default_rng(seed).standard_normal((bits, bits)))[0]
    for _ in range(rounds):
        signs = np.where(y @ rotation > 0, 1.0, -1.0)
        u, _, vt = np.linalg.svd(signs.T @ y)
        rotation = (u @ vt).T
    return axes @ rotation


def at_threshold(sample: np.ndarray, threshold: float, pairs: int = 2000) -> list[tuple[np.ndarray, np.ndarray]]:
    """(vectors, partners) at exactly the threshold's cosine: in random directions, and towards other vectors of the sample."""
    rng = np.random.default_rng(0)
    u = sample[rng.integers(len(sample), size=pairs)]
    out = []
    for way in (rng.standard_normal(u.shape), sample[rng.integers(len(sample), size=pairs)]):
        way = way - (way * u).sum(1, keepdims=True) * u
        length = np.linalg.norm(way, axis=1)
        ok = length > 1e-9
        if ok.any():
            out.append((u[ok], threshold * u[ok] + math.sqrt(1 - threshold * threshold) * way[ok] / length[ok, None]))
    return out


def plan(sample: np.ndarray, n: int, threshold: float, recall: float) -> Codes:
    """Width, rotations and radius from the bits in which pairs at the threshold are seen to differ."""
    bits, mean = min(MAX_BITS, sample.shape[1]), sample.mean(0)
    kinds = at_threshold(sample, threshold)
    projections: list[np.ndarray] = []
    differ: list[list[np.ndarray]] = [[] for _ in kinds]

    def add() -> None:
        p = quantise(sample, len(projections))
        projections.append(p)
        for (u, v), d in zip(kinds, differ):
            d.append(((u - mean) @ p > 0) != ((v - mean) @ p > 0))

    def agree(d: np.ndarray, width: int) -> np.ndarray:
        return ~d[:, : bits // width * width].reshape(len(d), -1, width).any(2)

    add()
    best, width = ROW_COST + n, 0
    for w in range(1, min(bits, 24) + 1):
        same = min((agree(d[0], w).mean() for d in differ), default=1.0)
        if same > 0:
            tables = math.ceil(math.log(1 - recall) / math.log(1 - same)) if same < 1 else 1
            if (cost := tables * (ROW_COST + n / 2**w)) < best:
                best, width = cost, w
    lost = [np.ones(len(u), dtype=bool) for u, _ in kinds] if width else []
    for k, d in enumerate(lost):
        d &= ~agree(differ[k][0], width).any(1)
    while any(d.mean() > (1 - recall) / 2 for d in lost):
        add()
        for k, d in enumerate(lost):
            d &= ~agree(differ[k][-1], width).any(1)
    codes = Codes(mean, projections, bits, width)
    # what the radius loses is a tenth of what the tables may lose
    codes.radius = max((float(np.quantile(np.mean(d[: codes.screened], axis=(0, 2)), 1 - (1 - recall) / 10)) for d in differ), default=1.0) + 0.02
    return codes


PRINTS = "vec_id long, size int, set_hi long, set_lo long, unit binary"


def prints(vectors: DataFrame) -> DataFrame:
    """Per row: length (0 if it cannot link), a 128-bit key of the vector, and the vector at unit length."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for i, v in zip(pdf["vec_id"], pdf["embedding"]):
                x = np.zeros(0) if v is None else np.array([np.nan if a is None else a for a in v], dtype=np.float64)
                with np.errstate(over="ignore", invalid="ignore"):
                    top = np.abs(x).max(initial=0.0)
                    ok = len(x) > 0 and np.isfinite(x).all() and top > 0
                if ok:
                    hi, lo = np.frombuffer(xxhash.xxh3_128_digest(x.tobytes()), dtype=np.int64).tolist()
                    # scaled first, so that squares neither vanish nor overflow
                    x = x / top
                    rows.append((i, len(x), hi, lo, (x / math.sqrt(float(x @ x))).tobytes()))
                else:
                    rows.append((i, 0, None, None, None))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in PRINTS.split(", ")]).astype({"vec_id": "Int64", "set_hi": "Int64", "set_lo": "Int64"})

    return vectors.select("vec_id", "embedding").mapInPandas(run, PRINTS)


def _units(col: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(map(bytes, col)), dtype=np.float64).reshape(len(col), -1)


def _coded(classes: DataFrame, codes: Codes) -> DataFrame:
    spread = classes.sparkSession.sparkContext.broadcast(codes)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c = spread.value
        for pdf in batches:
            if len(pdf):
                own = c.encode(_units(pdf["unit"]))
                keys = np.stack([c.entry(own, t) for t in range(c.tables)], 1).astype(np.int64)
                yield pd.DataFrame({"node": pdf["node"], "code": [x.tobytes() for x in own], "entries": list(keys)})

    return classes.select("node", "unit").mapInPandas(run, "node long, code binary, entries array<long>")


def _met(rows: DataFrame, run, schema: str, block: int) -> DataFrame:
    """``run`` on every pair of blocks of every entry; an entry of any size is spread over as many tasks as it has pairs."""
    size = rows.groupBy("tab", "entry").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    # stored, so that the join is one of two plain exchanges: a hot entry's rows are split there and dealt to blocks by hash
    size = stored(size.select("tab", "entry", F.ceil(F.col("m") / block).cast("int").alias("blocks")), "vec-entries")
    rows = rows.join(size, ["tab", "entry"]).withColumn("own", F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.withColumn("lo", F.least("own", "other")).withColumn("hi", F.greatest("own", "other")).drop("other", "blocks")
    return rows.groupBy("tab", "entry", "lo", "hi").applyInPandas(run, schema)


def _sides(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, bool]:
    lo, hi = pdf["lo"].iloc[0], pdf["hi"].iloc[0]
    own = pdf["own"].to_numpy()
    return np.flatnonzero(own == lo), np.flatnonzero(own == hi), lo == hi


def _contracted(i: np.ndarray, j: np.ndarray, n: int) -> np.ndarray:
    """Smallest place that each of n places reaches over the links (i, j)."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _links(classes: DataFrame, codes: Codes, threshold: float, block: int) -> tuple[DataFrame, DataFrame]:
    """(node, linked: vectors of other classes linked to it), and edges (a, b) that connect what links connect."""
    coded = stored(_coded(classes, codes), "vec-codes")
    most = int(codes.radius * codes.bits * codes.screened)
    spread = classes.sparkSession.sparkContext.broadcast(codes)

    def near(pdf: pd.DataFrame) -> pd.DataFrame:
        code = np.frombuffer(b"".join(map(bytes, pdf["code"])), np.uint64).reshape(len(pdf), -1)
        first, second, same = _sides(pdf)
        hit = np.zeros(len(pdf), dtype=bool)
        for k in range(0, len(first), 128):
            part = first[k : k + 128]
            d = np.bitwise_count(code[part, None, :] ^ code[None, second, :]).sum(2, dtype=np.int32)
            if same:
                d[np.arange(len(part)), np.searchsorted(second, part)] = most + 1
            ok = d <= most
            hit[part] |= ok.any(1)
            hit[second] |= ok.any(0)
        return pdf.loc[hit, ["tab", "entry", "node"]]

    slim = coded.select("node", F.substring("code", 1, 8 * codes.screened).alias("code"), F.posexplode("entries").alias("tab", "entry"))
    close = _met(slim, near, "tab int, entry long, node long", block).distinct()
    members = stored(close, "vec-close").join(classes.select("node", "copies", "unit"), "node").join(coded.select("node", "code"), "node")

    def rerank(pdf: pd.DataFrame) -> pd.DataFrame:
        c, table = spread.value, int(pdf["tab"].iloc[0])
        unit = _units(pdf["unit"])
        code = np.frombuffer(b"".join(map(bytes, pdf["code"])), np.uint64).reshape(len(pdf), -1)
        copies, node = pdf["copies"].to_numpy(), pdf["node"].to_numpy()
        first, second, same = _sides(pdf)
        linked, a, b = np.zeros(len(pdf), dtype=np.int64), [], []
        for k in range(0, len(first), 128):
            part = first[k : k + 128]
            i, j = np.nonzero(unit[part] @ unit[second].T >= threshold)
            i, j = part[i], second[j]
            if same:
                i, j = i[node[i] < node[j]], j[node[i] < node[j]]
            for t in range(table):
                new = c.entry(code[i], t) != c.entry(code[j], t)
                i, j = i[new], j[new]
            linked += np.bincount(i, weights=copies[j], minlength=len(pdf)).astype(np.int64) + np.bincount(j, weights=copies[i], minlength=len(pdf)).astype(np.int64)
            a.append(i)
            b.append(j)
        label = _contracted(np.concatenate(a), np.concatenate(b), len(pdf)) if a else np.arange(len(pdf))
        return pd.DataFrame({"node": node, "linked": linked, "to": node[label]})[linked > 0]

    # whole vectors travel, in blocks of a quarter
    found = stored(_met(members, rerank, "node long, linked long, to long", max(1, block // 4)), "vec-links")
    return found.groupBy("node").agg(F.sum("linked").alias("linked")), found.select(F.col("node").alias("a"), F.col("to").alias("b"))


def _compared(classes: DataFrame, threshold: float, block: int) -> tuple[DataFrame, DataFrame]:
    """As _links, for vectors of rare lengths: all of one length meet block against block, exactly."""

    def rerank(pdf: pd.DataFrame) -> pd.DataFrame:
        unit, copies, node = _units(pdf["unit"]), pdf["copies"].to_numpy(), pdf["node"].to_numpy()
        first, second, same = _sides(pdf)
        linked, a, b = np.zeros(len(pdf), dtype=np.int64), [], []
        for k in range(0, len(first), 128):
            part = first[k : k + 128]
            i, j = np.nonzero(unit[part] @ unit[second].T >= threshold)
            i, j = part[i], second[j]
            if same:
                i, j = i[node[i] < node[j]], j[node[i] < node[j]]
            linked += np.bincount(i, weights=copies[j], minlength=len(pdf)).astype(np.int64) + np.bincount(j, weights=copies[i], minlength=len(pdf)).astype(np.int64)
            a.append(i)
            b.append(j)
        label = _contracted(np.concatenate(a), np.concatenate(b), len(pdf)) if a else np.arange(len(pdf))
        return pd.DataFrame({"node": node, "linked": linked, "to": node[label]})[linked > 0]

    rows = classes.select("node", "copies", "unit", F.lit(0).alias("tab"), F.col("size").cast("long").alias("entry"))
    found = stored(_met(rows, rerank, "node long, linked long, to long", block), "vec-links")
    return found.groupBy("node").agg(F.sum("linked").alias("linked")), found.select(F.col("node").alias("a"), F.col("to").alias("b"))


def link(vectors: DataFrame, *, threshold: float = 0.95, recall: float = 0.995, radius: float | None = None, sample: int = 4000, block: int = 1024, planned: int = 16) -> DataFrame:
    """vec_id, n_links, component_id, kept: one row per row of ``vectors``. The ``planned`` most frequent lengths have codes of
    their own; vectors of all other lengths are compared exactly with those of their length."""
    ship(vectors.sparkSession)
    own = stored(prints(vectors), "vec-prints")
    able = own.where("size > 0")
    # a class's node is its smallest vec_id; classes of nameless vectors get a number that never names a component
    nameless = F.xxhash64("set_hi", "set_lo")
    classes = able.groupBy("size", "set_hi", "set_lo").agg(F.count(F.lit(1)).alias("copies"), F.min("vec_id").alias("low"), F.min("unit").alias("unit"))
    classes = stored(classes.withColumn("node", F.coalesce("low", nameless)), "vec-classes")
    lengths = classes.groupBy("size").agg(F.count(F.lit(1)).alias("n")).where("n > 1").orderBy(F.col("n").desc(), "size").limit(planned + 1).collect()
    counts, edges = None, None
    if len(lengths) > planned:
        lengths = lengths[:planned]
        rest = classes.where(~F.col("size").isin([r["size"] for r in lengths]))
        counts, edges = _compared(rest, threshold, block)
    for size, n in sorted(map(tuple, lengths)):
        same = classes.where(F.col("size") == size)
        rows = same.select("node", "unit").orderBy(F.xxhash64("node"), "node").limit(sample).collect()
        units = np.frombuffer(b"".join(bytes(r["unit"]) for r in rows), np.float64).reshape(len(rows), -1)
        codes = plan(units, n, threshold, recall)
        if radius is not None:
            codes.radius = radius
        c, e = _links(same, codes, threshold, block)
        counts, edges = (c, e) if counts is None else (counts.unionByName(c), edges.unionByName(e))
    named = classes.select("set_hi", "set_lo", "size", "node", "copies", "low")
    if counts is not None:
        # where two classes share a smallest id they are one node and their own copies link nothing twice
        comp = stored(components(edges, "vec-cc"), "vec-comp").withColumnsRenamed({"node": "n"})
        named = named.join(counts, "node", "left").join(comp, named["node"] == comp["n"], "left").drop("n")
    else:
        named = named.withColumns({"linked": F.lit(0).cast("long"), "component": F.lit(None).cast("long")})
    named = named.withColumn("component", F.coalesce("component", "node"))
    names = named.groupBy("component").agg(F.min("low").alias("name"))
    links = (F.coalesce("linked", F.lit(0)) + F.col("copies") - 1).alias("own_links")
    named = named.join(names, "component").select("set_hi", "set_lo", "size", links, "name")
    out = own.join(named, ["set_hi", "set_lo", "size"], "left")
    component = F.coalesce("name", "vec_id")
    return out.select(
        "vec_id", F.coalesce("own_links", F.lit(0)).alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, component.isNull()).alias("kept")
    )
