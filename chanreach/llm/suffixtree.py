"""A probabilistic suffix tree over words: contexts of variable length kept by divergence tests, smoothed next-symbol
distributions, and the longest kept suffix of what came before as the state that scores each word.

Lexical states. Every word with training occurrences is a candidate context, and every next word that it has at least
``least`` times is listed: absolute counts, so contexts and lists grow with the corpus. A context is kept where its next words
coincide more often than two words of the whole corpus would (a collision test, Renyi divergence of order two); its listed
words give up a fixed discount, and what that leaves goes to the state below.

States below. They are contexts of up to ``depth`` symbols. A word whose share of the training tokens is at least ``min_share``
is a symbol of its own; rarer words fall into classes by their last two bytes; the end of a text and its start are symbols too.
A rare or unknown word's probability is its class's, times its smoothed share inside the class. A candidate stays where its
next-symbol counts diverge from its parent's prediction by more than chance would. What a context does not list shares its
remaining mass like the parent does, so every state's distribution sums to one. This part alone is broadcast; its shares are
relative, so it has at most depth / min_joint entries.

Counts of words and pairs are exact (keys of 64 bits) and never gathered: texts lie in blocks of bounded bytes; a block sends
the sorted keys of its words and pairs, cut by ranges of the hash and packed, to the tasks that own the ranges, and these send
totals back. Words that share the 36 bits of a context are one context, with their common total. A key comes once from a block, however common it is, and ranges are even, so no key is hot.

Defined cases: a null text is empty and has the end as its only token; without training texts every word is unknown; a very
long text is a block; repeated rows count and are scored each; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import Places, Remembered, id_crc, lower_words, map_frames, stored

CLASSES = 128
START, END = 0, 1
_FIRST_WORD = 2 + CLASSES
BASE_PSEUDO = 0.1


def word_hash(word: bytes) -> int:
    return xxhash.xxh3_64_intdigest(word)


def word_class(word: bytes) -> int:
    return (word[-1] * 37 + word[-2] * 101) % CLASSES if len(word) > 1 else word[0] % CLASSES


@dataclass
class Level:
    """Contexts of one length. ``keys``: sorted (earlier symbol, shorter context) pairs; the rest by their index."""

    keys: np.ndarray
    kept: np.ndarray
    spare: np.ndarray  # factor of the parent's probability for what is not listed
    entries: np.ndarray  # sorted (context, next symbol)
    values: np.ndarray
    span: int = 0  # of the keys

    def indexes(self, width: int) -> tuple[Index, Index]:
        """Of keys and of entries; made where they are used, not sent."""
        made = self.__dict__.get("_indexes")
        if made is None or made[2] != len(self.entries):
            made = (Index(self.keys, self.span), Index(self.entries, len(self.keys) * width), len(self.entries))
            self.__dict__["_indexes"] = made
        return made[:2]

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "_indexes"}


@dataclass
class Tree:
    tokens: int
    distinct: int
    words: dict[int, int]  # word hash -> symbol
    root: np.ndarray
    class_mass: np.ndarray
    levels: list[Level] = field(default_factory=list)
    ends: int = 0
    chance: float = 0.0  # that two tokens of the corpus are equal

    @property
    def width(self) -> int:
        return len(self.root)

    def base(self, counts: np.ndarray) -> np.ndarray:
        return np.log10((counts + BASE_PSEUDO) / (self.tokens + BASE_PSEUDO * (self.distinct + 1)))


class Index:
    """Places of keys below ``span``: a table where that is small, else by bisection. Absent and negative keys give -1."""

    def __init__(self, keys: np.ndarray, span: int):
        self.keys, self.table = keys, None
        if span <= 1 << 22:
            self.table = np.full(span + 1, -1, dtype=np.int32)
            self.table[keys] = np.arange(len(keys), dtype=np.int32)

    def of(self, x: np.ndarray) -> np.ndarray:
        if self.table is not None:
            return self.table[x].astype(np.int64)
        if not len(self.keys):
            return np.full(len(x), -1, dtype=np.int64)
        at = np.minimum(np.searchsorted(self.keys, x), len(self.keys) - 1)
        return np.where(self.keys[at] == x, at, -1)


def symbols_of(table: dict[int, int]) -> Remembered:
    """Word -> symbol: its own, or its class's."""

    def make(word: bytes) -> int:
        s = table.get(word_hash(word), -1)
        return s if s >= 0 else 2 + word_class(word)

    return Remembered(make)


def laid_out(n: np.ndarray, depth: int) -> tuple[int, np.ndarray, np.ndarray]:
    """Room for texts of n words, each preceded by ``depth`` starts and followed by the end: (size, places of the words,
    places of the ends)."""
    row = depth + n + 1
    first = np.cumsum(row) - row + depth
    return int(row.sum()), np.arange(int(n.sum())) + np.repeat(first - (np.cumsum(n) - n), n), first + n


def sequence(split: list[list[bytes]], symbols: Remembered, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(symbols of all texts, each ended and preceded by ``depth`` starts; positions that are tokens)."""
    n = np.array([len(s) for s in split], dtype=np.int64)
    size, inner, ends = laid_out(n, depth)
    seq = np.full(size, START, dtype=np.int64)
    seq[inner] = np.fromiter(map(symbols.__getitem__, chain.from_iterable(split)), np.int64, len(inner))
    seq[ends] = END
    return seq, np.flatnonzero(seq != START)


def contexts(seq: np.ndarray, at: np.ndarray, tree: Tree) -> list[np.ndarray]:
    """For each level, the context index before each token, -1 where it is no candidate."""
    out, before = [], np.zeros(len(at), dtype=np.int64)
    for n, level in enumerate(tree.levels, 1):
        key = np.where(before < 0, -1, before * tree.width + seq[at - n])
        before = level.indexes(tree.width)[0].of(key)
        out.append(before)
    return out


def probabilities(seq: np.ndarray, at: np.ndarray, tree: Tree, levels: int | None = None, before: list[np.ndarray] | None = None) -> np.ndarray:
    """P(symbol | longest kept suffix) of each token; ``before``: its contexts, if known."""
    s = seq[at]
    p = tree.root[s]
    for level, ctx in zip(tree.levels[:levels], contexts(seq, at, tree) if before is None else before):
        # a place past the end stands for no context: not kept
        use = np.append(level.kept, False)[ctx]
        found = level.indexes(tree.width)[1].of(np.where(use, ctx * tree.width + s, -1))
        p = np.where(found >= 0, np.append(level.values, 0.0)[found], p * np.where(use, np.append(level.spare, 1.0)[ctx], 1.0))
    return p


BLOCKS = "block long, docs long, train_docs long, bytes long, data binary"


def blocks(docs: DataFrame, docs_per_block: int, folds: int, held: int, block_bytes: int = 6 << 20) -> DataFrame:
    """Rows of BLOCKS: ``data`` holds doc_id, text and held_out of some documents, at most ``block_bytes`` of text unless one
    text alone is longer."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, number, waiting, n, size = TaskContext.get().partitionId(), 0, [], 0, 0

        def out() -> pa.RecordBatch:
            nonlocal number, waiting, n, size
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, waiting[0].schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
                for x in waiting:
                    w.write_batch(x)
            learn = n - sum(pc.sum(x.column("held_out").cast(pa.int64())).as_py() for x in waiting)
            row = [[(part << 32) + number], [n], [learn], [size], [sink.getvalue().to_pybytes()]]
            number, waiting, n, size = number + 1, [], 0, 0
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64() if i < 4 else pa.binary()) for i, x in enumerate(row)], names=[c.split()[0] for c in BLOCKS.split(", ")])

        for b in batches:
            length, at = pc.binary_length(b.column("text")).to_numpy(zero_copy_only=False), 0
            while at < b.num_rows:
                upto = np.cumsum(length[at : at + docs_per_block - n], dtype=np.int64) + size
                k = int(np.searchsorted(upto, block_bytes, side="right"))
                if k or not n:
                    k = max(k, 1)
                    waiting.append(b.slice(at, k))
                    n, size, at = n + k, int(upto[k - 1]), at + k
                if n >= docs_per_block or size >= block_bytes or not k:
                    yield out()
        if n:
            yield out()

    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), (F.pmod(id_crc(), F.lit(folds)) == held).alias("held_out"))
    return stored(rows.mapInArrow(run, BLOCKS), "lm-blocks")


def opened(data: bytes) -> tuple[list, np.ndarray, list[str]]:
    """(ids, held_out, texts) of a block."""
    table = pa.ipc.open_stream(data).read_all()
    return table.column("doc_id").to_pylist(), table.column("held_out").to_numpy(), table.column("text").to_pylist()


class Block:
    """The words of some texts: ``names`` and their ``hash``, ``ids`` of all words in order, ``n`` words a text."""

    def __init__(self, texts: list[str]):
        place, ids, n = Places(), [], []
        for k in range(0, len(texts), 256):
            split = [lower_words(t) for t in texts[k : k + 256]]
            n += map(len, split)
            ids.append(np.fromiter(map(place.__getitem__, chain.from_iterable(split)), np.int64))
        self.names = place.new
        self.n = np.array(n, dtype=np.int64)
        self.ids = np.concatenate(ids) if ids else np.zeros(0, np.int64)
        self.hash = np.fromiter(map(word_hash, self.names), np.uint64, len(self.names))

    def pairs(self) -> np.ndarray:
        """The key of every word with what follows it, the next word or the end."""
        after = np.append(self.hash[self.ids[1:]], _END_HASH) if len(self.ids) else np.zeros(0, np.uint64)
        last = np.cumsum(self.n)[self.n > 0] - 1
        after[last] = _END_HASH
        return mixed(((self.hash[self.ids] >> _NEXT) << _NEXT) | (after >> _CONTEXT))


#: Of a pair's key the upper bits are the context's, the lower ones the next word's.
_CONTEXT_BITS = 36
_CONTEXT, _NEXT = np.uint64(_CONTEXT_BITS), np.uint64(64 - _CONTEXT_BITS)
_END_HASH = np.uint64(0xA5A5_0F0F_3C3C_9669)
#: Odd multipliers that spread keys evenly, and what undoes them.
_SPREAD = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_GATHER = tuple(np.uint64(pow(m, -1, 1 << 64)) for m in _SPREAD)
_HALF = np.uint64(32)


def mixed(x: np.ndarray) -> np.ndarray:
    for m in _SPREAD:
        x = (x ^ (x >> _HALF)) * np.uint64(m)
    return x ^ (x >> _HALF)


def unmixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> _HALF)
    for m in reversed(_GATHER):
        x = x * m
        x = x ^ (x >> _HALF)
    return x


def packed(keys: np.ndarray) -> bytes:
    """Rising keys as the first and the steps, each in as many bytes as the largest needs, equal places together."""
    step = np.diff(keys)
    width = max(1, (int(step.max(initial=0)).bit_length() + 7) // 8)
    return bytes([width]) + keys[:1].tobytes() + step.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T.tobytes()


def unpacked(data: bytes) -> np.ndarray:
    width, first = data[0], np.frombuffer(data, "<u8", 1, 1)
    full = np.zeros(((len(data) - 9) // width, 8), np.uint8)
    full[:, :width] = np.frombuffer(data, np.uint8, offset=9).reshape(width, -1).T
    return np.concatenate([first, first + np.cumsum(full.view("<u8").ravel(), dtype=np.uint64)])


def small(x: np.ndarray) -> bytes:
    """Whole numbers in the narrowest width that holds them."""
    kind = np.min_scalar_type(int(x.max(initial=0)))
    return bytes([kind.itemsize]) + x.astype(kind).tobytes()


def large(data: bytes) -> np.ndarray:
    return np.frombuffer(data, f"<u{data[0]}", offset=1).astype(np.int64)


ASKED = "kind int, bucket int, block long, keys binary, counts binary, classes binary"
WORDS, PAIRS = 0, 1


def _counted_keys(keys: np.ndarray, learn: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct keys in order, how often each is learned)."""
    every, some = np.sort(keys), np.sort(keys[learn])
    new = np.ones(len(every), bool)
    new[1:] = every[1:] != every[:-1]
    every = every[new]
    return every, np.searchsorted(some, every, side="right") - np.searchsorted(some, every)


def asked(base: DataFrame, bits: int) -> DataFrame:
    """A block's distinct words and pairs, in 2**bits ranges of keys, with their training counts."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for number, data in zip(pdf["block"].tolist(), pdf["data"]):
                _, held, texts = opened(data)
                b = Block(texts)
                learn = np.repeat(~held, b.n)
                order = np.argsort(b.hash)
                counts = np.bincount(b.ids[learn], minlength=len(b.names))[order]
                classes = np.fromiter(map(word_class, b.names), np.uint8, len(b.names))[order]
                rows = []
                for kind, keys, n in ((WORDS, b.hash[order], counts), (PAIRS, *_counted_keys(b.pairs(), learn))):
                    edges = np.searchsorted(_ranges(keys, bits), np.arange((1 << bits) + 1))
                    rows += [
                        (kind, k, number, packed(keys[lo:hi]), small(n[lo:hi]), None if kind else classes[lo:hi].tobytes())
                        for k, (lo, hi) in enumerate(zip(edges[:-1].tolist(), edges[1:].tolist())) if hi > lo
                    ]
                yield pd.DataFrame(rows, columns=[c.split()[0] for c in ASKED.split(", ")])

    return map_frames(base.select("block", "data"), run, ASKED, 8)


def _ranges(keys: np.ndarray, bits: int) -> np.ndarray:
    return (keys >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(keys), np.int64)


def _gathered(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray], list[np.ndarray], np.ndarray]:
    """(distinct keys, their totals, total of every entry, each blob's keys and own counts, edges of the blobs)."""
    keys = [unpacked(bytes(x)) for x in pdf["keys"]]
    own = [large(bytes(x)) for x in pdf["counts"]]
    edges = np.cumsum([0, *map(len, keys)])
    keys_, at = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(at, weights=np.concatenate(own), minlength=len(keys_)).astype(np.int64)
    return keys_, total, total[at], keys, own, edges


def _bits(x: np.ndarray) -> bytes:
    return np.packbits(x).tobytes()


TOTALS = "kind int, bucket int, block long, keys binary, found binary, totals binary, word long, cls int, listed long, mass long, hits long, square double"
#: Kinds of rows of TOTALS beside WORDS and PAIRS.
CONTEXTS, OFTEN, CLASS_SUMS, SHARED = 2, 3, 4, 5


def key_totals(base: DataFrame, bits: int = 0, least: int = 2) -> DataFrame:
    """Rows of TOTALS. WORDS: per block and range, the words whose training total is not the block's own count, and the totals.
    PAIRS: those that occur ``least`` times in training, and the totals. CONTEXTS: per range and context the number of such pairs,
    their occurrences, and how many ordered pairs of occurrences coincide. OFTEN: words that occur at least twice (``mass``).
    CLASS_SUMS: occurrences (``mass``) and words (``listed``) of each class, and the sum of squared totals. SHARED: contexts whose
    bits several words have, and the training total of these words together (``square``)."""
    names = [c.split()[0] for c in TOTALS.split(", ")]
    blank = {"block": 0, "keys": None, "found": None, "totals": None, "word": 0, "cls": 0, "listed": 0, "mass": 0, "hits": 0, "square": 0.0}

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        bucket, out = int(pdf["bucket"].iloc[0]), []
        for kind, rows in pdf.groupby("kind"):
            keys, total, every, each, own, edges = _gathered(rows)
            answers = []
            for i, (block, lo, hi) in enumerate(zip(rows["block"].tolist(), edges[:-1].tolist(), edges[1:].tolist())):
                t = every[lo:hi]
                tell = t >= least if kind == PAIRS else t != own[i]
                answers.append((block, bytes(rows["keys"].iloc[i]) if kind == WORDS else None, _bits(tell), small(t[tell])))
            out.append(pd.DataFrame(answers, columns=["block", "keys", "found", "totals"]).assign(kind=kind))
            if kind == PAIRS:
                t = total[total >= least]
                context, at = np.unique(unmixed(keys[total >= least]) >> _NEXT, return_inverse=True)
                sums = [np.bincount(at, weights=w, minlength=len(context)).astype(np.int64) for w in (np.ones(len(t)), t, t * (t - 1.0))]
                out.append(pd.DataFrame({"kind": CONTEXTS, "word": context.astype(np.int64), "listed": sums[0], "mass": sums[1], "hits": sums[2]}))
            else:
                classes = np.zeros(len(keys), dtype=np.int64)
                classes[np.searchsorted(keys, np.concatenate(each))] = np.concatenate([np.frombuffer(bytes(x), np.uint8) for x in rows["classes"]])
                often = total > 1
                context, at, words = np.unique(keys >> _NEXT, return_inverse=True, return_counts=True)
                whole = np.bincount(at, weights=total, minlength=len(context))[words > 1]
                out.append(pd.DataFrame({"kind": SHARED, "word": context[words > 1].astype(np.int64), "square": whole}))
                out.append(pd.DataFrame({"kind": OFTEN, "word": keys[often].view(np.int64), "cls": classes[often], "mass": total[often]}))
                sums = [np.bincount(classes, weights=w, minlength=CLASSES) for w in (total, total > 0, total.astype(float) ** 2)]
                out.append(pd.DataFrame({"kind": CLASS_SUMS, "cls": np.arange(CLASSES), "mass": sums[0].astype(np.int64), "listed": sums[1].astype(np.int64), "square": sums[2]}))
        full = [x.assign(bucket=bucket, **{c: v for c, v in blank.items() if c not in x.columns})[names] for x in out if len(x)]
        return pd.concat(full) if full else pd.DataFrame(columns=names)

    return stored(asked(base, bits).groupBy("bucket").applyInPandas(run, TOTALS), "lm-totals")


ANSWERS = "kind int, bucket int, block long, found binary, totals binary, known binary, listed binary, mass binary, hits binary, whole binary"


def answered(totals: DataFrame, bits: int) -> DataFrame:
    """Rows of ANSWERS: totals of a block's words, with what is known of them as contexts, and of its pairs. ``whole`` is what words
    of the same context bits total together, empty where no word of the range shares its bits."""
    names = [c.split()[0] for c in ANSWERS.split(", ")]

    def run(rows: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        known = known.sort_values("word")
        context = np.append(known["word"].to_numpy(dtype=np.int64), -1)
        stats = [known[c].to_numpy(dtype=np.int64) for c in ("listed", "mass", "hits")]
        whole, out = known["whole"].to_numpy(dtype=np.int64), []
        for bucket, block, keys, found, told in zip(rows["bucket"], rows["block"], rows["keys"], rows["found"], rows["totals"]):
            mine = (unpacked(bytes(keys)) >> _NEXT).astype(np.int64)
            at = np.searchsorted(context[:-1], mine)
            hit = context[at] == mine
            share = whole[at[hit]]
            out.append((WORDS, bucket, block, found, told, _bits(hit), *(small(x[at[hit]]) for x in stats), small(share) if share.any() else b""))
        return pd.DataFrame(out, columns=names)

    known = totals.where(F.col("kind").isin(CONTEXTS, SHARED)).groupBy("word").agg(*[F.sum(c).alias(c) for c in ("listed", "mass", "hits")], F.sum("square").alias("whole"))
    # a context's bits are the upper ones of its word's key, so both are in one range
    known = known.withColumn("bucket", F.shiftright("word", _CONTEXT_BITS - bits).cast("int"))
    words = totals.where(F.col("kind") == WORDS).select("bucket", "block", "keys", "found", "totals")
    told = words.groupBy("bucket").cogroup(known.groupBy("bucket")).applyInPandas(run, ANSWERS)
    none = F.lit(None).cast("binary")
    return told.unionByName(totals.where(F.col("kind") == PAIRS).select("kind", "bucket", "block", "found", "totals", *(none.alias(c) for c in ("known", "listed", "mass", "hits", "whole"))))


def grow(base: DataFrame, totals: DataFrame, *, depth: int, min_share: float, min_joint: float, smoothing: float) -> Tree:
    """Counts level after level over all training texts; the driver sees shares above the limits only."""
    ends = int(base.agg(F.coalesce(F.sum("train_docs"), F.lit(0))).first()[0])
    mass, kinds, square = np.zeros(CLASSES), np.zeros(CLASSES), float(ends) ** 2
    for r in totals.where(F.col("kind") == CLASS_SUMS).groupBy("cls").agg(F.sum("mass").alias("t"), F.sum("listed").alias("k"), F.sum("square").alias("s")).collect():
        mass[r["cls"]], kinds[r["cls"]] = r["t"], r["k"]
        square += r["s"]
    n, v = int(mass.sum()) + ends, int(kinds.sum()) + (ends > 0)
    # at most 1 / min_share of them
    frequent = totals.where((F.col("kind") == OFTEN) & (F.col("mass") >= F.lit(min_share * n))).select("word", "cls", F.col("mass").alias("total")).toPandas().sort_values(["total", "word"], ascending=[False, True])
    mass -= np.bincount(frequent["cls"].to_numpy(dtype=np.int64), weights=frequent["total"].to_numpy(dtype=float), minlength=CLASSES)
    kinds -= np.bincount(frequent["cls"].to_numpy(dtype=np.int64), minlength=CLASSES)
    class_mass = mass + BASE_PSEUDO * (kinds + 1)
    whole = n + BASE_PSEUDO * (v + CLASSES + (ends == 0))
    root = np.concatenate([[0.0, ends + BASE_PSEUDO], class_mass, frequent["total"].to_numpy(dtype=float) + BASE_PSEUDO]) / whole
    table = {int(w) % (1 << 64): _FIRST_WORD + i for i, w in enumerate(frequent["word"])}
    tree = Tree(n, v, table, root, class_mass, ends=ends, chance=square / max(1, n) ** 2)
    train = base.select("data")
    # candidates of length one: the start and every symbol that is frequent enough
    share = root.copy()
    share[START] = ends / max(whole, 1)
    keys = np.flatnonzero(share >= min_share)
    for length in range(1, depth + 1):
        if n == 0 or not len(keys):
            break
        size = len(keys)
        tree.levels.append(Level(keys, np.zeros(size, bool), np.ones(size), np.zeros(0, np.int64), np.zeros(0), (len(tree.levels[-1].keys) if tree.levels else 1) * tree.width))
        counts = stored(_counted(train, tree, length, length < depth), f"lm-level{length}")
        pairs = counts.where("kind = 0")
        totals_ = pairs.groupBy(F.floor(F.col("key") / tree.width).alias("c")).agg(F.sum("n").alias("t")).toPandas()
        listed = pairs.where(F.col("n") >= F.lit(min_joint * n)).select("key", "n").toPandas().sort_values("key")
        _test(tree, length, totals_, listed, smoothing)
        if length < depth:
            nxt = counts.where((F.col("kind") == 1) & (F.col("n") >= F.lit(min_share * n))).select("key").toPandas()
            keys = np.sort(nxt["key"].to_numpy(dtype=np.int64))
    return tree


def _counted(train: DataFrame, tree: Tree, length: int, ahead: bool) -> DataFrame:
    """kind 0: (context, next symbol) counts of this level; kind 1: counts of contexts that are one symbol longer."""
    spread = train.sparkSession.sparkContext.broadcast(tree)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = spread.value
        symbols, held = symbols_of(t.words), [Tally(len(t.levels[-1].keys) * t.width) for _ in range(1 + ahead)]
        for pdf in batches:
            texts = [x for data in pdf["data"] for _, out, own in [opened(data)] for x, no in zip(own, out) if not no]
            for k in range(0, len(texts), 512):
                seq, at = sequence([lower_words(x) for x in texts[k : k + 512]], symbols, length + 1)
                ctx = contexts(seq, at, t)[length - 1]
                at, ctx = at[ctx >= 0], ctx[ctx >= 0]
                held[0].add(ctx * t.width + seq[at])
                if ahead:
                    held[1].add(ctx * t.width + seq[at - length - 1])
        for kind, (key, n) in enumerate(x.close() for x in held):
            for k in range(0, len(key), 200_000):
                yield pd.DataFrame({"kind": kind, "key": key[k : k + 200_000], "n": n[k : k + 200_000]})

    return map_frames(train, run, "kind int, key long, n long", 4).groupBy("kind", "key").agg(F.sum("n").alias("n"))


class Tally:
    """Counts of keys below ``span``: in a table where that is small, else sorted, merged once enough has come in."""

    def __init__(self, span: int) -> None:
        self.span = span
        self.table = np.zeros(span, np.int64) if span <= 1 << 22 else None
        self.keys, self.n, self.waiting, self.held = np.zeros(0, np.int64), np.zeros(0, np.int64), [], 0

    def add(self, keys: np.ndarray) -> None:
        self.waiting.append(keys)
        self.held += len(keys)
        if self.held > 1 << 20:
            self._merge()

    def _merge(self) -> None:
        new = np.concatenate([np.zeros(0, np.int64), *self.waiting])
        self.waiting, self.held = [], 0
        if self.table is not None:
            self.table += np.bincount(new, minlength=self.span)
            return
        new, n = np.unique(new, return_counts=True)
        keys = np.union1d(self.keys, new)
        total = np.zeros(len(keys), dtype=np.int64)
        total[np.searchsorted(keys, self.keys)] += self.n
        total[np.searchsorted(keys, new)] += n
        self.keys, self.n = keys, total

    def close(self) -> tuple[np.ndarray, np.ndarray]:
        self._merge()
        if self.table is not None:
            self.keys = np.flatnonzero(self.table)
            self.n = self.table[self.keys]
        return self.keys, self.n


def _test(tree: Tree, length: int, totals: pd.DataFrame, listed: pd.DataFrame, smoothing: float) -> None:
    """Fills the last level: divergence tests, listed probabilities, and factors for the rest."""
    level, width = tree.levels[-1], tree.width
    size = len(level.keys)
    total = np.zeros(size)
    total[totals["c"].to_numpy(dtype=np.int64)] = totals["t"].to_numpy(dtype=float)
    key, n = listed["key"].to_numpy(dtype=np.int64), listed["n"].to_numpy(dtype=float)
    ctx, sym = key // width, key % width
    # the parent's prediction of each listed symbol: read the context backwards as a tiny text
    earlier = np.zeros((len(key), length), dtype=np.int64)
    at = ctx
    for d in range(length, 0, -1):
        k = tree.levels[d - 1].keys[at]
        earlier[:, length - d] = k % width
        at = k // width
    seq = np.concatenate([earlier, sym[:, None]], axis=1).ravel()
    parent = probabilities(seq, np.arange(len(key)) * (length + 1) + length, tree, length - 1)
    mass_n, mass_p = np.bincount(ctx, weights=n, minlength=size), np.bincount(ctx, weights=parent, minlength=size)
    rest_n, rest_p = np.maximum(total - mass_n, 0.0), np.maximum(1.0 - mass_p, 1e-12)
    with np.errstate(divide="ignore", invalid="ignore"):
        gain = np.bincount(ctx, weights=n * np.log(n / (total[ctx] * parent)), minlength=size)
        gain += np.where(rest_n > 0, rest_n * np.log(rest_n / (total * rest_p)), 0.0)
    free = np.bincount(ctx, minlength=size)
    # twice the gain of a context that only repeats its parent is about chi-square with as many degrees as symbols
    level.kept = (2 * gain > free + 4 * np.sqrt(2.0 * free + 1)) & (total > 0)
    level.spare = (rest_n + smoothing * rest_p) / ((total + smoothing) * rest_p)
    level.entries, level.values = key, (n + smoothing * parent) / (total[ctx] + smoothing)


def _answers(rows: pd.DataFrame, own: np.ndarray) -> np.ndarray:
    """Totals of a block's sorted keys, whose own counts are ``own``: the ranges' answers one after the other."""
    found = np.concatenate([np.unpackbits(np.frombuffer(bytes(x), np.uint8))[:n] for x, n in zip(rows["found"], rows["n"])]).astype(bool)
    out = own.copy()
    out[found] = np.concatenate([large(bytes(x)) for x in rows["totals"]])
    return out


def lexical(total: np.ndarray, listed: np.ndarray, mass: np.ndarray, hits: np.ndarray, chance: float, discount: float) -> tuple[np.ndarray, np.ndarray]:
    """(kept, share that goes to the state below) of contexts: kept where occurrences of the next word coincide more often than
    chance by some deviations; listed words give up ``discount`` each, and all that is not listed goes below too."""
    ways = total * (total - 1.0) * chance
    kept = hits > ways + 4 * np.sqrt(2 * ways + 1e-9)
    return kept, (total - mass + discount * listed) / np.maximum(total, 1)


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, mean_state_depth double, listed_share double"


def score(
    docs: DataFrame,
    *,
    depth: int = 2,
    min_share: float = 1e-4,
    min_joint: float = 2e-6,
    smoothing: float = 16.0,
    least: int = 2,
    discount: float = 0.75,
    docs_per_block: int = 4096,
    range_bytes: int = 24 << 20,
    folds: int = 10,
    held: int = 0,
) -> DataFrame:
    """One row of SCORES per document; learns from documents outside fold ``held``. ``mean_state_depth`` is the mean length of the
    states, ``listed_share`` the share of tokens that a kept lexical state lists. Ranges of keys hold what about ``range_bytes``
    of text give."""
    base = blocks(docs, docs_per_block, folds, held)
    size = base.agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0]
    # ranges for some tasks at least, however small the table
    bits = max(5, int(size // range_bytes).bit_length())
    totals = key_totals(base, bits, least)
    tree = grow(base, totals, depth=depth, min_share=min_share, min_joint=min_joint, smoothing=smoothing)
    spread = docs.sparkSession.sparkContext.broadcast(tree)
    answers = answered(totals, bits)

    def run(texts: pd.DataFrame, given: pd.DataFrame) -> pd.DataFrame:
        t = spread.value
        names = [x.split()[0] for x in SCORES.split(", ")]
        if not len(texts):
            return pd.DataFrame(columns=names)
        ids, out, texts_ = opened(bytes(texts["data"].iloc[0]))
        b = Block(texts_)
        learn = np.repeat(~out, b.n)
        given = given.sort_values("bucket")
        # the block's own words: total, symbol, and what is known of them as contexts
        order = np.argsort(b.hash)
        count, kept, below, among = np.zeros(len(order)), np.zeros(len(order), bool), np.ones(len(order)), np.ones(len(order))
        if len(order):
            own = np.bincount(b.ids[learn], minlength=len(b.names))[order]
            rows = given[given["kind"] == WORDS].assign(n=lambda g: _sizes(b.hash[order], g["bucket"], bits))
            total = _answers(rows, own)
            known = np.concatenate([np.unpackbits(np.frombuffer(bytes(x), np.uint8))[:n] for x, n in zip(rows["known"], rows["n"])]).astype(bool)
            stats = [np.zeros(len(order), np.int64) for _ in range(3)]
            for s, c in zip(stats, ("listed", "mass", "hits")):
                s[known] = np.concatenate([large(bytes(x)) for x in rows[c]])
            share = np.zeros(len(order), np.int64)
            share[known] = np.concatenate([large(bytes(x)) if len(x) else np.zeros(int(large(bytes(m)).size), np.int64) for x, m in zip(rows["whole"], rows["mass"])])
            # words of the same context bits are one context, whose pairs were counted together
            share = np.where(share > 0, share, total)
            keep, low = lexical(share, *stats, t.chance, discount)
            count[order], kept[order], below[order], among[order] = total, keep & known & (total > 0), low, share
        symbol = np.fromiter((t.words.get(h, -1) for h in b.hash.tolist()), np.int64, len(b.hash))
        unnamed = np.flatnonzero(symbol < 0)
        symbol[unnamed] = [2 + word_class(b.names[i]) for i in unnamed.tolist()]
        joint = np.zeros(0)
        if len(b.ids):
            keys, at = np.unique(b.pairs(), return_inverse=True)
            rows = given[given["kind"] == PAIRS].assign(n=lambda g: _sizes(keys, g["bucket"], bits))
            joint = _answers(rows, np.zeros(len(keys), np.int64))[at]  # 0 where a pair is not listed
        depth_, pieces, done = max(1, len(t.levels)), [], 0
        for k in range(0, len(ids), 512):
            n = b.n[k : k + 512]
            mine = slice(done, done + int(n.sum()))
            done = mine.stop
            size, inner, last = laid_out(n, depth_)
            seq, c, prev, both = np.full(size, START, dtype=np.int64), np.zeros(size), np.full(size, -1, dtype=np.int64), np.zeros(size)
            seq[inner], c[inner] = symbol[b.ids[mine]], count[b.ids[mine]]
            seq[last], c[last] = END, t.ends
            # a word is the context of the place after it
            prev[inner + 1], both[inner + 1] = b.ids[mine], joint[mine]
            at = np.flatnonzero(seq != START)
            c, s, prev, both = c[at], seq[at], prev[at], both[at]
            before = contexts(seq, at, t)
            p = probabilities(seq, at, t, before=before)
            rare = (s >= 2) & (s < _FIRST_WORD)
            p[rare] *= (c[rare] + BASE_PSEUDO) / t.class_mass[s[rare] - 2]
            use = np.append(kept, False)[prev]
            length = np.zeros(len(at))
            for level, ctx in zip(t.levels, before):
                length += np.append(level.kept, False)[ctx]
            listed = use & (both > 0)
            p[use] = np.append(below, 1.0)[prev[use]] * p[use] + np.where(both[use] > 0, both[use] - discount, 0.0) / np.append(among, 1.0)[prev[use]]
            n = n + 1
            starts = np.cumsum(n) - n
            pieces.append(
                pd.DataFrame(
                    {"doc_id": ids[k : k + 512], "held_out": out[k : k + 512], "n_tokens": n, "n_known": np.add.reduceat(c > 0, starts, dtype=np.int64), "train_tokens": t.tokens,
                     "base_score": np.add.reduceat(t.base(c), starts), "score": np.add.reduceat(np.log10(p), starts), "mean_state_depth": np.add.reduceat(np.maximum(length, use), starts) / n,
                     "listed_share": np.add.reduceat(listed, starts, dtype=np.int64) / n}
                )
            )
        return pd.concat(pieces).astype({"doc_id": "Int64"})

    return base.select("block", "data").groupBy("block").cogroup(answers.groupBy("block")).applyInPandas(run, SCORES)


def _sizes(keys: np.ndarray, buckets: pd.Series, bits: int) -> np.ndarray:
    """How many of the sorted keys lie in each of these ranges."""
    return np.bincount(_ranges(keys, bits), minlength=1 << bits)[buckets.to_numpy()]
