"""Best-fit packing with bounds that certify each partition's number of bins.

Texts become token ids (one end id 0 each) and pieces of at most ``capacity``. Pieces are dealt to pools of bounded
size; a pool is packed best-fit decreasing and its number of bins held against dual-feasible-function lower bounds.
Pools that miss their bound give up the bins that are not full; neighbouring pools exchange those pieces and pack again,
and keep the new packing only where it needs fewer bins.

Defined cases: null and empty texts are the single end id; repeated rows are packed each; an empty table gives no rows;
texts of any length are cut into whole pieces of ``capacity`` and a last shorter one; further columns are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import memo as remembered
from .common import Remembered, map_frames, stored

CAPACITY = 2048
END = b"\0\0\0\0"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from chanreach import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=4)
def _tokenizer(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.encode_special_tokens = True
    return t


#: The split pattern of the vocabulary file, and the printable characters that stand for bytes in it (fixed values).
_SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_PRINTED = [*range(33, 127), *range(161, 173), *range(174, 256)]
_BYTE_CHARS = {b: chr(b) for b in _PRINTED} | {b: chr(256 + i) for i, b in enumerate(x for x in range(256) if x not in set(_PRINTED))}
_SEPARATORS = re.compile("[\x1c-\x1f]")


def _word_ids(path: str) -> Remembered:
    """Word -> its ids. Words of Latin-1 characters need no normal form and lower-case one by one, so their pieces go to the
    model directly; all others take the tokenizer's whole way."""
    t = _tokenizer(path)
    tokenize = t.model.tokenize

    def piece_ids(piece: str) -> bytes:
        return array("I", [k.id for k in tokenize(piece.encode().decode("latin-1").translate(_BYTE_CHARS))]).tobytes()

    def make(word: str) -> bytes:
        try:
            word.encode("latin-1")
        except UnicodeEncodeError:
            return array("I", t.encode(word, add_special_tokens=False).ids).tobytes()
        low = word.lower()
        if low.isalpha():
            return piece_ids(low)
        return b"".join(map(pieces_.__getitem__, _SPLIT.findall(low)))

    pieces_ = Remembered(piece_ids, 400_000)
    return Remembered(make, 400_000)


def encode(texts: list[str], path: str) -> list[bytes]:
    """Little-endian 32-bit ids of each text. This vocabulary never joins tokens across blanks, so words are
    encoded once and remembered; a text with separators that Python alone takes for blanks is encoded whole."""
    memo = remembered(f"tokens-{path}", lambda: _word_ids(path))
    find, t = memo.__getitem__, _tokenizer(path)
    return [
        array("I", t.encode(x, add_special_tokens=False).ids).tobytes() if _SEPARATORS.search(x) else b"".join(map(find, x.split()))
        for x in texts
    ]


def pieces(docs: DataFrame, *, capacity: int = CAPACITY, path: str | None = None) -> DataFrame:
    path = path or tokenizer_path()

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            texts = ["" if x is None else x for x in pdf["text"]]
            ids = (x for k in range(0, len(texts), 1024) for x in encode(texts[k : k + 1024], path))
            for doc, data in zip(pdf["doc_id"], ids):
                data += END
                n = len(data) // 4
                for k, at in enumerate(range(0, n, capacity)):
                    part = data[4 * at : 4 * (at + capacity)]
                    rows.append((None if pd.isna(doc) else int(doc), k, at, len(part) // 4, zlib.crc32(part)))
            yield pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"]).astype({"doc_id": "Int64"})

    return map_frames(docs.select("doc_id", "text"), cut, PIECES)


def lower_bound(lengths: np.ndarray, capacity: int) -> int:
    return bound_of(np.bincount(lengths, minlength=capacity + 1).astype(np.int64), capacity)


def bound_of(h: np.ndarray, capacity: int) -> int:
    """The most that dual-feasible functions prove for ``h[x]`` pieces of length x: threshold functions for every small limit,
    and rounded ones."""
    size = np.arange(capacity + 1)
    total, up = np.cumsum(h * size), np.cumsum(h)
    best = -(-int(total[-1]) // capacity)
    for e in range(1, capacity // 2 + 1):
        large = int(up[-1] - up[capacity - e])
        middle = int(total[capacity - e] - total[e - 1])
        best = max(best, large + -(-middle // capacity))
    for k in range(1, 33):
        whole = (size * (k + 1)) % capacity == 0
        # values times k * capacity, so that sums stay whole numbers
        f = np.where(whole, size * k, (size * (k + 1)) // capacity * capacity)
        best = max(best, -(-int((h * f).sum()) // (k * capacity)))
    return best


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(bin, offset, number of bins). Bins are kept by free room; a bit set finds the tightest that fits."""
    n = len(lengths)
    bins, offsets = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    open_: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms, used = 0, 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        x = int(lengths[i])
        fits = rooms >> x
        if fits:
            room = x + ((fits & -fits).bit_length() - 1)
            b = open_[room].pop()
            if not open_[room]:
                rooms &= ~(1 << room)
        else:
            room, b, used = capacity, used, used + 1
        bins[i], offsets[i] = b, capacity - room
        if room > x:
            open_[room - x].append(b)
            rooms |= 1 << (room - x)
    return bins, offsets, used


_STATE = PIECES + ", pool long, bin long, offset long, sequence_id long, done boolean"


def _pack_pool(capacity: int, round_: int):
    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pool = int(pdf["pool"].iloc[0])
        pdf = pdf.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable").reset_index(drop=True)
        x = pdf["length"].to_numpy(dtype=np.int64)
        bins, offsets, used = best_fit_decreasing(x, capacity)
        before = pdf["bin"].nunique() if round_ else None
        if before is not None and used >= before:
            # no better than what the pieces came with: the old places stand
            return pdf.assign(done=before <= lower_bound(x, capacity))
        load = np.bincount(bins, weights=x, minlength=used)
        # a certified pool gives its emptiest bin to the exchange, others all bins that are not full
        certified = used <= lower_bound(x, capacity)
        done = (load[bins] == capacity) | (certified & (bins != int(load.argmin())))
        seq = (np.int64(round_) << 58) | (np.int64(pool) << 30) | bins
        return pdf.assign(bin=seq, offset=offsets, sequence_id=seq, done=done)

    return pack


def pack(found: DataFrame, *, capacity: int = CAPACITY, pool_pieces: int = 100_000) -> DataFrame:
    """Places for ``pieces``; sequence ids are any distinct numbers. A pool holds about ``pool_pieces`` pieces, one of an exchange
    eight times as many. What is open after a round is dealt to fewer pools, whole bins together, until one pool holds it all
    or two rounds save no bin."""
    found = stored(found, "pack-pieces")
    pools = max(1, -(-found.count() // pool_pieces))
    pool = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(pools))
    names = [c.split()[0] for c in _STATE.split(", ")]
    nil = F.lit(None).cast("long")
    cur = found.select(
        "*", pool.alias("pool"), nil.alias("bin"), nil.alias("offset"), nil.alias("sequence_id"), F.lit(False).alias("done")
    )
    cur = stored(cur.groupBy("pool").applyInPandas(_pack_pool(capacity, 0), _STATE), "pack-round")
    out = cur.where("done")
    k, idle = 0, 0
    while pools > 1 and idle < 2:
        k += 1
        rest = cur.where("not done")
        n, bins = rest.agg(F.count(F.lit(1)), F.count_distinct("bin")).first()
        if not n:
            break
        pools = max(1, min(pools - 1, -(-n // (8 * pool_pieces))))
        rest = rest.withColumn("pool", F.pmod(F.xxhash64(F.lit(k), "bin"), F.lit(pools)))
        cur = stored(rest.select(*names).groupBy("pool").applyInPandas(_pack_pool(capacity, k), _STATE), "pack-round")
        out = out.unionByName(cur.where("done"))
        idle = 0 if cur.agg(F.count_distinct("bin")).first()[0] < bins else idle + 1
    out = out.unionByName(cur.where("not done"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def certificate(placed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """sequences, bound: the sequences of a packing and the fewest that the dual-feasible functions allow for all its pieces."""
    ship(placed.sparkSession)
    # at most ``capacity`` rows
    sizes = placed.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()
    counts = np.zeros(capacity + 1, dtype=np.int64)
    for r in sizes:
        counts[r["length"]] = r["n"]
    used = placed.agg(F.count_distinct("sequence_id")).first()[0]
    return placed.sparkSession.createDataFrame([(used, bound_of(counts, capacity))], "sequences long, bound long")

