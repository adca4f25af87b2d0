import zlib

import numpy as np
import pytest

from chanreach.llm import packing


def brute_pieces(texts, capacity):
    t = packing._tokenizer(packing.tokenizer_path())
    out = []
    for i, x in enumerate(texts):
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 0]
        for k in range(0, len(ids), capacity):
            part = ids[k : k + capacity]
            out.append((i, k // capacity, k, len(part), zlib.crc32(np.asarray(part, dtype="<u4").tobytes())))
    return sorted(out)


ODD = ["don't it's I'LL we'Re", "Straße ÀÉ µªº ²³¼½ \xad\xadab\xa0cd", "İstanbul ΑΣΣ ﬁ é 가", "a\x1cb c\x1fd 12345 $5.00!!", "<|endoftext|> hi", "́ x  y", "日本語 текст 🎉👍🏽 ǅ ß ẞ", "", None, "word " * 700, "a" * 5000]


def test_pieces_equal_the_tokenizer(docs_of):
    got = sorted(map(tuple, packing.pieces(docs_of(ODD), capacity=64).collect()))
    assert got == brute_pieces(ODD, 64)


def check(rows, capacity):
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


@pytest.mark.parametrize("pool", [10_000, 40])
def test_packing(docs_of, pool):
    texts = ["tok " * n for n in (list(range(1, 60)) * 4)] + ODD + ["same"] * 9
    found = packing.pieces(docs_of(texts), capacity=64)
    rows = packing.pack(found, capacity=64, pool_pieces=pool).collect()
    assert sorted((r["doc_id"], r["piece"]) for r in rows) == sorted((r["doc_id"], r["piece"]) for r in found.collect())
    bins = check(rows, 64)
    total = sum(r["length"] for r in rows)
    assert bins <= total / 64 * (1.02 if pool > 1000 else 1.15) + 2


def test_bound_never_exceeds_an_optimum():
    rng = np.random.default_rng(1)
    for _ in range(200):
        x = rng.integers(1, 33, rng.integers(1, 30))
        bound = packing.lower_bound(x, 32)
        bins, offsets, used = packing.best_fit_decreasing(x, 32)
        assert -(-x.sum() // 32) <= bound <= used
    # three of just over half need a bin each whatever their sum says
    assert packing.lower_bound(np.array([17, 17, 17]), 32) == 3
    assert packing.lower_bound(np.array([11, 11, 11, 11, 11, 11, 11]), 32) == 4


def test_empty(docs_of):
    assert packing.pack(packing.pieces(docs_of(["x"]).where("false"))).count() == 0
