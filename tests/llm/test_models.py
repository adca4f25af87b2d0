"""Models trained here: language, quality, suffix tree."""

import math
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from chanreach.llm import langid, quality, suffixtree
from chanreach.llm.common import table


def fold(doc_id, n):
    return zlib.crc32(str(doc_id).encode()) % n


# --- language ---


def test_gradients():
    """Backpropagation through time against finite differences."""
    rng = np.random.default_rng(0)
    d = langid.Direction((rng.standard_normal((256, 9)) * 0.5).astype(np.float32), (rng.standard_normal((3, 9)) * 0.5).astype(np.float32))
    x = rng.integers(0, 5, (4, 6)).astype(np.uint8)
    target = rng.standard_normal((6, 4, 3))
    loss = lambda: float((d.forward(x)[0] * target).sum())
    _, saved = d.forward(x, True)
    d_table, d_state = d.backward(x, saved, target.astype(np.float32))
    for param, grad in ((d.state, d_state), (d.table, d_table)):
        for i, j in [(0, 0), (1, 4), (2, 8)]:
            old = param[i, j]
            param[i, j] = old + 1e-2
            up = loss()
            param[i, j] = old - 1e-2
            down = loss()
            param[i, j] = old
            assert abs((up - down) / 2e-2 - grad[i, j]) < 2e-2 * max(1, abs(grad[i, j]))


def test_language_held_out(spark, sf):
    docs = table(spark, sf, "documents")
    rows = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r["held_out"]]
    assert all(r["held_out"] == (fold(r["doc_id"], 5) == 0) for r in rows)
    assert sum(r["lang"] == r["lang_pred"] for r in held) >= 0.97 * len(held)
    assert all(0 <= r["score"] <= 1 for r in rows)


def test_language_edges(spark, docs_of, sf):
    texts = [None, "", "123 !!! 456", "the and of the", "x" * 100_000, "the and of the"]
    docs = docs_of(texts, lang=["en", "de", "fr", "en", None, "en"])
    rows = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    assert len(rows) == 6 and all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (0, 1, 2))
    assert rows[3]["lang_pred"] == rows[5]["lang_pred"]
    unlabelled = docs.withColumn("lang", F.lit(None).cast("string"))
    assert {r["lang_pred"] for r in langid.identify(unlabelled).collect()} == {"und"}
    assert langid.identify(docs.where("false")).count() == 0
    real = table(spark, sf, "documents")
    kept = langid.accepted(real)
    assert kept.columns == real.columns and kept.count() == real.where("text is not null").count()
    model = langid.train([("the and of " * 50, "en"), ("der die das " * 50, "de")], epochs=8)
    p = model.positions(np.frombuffer(b"the", np.uint8)[None, :])
    assert p.shape == (1, 3, 2) and np.allclose(p.sum(-1), 1, atol=1e-5)


# --- quality ---


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    rows = quality.classify(docs, labels).join(labels, "doc_id").collect()
    held = [r for r in rows if r["held_out"]]
    good, bad = [r["score"] for r in held if r["quality"] == 1], [r["score"] for r in held if r["quality"] == 0]
    assert np.mean([g > b for g in good for b in bad]) > 0.97
    assert np.mean([r["predicted"] == r["quality"] for r in held]) > 0.93
    assert all(r["predicted"] == (r["score"] >= 0.7) for r in rows)


def test_quality_edges(spark, docs_of):
    texts = [None, "", "good words here", "bad*** bad*** bad***", "good words here"] * 8
    docs = docs_of(texts)
    labels = spark.createDataFrame([(i, 1 if i % 5 != 3 else 0, 0) for i in range(40)] + [(None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    rows = {r["doc_id"]: r for r in quality.classify(docs, labels).collect()}
    assert len(rows) == 40 and rows[2]["score"] == rows[4]["score"] > rows[3]["score"] and rows[0]["score"] == rows[1]["score"]
    none = quality.classify(docs, labels.where("false")).collect()
    assert {r["score"] for r in none} == {0.5}
    assert quality.classify(docs.where("false"), labels).count() == 0


def test_dual_solution_separates():
    rows = [np.array([1, 2]), np.array([1, 3]), np.array([4, 5]), np.array([4, 6])] * 5
    y = np.array([1, 1, -1, -1] * 5, dtype=float)
    w, b = quality.dual_coordinate_descent(rows, [np.ones(2)] * 20, y, np.ones(20), 20, 1)
    assert all(y[i] * (w[r].sum() + b) > 0.9 for i, r in enumerate(rows))


# --- suffix tree ---


def brute_base(texts):
    toks = {i: [x.lower() for x in (t or "").encode().split()] + [None] for i, t in texts.items()}
    c = Counter(x for i, t in toks.items() if fold(i, 10) for x in t)
    n, v = sum(c.values()), len(c)
    return {i: (len(t), sum(c[x] > 0 for x in t), n, sum(np.log10((c[x] + 0.1) / (n + 0.1 * (v + 1))) for x in t)) for i, t in toks.items()}


def test_base_scores(docs_of):
    texts = ["The cat", None, "", "the\x1ccat \xa0 É é", "the cat sat on the mat " * 300] + ["dup dup"] * 5
    docs = docs_of(texts)
    want = brute_base(dict(enumerate(texts)))
    rows = suffixtree.score(docs, docs_per_block=3).collect()
    assert len(rows) == len(texts)
    for r in rows:
        a = want[r["doc_id"]]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == a[:3] and abs(r["base_score"] - a[3]) < 1e-6
        assert r["score"] < 0 and r["held_out"] == (fold(r["doc_id"], 10) == 0)
    assert suffixtree.score(docs.where("false")).count() == 0
    held_only = docs.where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(10)) == 0)
    assert all(r["n_known"] == 0 for r in suffixtree.score(held_only).collect())


def test_model_beats_base_and_sums_to_one(spark, sf):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    base = suffixtree.blocks(docs, 256, 10, 0)
    tree = suffixtree.grow(base, suffixtree.key_totals(base), depth=2, min_share=1e-4, min_joint=2e-6, smoothing=16.0)
    assert abs(tree.root.sum() - 1) < 1e-9 and len(tree.levels) == 2 and all(level.kept.any() for level in tree.levels)
    # every state's distribution over symbols sums to one
    symbols = np.arange(1, tree.width)
    for a, b in ((0, 0), (1, 140), (135, 150), (140, 131)):
        seq = np.concatenate([[a, b, s] for s in symbols])
        p = suffixtree.probabilities(seq, np.arange(len(symbols)) * 3 + 2, tree)
        assert abs(p.sum() - 1) < 1e-6
    rows = [r for r in suffixtree.score(docs).collect() if r["held_out"]]
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


@pytest.mark.parametrize("blocks", [2, 100])
def test_blocks_change_nothing(docs_of, blocks):
    docs = docs_of([f"a b c {i} d e" for i in range(30)])
    rows = sorted((r["doc_id"], round(r["score"], 9)) for r in suffixtree.score(docs, docs_per_block=blocks).collect())
    assert rows == sorted((r["doc_id"], round(r["score"], 9)) for r in suffixtree.score(docs).collect())


def brute_scores(texts, tree, symbols, discount=0.75):
    """Scores by dictionaries: totals, listed pairs, the collision test and the discount, over the tree's own probabilities."""
    toks = {i: [w.lower() for w in (t or "").encode().split()] for i, t in texts.items()}
    learn = [t for i, t in toks.items() if fold(i, 10)]
    total = Counter(w for t in learn for w in t)
    pair = Counter(p for t in learn for p in zip(t, [*t[1:], None]))
    listed = {}
    for (a, b), n in pair.items():
        if n >= 2:
            listed.setdefault(a, {})[b] = n
    n_all = sum(total.values()) + len(learn)
    chance = (sum(c * c for c in total.values()) + len(learn) ** 2) / n_all**2

    def kept(a):
        ways = total[a] * (total[a] - 1) * chance
        return sum(n * (n - 1) for n in listed.get(a, {}).values()) > ways + 4 * (2 * ways + 1e-9) ** 0.5

    def below(words, b):
        """P(b | words) by symbols."""
        seq, at = suffixtree.sequence([words], symbols, max(1, len(tree.levels)))
        seq = seq.copy()
        symbol = suffixtree.END if b is None else symbols[b]
        seq[at[-1]] = symbol
        p = suffixtree.probabilities(seq, at[-1:], tree)[0]
        if 2 <= symbol < 2 + suffixtree.CLASSES:
            p *= (total[b] + suffixtree.BASE_PSEUDO) / tree.class_mass[symbol - 2]
        return p

    def prob(words, b):
        q, a = below(words, b), words[-1] if words else None
        if a is None or not total[a] or not kept(a):
            return q
        mine = listed[a]
        share = (total[a] - sum(mine.values()) + discount * len(mine)) / total[a]
        return share * q + (mine[b] - discount if b in mine else 0.0) / total[a]

    scores = {i: sum(np.log10(prob(t[:k], b)) for k, b in enumerate([*t, None])) for i, t in toks.items()}
    return scores, prob, total, kept


def test_scores_equal_brute_force(docs_of):
    rng = np.random.default_rng(4)
    words = [f"w{k}" for k in range(25)]
    texts = [" ".join(rng.choice(words, int(rng.integers(0, 30)))) for _ in range(60)] + ["alpha beta gamma delta epsilon"] * 3 + [None, "", "unseen zzz alpha beta"]
    docs = docs_of(texts)
    base = suffixtree.blocks(docs, 7, 10, 0)
    tree = suffixtree.grow(base, suffixtree.key_totals(base), depth=2, min_share=0.02, min_joint=0.002, smoothing=16.0)
    symbols = suffixtree.symbols_of(tree.words)
    want, prob, total, kept = brute_scores(dict(enumerate(texts)), tree, symbols)
    assert any(kept(w) for w in total) and not all(kept(w) for w in total)
    got = {r["doc_id"]: r for r in suffixtree.score(docs, docs_per_block=7, min_share=0.02, min_joint=0.002).collect()}
    assert all(abs(got[i]["score"] - s) < 1e-6 for i, s in want.items())
    # all words, the end, and what is left for words never seen
    for before in ([b"alpha"], [b"w1", b"w2"], [b"gamma", b"delta"]):
        seen = sum(prob(before, w) for w in [*total, None])
        assert 0.9 < seen <= 1 + 1e-9
    assert abs(got[60]["listed_share"] - 4 / 6) < 1e-9 or got[60]["listed_share"] > 4 / 6


def test_packed_keys():
    rng = np.random.default_rng(5)
    for n in (1, 2, 1000):
        keys = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64) * np.uint64(2))
        assert (suffixtree.unpacked(suffixtree.packed(keys)) == keys).all() and (suffixtree.unmixed(suffixtree.mixed(keys)) == keys).all()
    for x in ([], [0], [255, 3], [70_000, 1], [1 << 40]):
        assert suffixtree.large(suffixtree.small(np.array(x, dtype=np.int64))).tolist() == x


def test_lists_grow_with_the_corpus(spark):
    """Twice the documents have more contexts and more listed words, and a document that occurs twice stands out."""
    docs = table(spark, "/root/testdata/sf0.01", "documents").where("text is not null")
    known = {}
    for part in (500, 1000):
        t = suffixtree.key_totals(suffixtree.blocks(docs.where(F.col("doc_id") < part), 256, 10, 0))
        known[part] = t.where(F.col("kind") == suffixtree.CONTEXTS).agg(F.count_distinct("word"), F.sum("listed")).first()
    assert known[1000][0] > 1.3 * known[500][0] and known[1000][1] > 1.3 * known[500][1]
    twice = docs.unionByName(docs.where("doc_id % 20 = 7").withColumn("doc_id", F.col("doc_id") + 100_000))
    share = lambda df: {r["doc_id"]: r["listed_share"] for r in suffixtree.score(df).where("n_tokens > 20").collect()}
    alone, doubled = share(docs), share(twice)
    gain = {i: doubled[i] - alone[i] for i in alone}
    assert np.mean([g for i, g in gain.items() if i % 20 == 7]) > 0.2 > 10 * abs(np.mean([g for i, g in gain.items() if i % 20 != 7]))


def test_very_long_texts_and_blocks_by_bytes(docs_of):
    docs = docs_of(["a b " * 200_000, "a b", None] * 2)
    base = suffixtree.blocks(docs, 100, 10, 0, block_bytes=1000)
    assert base.agg(F.sum("docs")).first()[0] == 6 and base.count() >= 3
    assert suffixtree.score(docs).count() == 6


def test_words_that_share_context_bits(docs_of):
    """A rare word whose bits are those of a frequent one's context: what was counted together is divided by the common total."""
    seen = {}
    for i in range(4_000_000):
        word = b"w%d" % i
        bits = suffixtree.word_hash(word) >> 64 - suffixtree._CONTEXT_BITS
        if bits in seen:
            break
        seen[bits] = word
    often, rare = seen[bits].decode(), word.decode()
    docs = docs_of([f"{often} a " * 40, f"{often} b " * 30, f"{rare} a c {rare} a c"] * 4 + ["d e f"] * 8 + [f"{rare} once", f"{rare} twice {rare} never"])
    rows = suffixtree.score(docs, docs_per_block=5).collect()
    assert all(math.isfinite(r["score"]) for r in rows)
    # what may follow the shared context sums to one, so its texts stay below
    assert all(r["score"] < 0 for r in rows) and any(r["listed_share"] > 0 for r in rows)
