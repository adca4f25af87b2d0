"""Near-duplicate documents and vectors against brute force."""

import random

import numpy as np

from chanreach.llm import neardup, vectors
from chanreach.llm.common import table


def components(nodes, links):
    top = {n: n for n in nodes}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        top[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def brute_documents(texts):
    sets = {}
    for i, t in texts.items():
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    ids = sorted(sets)
    links = [(a, b) for k, a in enumerate(ids) for b in ids[:k] if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    return {i: len(s) for i, s in sets.items()}, components(ids, links)


def compare(docs, texts, **options):
    sizes, comp = brute_documents(texts)
    rows = neardup.link(docs, **options).collect()
    assert len(rows) == len(texts)
    for r in rows:
        i = r["doc_id"]
        assert (r["n_shingles"], r["component_id"], r["kept"]) == (sizes[i], comp[i], comp[i] == i), i


def edited(rng, words, rate):
    return " ".join(w if rng.random() > rate else f"n{rng.randrange(10**6)}" for w in words)


def test_chains_copies_and_edges(docs_of):
    rng = random.Random(4)
    base = [f"w{rng.randrange(5000)}" for _ in range(200)]
    texts = [" ".join(base)] * 6 + [edited(rng, base, r) for r in (0.01, 0.02, 0.03, 0.05, 0.08) for _ in range(12)]
    # a chain: each text shares most of the one before, the ends nothing
    texts += [" ".join(f"c{k}" for k in range(s, s + 120)) for s in range(0, 120, 12)]
    texts += [None, "", "  \t", "Two words", "two WORDS", "a b c d", "É b c d e f g", "é b c d e f g", "x " * 20_000]
    compare(docs_of(texts), dict(enumerate(texts)))


def test_shared_passage_links_nothing_by_itself(docs_of):
    rng = random.Random(5)
    passage = [f"p{k}" for k in range(60)]
    texts = [" ".join(passage + [f"t{rng.randrange(10**6)}" for _ in range(rng.randint(5, 40))]) for _ in range(120)]
    compare(docs_of(texts), dict(enumerate(texts)))


def test_given_documents(spark, sf):
    docs = table(spark, sf, "documents")
    compare(docs, {r["doc_id"]: r["text"] for r in docs.collect()})


def test_repeats_and_pipeline_form(spark, docs_of):
    docs = docs_of(["one two three four five six"] * 3 + ["other text of six words here", None])
    twice = docs.unionByName(docs)
    rows = neardup.link(twice).collect()
    assert len(rows) == 10 and {(r["doc_id"], r["component_id"]) for r in rows} == {(0, 0), (1, 0), (2, 0), (3, 3), (4, 4)}
    kept = neardup.kept_rows(twice)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == [0, 3, 4]
    assert neardup.link(docs.where("false")).count() == 0
    nameless = docs.selectExpr("cast(null as long) as doc_id", "text").unionByName(docs.select("doc_id", "text"))
    by = sorted((str(r["doc_id"]), str(r["component_id"])) for r in neardup.link(nameless).collect())
    assert by.count(("None", "0")) == 3 and by.count(("None", "3")) == 1 and by.count(("None", "None")) == 1


def test_least_matches():
    need = neardup.least_matches(0.75, 1e-6)
    assert list(need) == sorted(need) and 0 < need[-1] < 96
    a, b = neardup.shingles(" ".join(map(str, range(300)))), neardup.shingles(" ".join(map(str, range(20, 320))))
    j = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
    assert abs((neardup.signature(a) == neardup.signature(b)).mean() - j) < 0.15


# --- vectors ---


def brute_vectors(rows, threshold=0.95):
    units = {}
    for i, v in rows:
        x = np.array([np.nan if a is None else a for a in v], float) if v is not None else np.zeros(0)
        units[i] = x / np.linalg.norm(x) if len(x) and np.isfinite(x).all() and np.abs(x).max() > 0 else None
    ids = sorted(units)
    links = [(a, b) for k, a in enumerate(ids) for b in ids[:k] if units[a] is not None and units[b] is not None and len(units[a]) == len(units[b]) and units[a] @ units[b] >= threshold]
    n = dict.fromkeys(ids, 0)
    for a, b in links:
        n[a] += 1
        n[b] += 1
    return n, components(ids, links), len(links)


def vector_frame(spark, rows):
    return spark.createDataFrame([(i, v, 0, "x") for i, v in rows], "vec_id long, embedding array<double>, label int, unit string")


def test_vectors(spark):
    rng = np.random.default_rng(6)
    rows, i = [], 0
    for _ in range(60):
        c = rng.standard_normal(32)
        for _ in range(int(rng.integers(1, 12))):
            rows.append((i, (c + rng.standard_normal(32) * rng.uniform(0.02, 0.3)).tolist()))
            i += 1
    hot = rng.standard_normal(32)
    for _ in range(60):
        rows.append((i, hot.tolist()))
        rows.append((i + 1, (hot * 3 + rng.standard_normal(32) * 0.3).tolist()))
        i += 2
    odd = [None, [], [0.0] * 32, [float("nan")] * 32, [float("inf")] * 32, [None] * 32, [1e300] * 32, [1e-300] * 32, [1.0, 2.0], [2.0, 4.0], [1.0]]
    rows += [(i + k, v) for k, v in enumerate(odd)]
    n, comp, links = brute_vectors([(a, v) for a, v in rows if not (v and v[0] in (1e300, 1e-300))])
    big = [a for a, v in rows if v and v[0] in (1e300, 1e-300)]
    got = {r["vec_id"]: r for r in vectors.link(vector_frame(spark, rows), block=50).collect()}
    assert len(got) == len(rows)
    found = sum(got[a]["n_links"] for a in n)
    assert all(got[a]["n_links"] <= n[a] for a in n) and found >= 0.98 * 2 * links
    assert np.mean([got[a]["component_id"] == comp[a] for a in n]) > 0.98
    assert [got[a]["n_links"] for a in big] == [1, 1] and got[big[1]]["component_id"] == big[0]
    for k in range(6):
        r = got[i + k]
        assert r["n_links"] == 0 and r["component_id"] == i + k and r["kept"]


def test_vector_edges(spark):
    assert vectors.link(vector_frame(spark, [(1, [1.0, 0.0])]).where("false")).count() == 0
    one = vectors.link(vector_frame(spark, [(1, [1.0, 0.0])])).first()
    assert (one["n_links"], one["component_id"], one["kept"]) == (0, 1, True)
    two = {r["vec_id"]: r["n_links"] for r in vectors.link(vector_frame(spark, [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [1.0, 0.0])])).collect()}
    assert two == {1: 2, 2: 2}


def test_recall_on_given_vectors(spark):
    df = table(spark, "/root/testdata/sf0.01", "embeddings")
    rows = [(r["vec_id"], r["embedding"]) for r in df.collect()]
    rng = np.random.default_rng(7)
    extra = []
    for k, (i, v) in enumerate(rows[:150]):
        u = np.array(v) / np.linalg.norm(v)
        n = rng.standard_normal(len(u))
        n -= (n @ u) * u
        cos = rng.uniform(0.951, 0.99)
        extra.append((10_000 + k, (cos * u + np.sqrt(1 - cos * cos) * n / np.linalg.norm(n)).tolist()))
    rows += extra
    n, comp, links = brute_vectors(rows)
    got = {r["vec_id"]: r for r in vectors.link(vector_frame(spark, rows)).collect()}
    assert sum(r["n_links"] for r in got.values()) >= 0.95 * 2 * links and links >= 150


def common_direction(rng, n, size, mean_cosine):
    """Unit vectors of that mutual cosine, and partners at cosine 0.951 in random directions."""
    far = rng.standard_normal((n, size))
    far /= np.linalg.norm(far, axis=1, keepdims=True)
    x = np.sqrt(1 - mean_cosine) * far
    x[:, 0] += np.sqrt(mean_cosine)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    way = rng.standard_normal(x.shape)
    way -= (way * x).sum(1, keepdims=True) * x
    return x, 0.951 * x + np.sqrt(1 - 0.951**2) * way / np.linalg.norm(way, axis=1, keepdims=True)


def test_recall_with_a_common_direction(spark):
    x, y = common_direction(np.random.default_rng(8), 2000, 64, 0.8)
    rows = list(enumerate(x.tolist())) + [(10_000 + i, v) for i, v in enumerate(y[:1000].tolist())]
    units = np.array([v for _, v in rows])
    links = int((np.triu(units @ units.T, 1) >= 0.95).sum())
    got = vectors.link(vector_frame(spark, rows)).collect()
    assert links >= 1000 and sum(r["n_links"] for r in got) >= 0.98 * 2 * links


def test_plan_for_many_wide_vectors():
    x, y = common_direction(np.random.default_rng(9), 3000, 384, 0.8)
    codes = vectors.plan(x[:2000], 100_000, 0.95, 0.995)
    a, b = codes.encode(x[2000:]), codes.encode(y[2000:])
    met = np.any([codes.entry(a, t) == codes.entry(b, t) for t in range(codes.tables)], axis=0)
    near = np.bitwise_count(a[:, : codes.screened] ^ b[:, : codes.screened]).sum(1, dtype=np.int64) <= int(codes.radius * codes.bits * codes.screened)
    assert (met & near).mean() >= 0.98
