import numpy as np

from chanreach.llm import mixing


def test_targets():
    assert mixing.targets([100, 100, 100], [3, 1, 2], 1.5, 2.0) == [200.0, 250 / 3, 500 / 3]
    assert mixing.targets([10, 1000], [3, 1], 1.5, 2.0) == [20.0, 1495.0]
    assert mixing.targets([], [], 1.5, 2.0) == [] and mixing.targets([0, 0], [3, 1], 1.5, 2.0) == [0.0, 0.0]


def test_tree_keeps_quotas():
    quota = [500, 0, 37, 1200]
    for shards in (1, 2, 7, 16):
        t = mixing.split_tree(quota, shards, 5)
        assert t.sum(1).tolist() == quota and (t >= 0).all()
        assert abs(t.sum(0) - sum(quota) / shards).max() <= 2
        assert (t == mixing.split_tree(quota, shards, 5)).all()
    assert mixing._wide(np.random.default_rng(1), np.array([10**9, 3 * 10**9]), 10**9).sum() == 10**9


def rows_of(df):
    return sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["size"], r["copies"], r["taken"]) for r in df.collect())


def test_mix(docs_of, spark):
    rng = np.random.default_rng(2)
    texts = ["w " * int(n) for n in rng.integers(1, 60, 400)] + [None, "", " \t\n", "a\x1cb\xa0c d"]
    source = [f"s{i % 5}" for i in range(400)] + [None, None, "s1", "s1"]
    docs = docs_of(texts, source=source)
    got = mixing.mix(docs, shard_words=2000)
    rows = got.collect()
    assert len(rows) == 404
    sizes = {r["doc_id"]: r["size"] for r in rows}
    assert sizes[400] == sizes[401] == sizes[402] == 0 and sizes[403] == 2
    by = {}
    for r in rows:
        assert r["taken"] == r["size"] * r["copies"] <= 2 * r["size"] and len(r["shards"]) == r["copies"]
        by.setdefault(r["source"], []).append(r)
    for own in by.values():
        assert own[0]["source_size"] == sum(r["size"] for r in own)
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(3, 0.01 * own[0]["target"])
    assert rows_of(got) == rows_of(mixing.mix(docs.repartition(7), shard_words=2000))
    mixed = mixing.mixed_rows(docs, shard_words=2000)
    assert mixed.columns == docs.columns
    copies = {}
    for r in mixed.select("doc_id").collect():
        copies[r["doc_id"]] = copies.get(r["doc_id"], 0) + 1
    assert copies == {r["doc_id"]: r["copies"] for r in rows if r["copies"]}


def test_repeated_rows_and_empty(docs_of):
    docs = docs_of(["a b c", "d e"])
    twice = docs.unionByName(docs)
    assert len(mixing.mix(twice).collect()) == 4
    assert mixing.mix(docs.where("false")).count() == 0
