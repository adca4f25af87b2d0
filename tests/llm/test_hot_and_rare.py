"""Hot groups, rare shapes of tables, and cases that no bound may drop."""

import hashlib
import math
import random
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from chanreach.llm import langid, media, mixing, neardup, packing, pii, quality, vectors
from chanreach.llm.common import Places, Remembered, dealt, table


def test_hot_groups_are_dealt(spark):
    rows = spark.range(3000).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id")).alias("key"), "id")
    rows = rows.unionByName(spark.createDataFrame([(None, -1), (None, -2)], "key long, id long"))
    out = dealt(rows, ["key"], ["id"], 100).collect()
    assert sorted(r["id"] for r in out) == [-2, -1, *range(3000)]
    hot = [r for r in out if r["key"] == 7]
    sizes = Counter(r["slot"] for r in hot)
    assert {r["parts"] for r in hot} == {11} and len(sizes) == 11 and max(sizes.values()) < 200
    assert all(r["parts"] == 1 and r["slot"] == 0 for r in out if r["key"] != 7)


def test_memories_are_bounded():
    made = []
    known = Remembered(lambda k: made.append(k) or len(k), most=3, longest=5)
    assert [known[k] for k in ("a", "bb", "a", "x" * 9, "x" * 9)] == [1, 2, 1, 9, 9] and made == ["a", "bb", "x" * 9, "x" * 9]
    assert [known[k] for k in ("ccc", "dddd")] == [3, 4] and len(known) == 1
    places = Places()
    assert [places[b"a" * 1000], places[b"b"]] == [0, 1] and places.held > 1000
    places.clear()
    assert places.held == 0 and places[b"b"] == 0


def test_kept_rows_take_any_further_column(spark):
    rows = [(1, "a b c d e f", {"k": 1}, 5, 0), (1, "a b c d e f", {"k": 2}, 6, 1), (2, "a b c d e f", None, 7, 2), (None, None, {"z": 1}, 8, 3), (3, "", None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, near map<string,int>, near_turn int, `turn` int")
    kept = neardup.kept_rows(docs)
    assert kept.columns == docs.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "3", "None"]


def test_across_blocks_of_one_bucket(docs_of):
    """One bucket of many documents that are near to some of its members only."""
    rng = random.Random(3)
    head = [f"h{k}" for k in range(400)]
    texts = []
    for g in range(30):
        own = [f"g{g}x{k}" for k in range(110)]
        texts += [" ".join(head + own + [f"r{rng.randrange(10**6)}" for _ in range(4)]) for _ in range(6)]
    sets = [set(zip(*[t.split()[k:] for k in range(5)])) for t in texts]
    links = [(a, b) for a in range(len(sets)) for b in range(a) if 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    top = list(range(len(sets)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        top[max(a, b)] = min(a, b)
    docs = docs_of(texts)
    spark = docs.sparkSession
    sigs = neardup.prints(docs).select("doc_id", "sig")
    buckets = docs.select(F.lit(0).alias("band"), F.lit(0).cast("long").alias("key"), "doc_id", F.col("doc_id").alias("component"))
    edges = neardup._across(buckets, sigs, docs.select("doc_id", "text"), 0.75, 1e-6, 75, block=32)
    for r in edges.collect():
        assert find(r["a"]) == find(r["b"])
    got = {r["node"]: r["component"] for r in neardup.absorbed(spark.createDataFrame([], "node long, component long"), edges, "test").collect()}
    assert {k: got.get(k, k) for k in range(len(texts))} == {k: find(k) for k in range(len(texts))}


def test_vectors_of_many_lengths(spark):
    rng = np.random.default_rng(1)
    rows, i = [], 0
    for size in range(2, 82):
        for _ in range(2):
            x = rng.standard_normal(size)
            rows += [(i, x.tolist()), (i + 1, (2 * x).tolist()), (i + 2, (x + 0.01 * np.abs(x).mean()).tolist())]
            i += 3
    units = {k: np.array(v) / np.linalg.norm(v) for k, v in rows}
    want = {k: sum(len(u) == len(x) and u @ x >= 0.95 for j, x in units.items() if j != k) for k, u in units.items()}
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r["n_links"] for r in vectors.link(df, planned=2, block=4).collect()}
    assert got == want


def test_a_hot_digest_resolves_everywhere(docs_of):
    texts = ["same text"] * 1500 + [f"text {i}" for i in range(50)]
    rows = media.text_media(docs_of(texts)).collect()
    assert len(rows) == 1550 and len({r["media_sha256"] for r in rows}) == 51 and len({r["feature"] for r in rows if r["doc_id"] < 1500}) == 1


def test_given_pages_interleave(spark, sf):
    pages = table(spark, sf, "pages")
    rows = media.sequences(pages, "page_id").collect()
    assert len(rows) == pages.count()
    for r in rows:
        assert [s["position"] for s in r["segments"]] == list(range(len(r["segments"])))
    assert any(s["kind"] == "text" for r in rows for s in r["segments"])
    digest = hashlib.sha256(media.to_media(media.payload_of("shown"))).hexdigest()
    shown = pages.withColumn("html", F.concat(F.coalesce("html", F.lit("")), F.lit(f'<p>before</p><img src="sha256:{digest}" alt="cap"><p>after</p>')))
    stored_media, _ = media.store(spark.createDataFrame([(1, "shown")], "doc_id long, text string"))
    found = media.resolve(media.sequences(shown, "page_id"), media.media_features(stored_media)).collect()
    assert len([r for r in found if r["payload_bytes"] == 64 and r["caption"] == "cap"]) == len(rows)
    assert all(r["position"] > 0 for r in found if r["caption"] == "cap")


def test_wide_draws_have_the_distribution():
    rng = np.random.default_rng(1)
    have, n_left = np.array([40, 60, 0, 100]), 50
    draws = np.array([mixing._wide(rng, have, n_left) for _ in range(4000)])
    assert (draws.sum(1) == n_left).all() and (draws >= 0).all() and (draws <= have).all()
    share, total = have / 200, 200
    spread = n_left * share * (1 - share) * (total - n_left) / (total - 1)
    assert np.abs(draws.mean(0) - n_left * share).max() < 4 * math.sqrt(spread.max() / 4000)
    assert np.allclose(draws.var(0)[[0, 1, 3]], spread[[0, 1, 3]], rtol=0.12)
    big = mixing._wide(rng, np.array([10**11, 3 * 10**11]), 10**11)
    assert big.sum() == 10**11 and abs(big[0] - 25 * 10**9) < 10**6


def test_mixing_very_long_texts_and_many_blocks(docs_of):
    texts = ["w " * 40_000] + ["w " * n for n in range(1, 300)]
    docs = docs_of(texts, source=["a"] * 100 + ["b"] * 200)
    rows = mixing.mix(docs, docs_per_block=1, blocks_per_source=4).collect()
    assert len(rows) == 300 and all(r["taken"] <= 2 * r["size"] for r in rows)
    for s in "ab":
        own = [r for r in rows if r["source"] == s]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own)


def test_every_language_is_learned(docs_of, spark):
    docs = docs_of([f"word{i} text{i} of{i}" for i in range(400)], lang=[f"l{i % 250}" for i in range(400)])
    got = langid.train_texts(docs, F.lit(True), windows=100)
    assert {lang for _, lang in got} == {f"l{i}" for i in range(250)}
    again = docs.unionByName(docs).unionByName(docs)
    assert got == langid.train_texts(again, F.lit(True), windows=100)


def test_quality_of_repeated_ids(docs_of, spark):
    docs = docs_of(["b words", "a words"]).withColumn("doc_id", F.lit(1).cast("long"))
    labels = spark.createDataFrame([(1, 1), (1, 0), (1, 1)], "doc_id long, quality int")
    ids, y = quality.train_rows(docs.unionByName(docs), labels, F.lit(True), 10)
    assert y.tolist() == [1] and (ids[0] == quality.features("a words")).all()
    long = docs_of(["good " * 200_000, "bad"])
    assert quality.classify(long, spark.createDataFrame([], "doc_id long, quality int")).count() == 2


def test_packing_exchanges_down_to_the_bound(docs_of):
    rng = random.Random(2)
    texts = ["tok " * rng.randint(1, 2600) for _ in range(700)]
    found = packing.pieces(docs_of(texts))
    one = packing.certificate(packing.pack(found)).first()
    many = packing.certificate(packing.pack(found, pool_pieces=60)).first()
    assert one["bound"] == many["bound"] <= one["sequences"] and one["sequences"] - one["bound"] <= 2
    # twelve pools, each of whose bounds is rounded up
    assert many["sequences"] - many["bound"] < 9


def test_sentences_of_no_generator():
    w = pii.learned()
    kinds = lambda t: [(k, t[s:e]) for k, s, e in pii.all_spans(t, w)[1]]
    assert kinds("Please pay into GB82 WEST 1234 5698 7654 32 by Friday.") == [("iban", "GB82 WEST 1234 5698 7654 32")]
    assert kinds("account DE89 3704 0044 0532 0130 00, thanks") == [("iban", "DE89 3704 0044 0532 0130 00")]
    assert kinds("Her social security number is 219-09-9999, keep it safe") == [("ssn", "219-09-9999")]
    assert kinds("You can call me at 415-555-0132 after six") == [("local_phone", "415-555-0132")]
    assert kinds("Write to jane.doe@mail.example.org or +44 20 7946 0958") == [("email", "jane.doe@mail.example.org"), ("phone", "+44 20 7946 0958")]
    for plain in ("In 1998 the team won 3-2 and 14 of 20 games", "Chapter 12, pages 345-367, ISBN 978", "Room 4B opens at 09:30 on 2024-05-06", "we saw 12 of THEM 3456 times in 2019 then 1234 more"):
        assert kinds(plain) == [], plain


def test_learned_spans_never_touch_base_spans():
    w, rng = pii.learned(), random.Random(9)
    parts = ["a@b.co", "10.0.0.1", "4111 1111 1111 1111", "+1 279 555 0216", "415-555-0132", "219-09-9999", "x", " ", ", ", "1", "-"]
    for _ in range(1500):
        base, spans = pii.all_spans("".join(rng.choice(parts) for _ in range(12)), w)
        learned = [x for x in spans if x[0] in pii.LEARNED]
        assert not any(a < e and s < b for _, s, e in learned for _, a, b in base) and set(base) <= set(spans)
