import hashlib

import corpus_pipeline
import pytest
from chanreach.llm import langid, mixing, neardup, packing, pii, queries
from chanreach.llm.common import stored, table


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language", "near_duplicates", "personal_data", "mixture", "packing"]
    cur = docs
    outs = []
    for _, f in corpus_pipeline.STAGES:
        cur = stored(f(spark, cur, sf), "test-stage")
        outs.append(cur)
    for out in outs[:-1]:
        assert out.columns == docs.columns
    first, second, third, fourth, fifth = outs
    ids = lambda df: sorted(r["doc_id"] for r in df.select("doc_id").collect())
    assert ids(first) == ids(docs.where("text is not null"))
    kept = {r["doc_id"] for r in neardup.link(first).where("kept").collect()}
    assert set(ids(second)) == kept and len(ids(second)) == len(kept)
    before = {r["doc_id"]: r["text"] for r in second.collect()}
    w = pii.learned()
    for r in third.collect():
        assert r["text"] == pii.redact_text(before[r["doc_id"]], pii.all_spans(before[r["doc_id"]], w)[1])
    copies = {r["doc_id"]: r["copies"] for r in mixing.mix(third).collect()}
    assert {i: ids(fourth).count(i) for i in set(ids(fourth))} == {i: c for i, c in copies.items() if c}
    pieces = packing.pieces(fourth)
    assert sorted(map(tuple, pieces.collect())) == sorted(tuple(r)[:5] for r in fifth.collect())
    digest = lambda df: hashlib.sha256(repr(sorted((r["doc_id"], r["piece"], r["length"]) for r in df.collect())).encode()).hexdigest()
    assert digest(corpus_pipeline.run(spark, sf)) == digest(fifth)


def test_empty(spark, sf):
    docs = table(spark, sf, "documents").where("false")
    for _, f in corpus_pipeline.STAGES:
        docs = stored(f(spark, docs, sf), "test-empty")
        assert docs.count() == 0


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_registered(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0


def test_rejects(docs_of):
    docs = docs_of(["the and of", None, "12 34"])
    assert [r["doc_id"] for r in langid.accepted(docs).collect()] == [0]
