import hashlib
import zlib

from chanreach.llm import media
from chanreach.llm.common import stored

PAGE = """<html><head><style>p{}</style><script>var t="</p>";</script></head><body><h1>Title &amp; more</h1><p>First <b>part</b></p>
<figure><img data-digest="sha256:{a}"><figcaption>Caption <i>one</i></figcaption></figure><p>Second</p><img src="{b}" alt="alone"><video src="bad"></video> tail</body></html>"""


def test_interleaving():
    a, b = "a" * 64, "b" * 64
    got = media.interleave(PAGE.replace("{a}", a).replace("{b}", b))
    assert [(x["kind"], x["text"] or x["digest"], x["caption"]) for x in got] == [
        ("text", "Title & more", None), ("text", "First part", None), ("media", a, "Caption one"), ("text", "Second", None), ("media", b, "alone"), ("media", None, None), ("text", "tail", None),
    ]
    assert [x["position"] for x in got] == list(range(7)) and media.interleave(None) == [] == media.interleave("")


def test_resolution(spark):
    items = spark.createDataFrame([(1, "one"), (2, "two"), (3, "one")], "doc_id long, text string")
    stored_media, _ = media.store(items)
    feats = stored(media.media_features(stored_media))
    assert feats.count() == 2
    digests = {r["payload_sha256"]: r["digest"] for r in feats.collect()}
    d = digests[hashlib.sha256(media.payload_of("one")).hexdigest()]
    pages = spark.createDataFrame([(7, PAGE.replace("{a}", d).replace("{b}", "c" * 64), "x"), (8, None, "x")], "page_id long, html string, digest string")
    rows = {r["position"]: r for r in media.resolve(media.sequences(pages, "page_id"), feats).collect()}
    assert sorted(rows) == [2, 4, 5] and rows[2]["caption"] == "Caption one" and rows[2]["payload_bytes"] == 64
    assert rows[4]["feature"] is None and rows[4]["caption"] == "alone" and rows[5]["digest"] is None


def test_query_rows(docs_of):
    texts = ["abc", None, "", "é" * 32, "x" * 64, "y" * 65, "long " * 30_000, "abc"]
    docs = docs_of(texts)
    rows = {r["doc_id"]: r for r in media.text_media(docs).collect()}
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        data = (t or "").encode()
        size = max(1, -(-len(data) // 64)) * 64
        payload = data.ljust(size, b"\0")
        r = rows[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"]) == (len(data), size, hashlib.sha256(payload).hexdigest())
        assert r["tail_crc32"] == zlib.crc32(payload[-64:])
        form = media.to_media(payload)
        assert (r["media_bytes"], r["media_sha256"]) == (len(form), hashlib.sha256(form).hexdigest())
        assert media.from_media(form).tobytes() == payload
    assert {k: v for k, v in rows[0].asDict().items() if k not in ("doc_id", "caption")} == {k: v for k, v in rows[7].asDict().items() if k not in ("doc_id", "caption")}
    assert media.text_media(docs.where("false")).count() == 0
