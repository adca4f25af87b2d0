import base64
import hashlib
import io
import random

import pytest
import zstandard

from chanreach.llm import warc
from chanreach.llm.common import scratch


def pages(spark, htmls, ids=None):
    rows = [(ids[i] if ids else i, f"http://x/{i}", h, "extra") for i, h in enumerate(htmls)]
    return spark.createDataFrame(rows, "page_id long, url string, html string, digest string")


HTMLS = [f"<p>page {i % 37} " + "text " * (i % 50) + "</p>" for i in range(200)] + [None, "", "é" * 10, "x" * 200_000]


def test_round_trip(spark):
    rows = {r["page_id"]: r for r in warc.round_trip(pages(spark, HTMLS)).collect()}
    assert len(rows) == len(HTMLS)
    last = {}
    for i, h in enumerate(HTMLS):
        last[h or ""] = i
    for i, h in enumerate(HTMLS):
        data = (h or "").encode()
        r = rows[i]
        assert r["payload_bytes"] == len(data) and r["payload_digest"] == base64.b32encode(hashlib.sha1(data).digest()).decode()
        want = ("response", None) if last[h or ""] == i else ("revisit", last[h or ""])
        assert (r["record_type"], r["refers_to"]) == want


def test_archives(spark):
    folder = scratch(spark, "warc-test")
    manifest = warc.write(pages(spark, HTMLS).coalesce(1), folder, archive_bytes=5_000, sample_bytes=10_000)
    rows = manifest.collect()
    assert len(rows) > 1 and sum(r["records"] for r in rows) == len(HTMLS) and any(r["dictionary_bytes"] for r in rows)
    back = {r["page_id"]: r for r in warc.read(manifest).collect()}
    assert all(bytes(r["payload"]) == (HTMLS[i] or "").encode() for i, r in back.items() if r["record_type"] == "response")
    # a common reader skips the dictionary frame; each later frame stands alone
    fs, name = warc._opened(rows[0]["archive"])
    data = fs.open_input_stream(name).read()
    size = int.from_bytes(data[4:8], "little")
    assert int.from_bytes(data[:4], "little") == warc.DICTIONARY_MAGIC
    d = zstandard.ZstdCompressionDict(data[8 : 8 + size]) if size else None
    text = zstandard.ZstdDecompressor(dict_data=d).stream_reader(io.BytesIO(data[8 + size :]), read_across_frames=True).read()
    assert text.count(b"WARC/1.1") == rows[0]["records"]


def test_edges(spark):
    assert warc.round_trip(pages(spark, ["x"]).where("false")).count() == 0
    rows = warc.round_trip(pages(spark, ["a", "a", "b"], ids=[None, 5, None])).collect()
    kinds = sorted((str(r["page_id"]), r["record_type"], r["refers_to"]) for r in rows)
    assert kinds == [("5", "response", None), ("None", "response", None), ("None", "revisit", 5)]
    twice = pages(spark, ["a", "a"], ids=[7, 7])
    assert {r["record_type"] for r in warc.round_trip(twice).collect()} == {"response"}
    small = {r["page_id"]: r["record_type"] for r in warc.round_trip(pages(spark, ["a", "a", "bbbb", "bbbb"]), min_bytes=3).collect()}
    assert small == {0: "response", 1: "response", 2: "revisit", 3: "response"}
    with pytest.raises(ValueError):
        list(warc.parse_archive(b"\x00" * 16))


def test_large_records_train_a_dictionary():
    rng = random.Random(3)
    words = ["".join(rng.choices("abcdefgh", k=6)) for _ in range(2000)]
    writer = warc.ArchiveWriter(64 * 1024, 4 << 20, 6)
    for _ in range(40):
        writer.add(" ".join(rng.choices(words, k=50_000)).encode())
    writer.close()
    assert writer.records == 40 and writer.dictionary_bytes > 0
