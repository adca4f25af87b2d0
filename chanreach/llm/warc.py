"""WARC archives compressed record by record with a Zstandard dictionary trained on the records themselves.

An archive is one skippable frame that embeds the dictionary, then one independent frame per record, so any record can
be read from its offset alone. Payload digests are bare upper-case base32 SHA-1. Among records of equal payload the one
with the largest page_id is the response; the others are revisits that carry no payload.

Archives are written below a shared folder through the file system that its URI names; each attempt of a task uses names
of its own and only archives in the returned manifest count, so lost executors leave at most unused files.

Defined cases: a null html is the empty payload; a null page_id is kept and revisits a numbered equal (where
none is numbered, such rows are responses); rows that repeat page_id and payload are both responses; an empty table gives no
archives; very long payloads are written whole in frames of their own; further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator

import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch, stored

#: The magic number of the frame that holds a dictionary, and that of Zstandard frames.
DICTIONARY_MAGIC = 0x184D2A5D
_MANIFEST = "archive string, records long, bytes long, dictionary_bytes long"
RECORD = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, payload binary"


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _opened(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri else (fs.LocalFileSystem(), uri)


def with_references(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """page_id, url, html, refers_to (null for responses). The payload joins on its digest, so hot groups split."""
    html = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    url = F.col("url") if "url" in pages.columns else F.lit(None).cast("string")
    rows = pages.select("page_id", url.alias("url"), html.alias("html")).withColumn("digest", F.unhex(F.sha1("html")))
    first = rows.where(F.length("html") >= min_bytes).groupBy("digest").agg(F.max("page_id").alias("response"), F.count(F.lit(1)).alias("n"))
    # only payloads that occur again need a join at all
    first = first.where("n > 1").select("digest", "response")
    joined = rows.join(first, "digest", "left")
    refers = F.when(F.col("response") != F.coalesce("page_id", F.col("response") - 1), F.col("response"))
    return joined.select("page_id", "url", "html", refers.alias("refers_to"))


def _record(page_id, url: str | None, html: bytes, refers_to) -> bytes:
    kind = "response" if refers_to is None else "revisit"
    body = html if refers_to is None else b""
    target = (url or f"urn:page:{page_id}").replace("\r", "%0D").replace("\n", "%0A")
    head = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Target-URI: {target}",
        "WARC-Date: 2020-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha1:{payload_digest(html)}",
        f"WARC-Payload-Length: {len(html)}",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head += ["Content-Type: text/html", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


#: A dictionary is not trained on fewer records.
MIN_SAMPLES = 16


def trained_dictionary(records: list[bytes], size: int) -> bytes:
    """A dictionary from these records, or none where there is too little to learn from."""
    if len(records) < MIN_SAMPLES or sum(map(len, records)) < 8 * 1024:
        return b""
    try:
        return zstandard.train_dictionary(min(size, sum(map(len, records)) // 8), records).as_bytes()
    except zstandard.ZstdError:
        return b""


class ArchiveWriter:
    """One archive in memory: the first records train the dictionary, then every record becomes a frame."""

    def __init__(self, dictionary_bytes: int, sample_bytes: int, level: int):
        self.size, self.sample, self.level = dictionary_bytes, sample_bytes, level
        self.waiting: list[bytes] = []
        self.held = self.records = self.dictionary_bytes = 0
        self.out = bytearray()
        self.frames = None

    def add(self, record: bytes) -> None:
        self.records += 1
        if self.frames is None:
            self.waiting.append(record)
            self.held += len(record)
            if self.held >= self.sample and len(self.waiting) >= MIN_SAMPLES:
                self._start()
        else:
            self.out += self.frames.compress(record)

    def _start(self) -> None:
        raw = trained_dictionary([r[:16384] for r in self.waiting], self.size)
        self.dictionary_bytes = len(raw)
        self.out += struct.pack("<II", DICTIONARY_MAGIC, len(raw)) + raw
        self.frames = zstandard.ZstdCompressor(
            level=self.level, dict_data=zstandard.ZstdCompressionDict(raw) if raw else None, write_checksum=True
        )
        for r in self.waiting:
            self.out += self.frames.compress(r)
        self.waiting = []

    def close(self) -> bytes:
        if self.frames is None:
            self._start()
        return bytes(self.out)


def write(
    pages: DataFrame,
    folder: str,
    *,
    dictionary_bytes: int = 64 * 1024,
    sample_bytes: int = 4 << 20,
    archive_bytes: int = 32 << 20,
    level: int = 6,
    min_bytes: int = 0,
) -> DataFrame:
    """Archives ``pages`` (page_id, url, html) below ``folder``; the manifest of archives."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        writer, done = None, []

        def flush() -> None:
            data = writer.close()
            fs, base = _opened(folder)
            fs.create_dir(base, recursive=True)
            name = f"{uuid.uuid4().hex}.warc.zst"
            with fs.open_output_stream(f"{base}/.{name}") as out:
                out.write(data)
            fs.move(f"{base}/.{name}", f"{base}/{name}")
            done.append((f"{folder}/{name}", writer.records, len(data), writer.dictionary_bytes))

        for pdf in batches:
            for page, url, html, refers in zip(pdf["page_id"], pdf["url"], pdf["html"], pdf["refers_to"]):
                writer = writer or ArchiveWriter(dictionary_bytes, sample_bytes, level)
                writer.add(_record(None if pd.isna(page) else int(page), url, bytes(html), None if pd.isna(refers) else int(refers)))
                if len(writer.out) >= archive_bytes:
                    flush()
                    writer = None
        if writer is not None:
            flush()
        yield pd.DataFrame(done, columns=["archive", "records", "bytes", "dictionary_bytes"])

    return stored(with_references(pages, min_bytes).mapInPandas(run, _MANIFEST), "warc-manifest")


def _header_values(head: bytes) -> dict[str, str]:
    lines = head.decode("utf-8", "replace").split("\r\n")
    return {k: v for k, _, v in (x.partition(": ") for x in lines[1:])}


def parse_archive(data: bytes) -> Iterator[tuple]:
    """Rows of RECORD, in order."""
    magic, n = struct.unpack_from("<II", data)
    if magic != DICTIONARY_MAGIC:
        raise ValueError("no dictionary frame")
    raw = bytes(data[8 : 8 + n])
    frames = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(raw) if raw else None)
    at = 8 + n
    while at < len(data):
        one, parts = frames.decompressobj(), []
        while not one.eof:
            # in steps, since what lies beyond a frame's end is handed back as a copy
            step = data[at : at + 32768]
            if not step:
                raise ValueError("an archive ends within a frame")
            parts.append(one.decompress(step))
            at += len(step)
        at -= len(one.unused_data)
        record = b"".join(parts)
        head, _, body = record.partition(b"\r\n\r\n")
        h = _header_values(head)
        payload = body[: int(h["Content-Length"])]
        kind, digest = h["WARC-Type"], h["WARC-Payload-Digest"].removeprefix("sha1:")
        if kind == "response" and payload_digest(payload) != digest:
            raise ValueError(f"digest of {h['WARC-Record-ID']} does not match")
        page = h["WARC-Record-ID"][len("<urn:page:") : -1]
        refers = h.get("WARC-Refers-To")
        yield (
            int(page) if page else None,
            int(h["WARC-Payload-Length"]),
            digest,
            kind,
            int(refers[len("<urn:page:") : -1]) if refers else None,
            h["WARC-Target-URI"],
            payload if kind == "response" else None,
        )


def read(manifest: DataFrame, *, payloads: bool = True, batch: int = 512) -> DataFrame:
    """Every record of the archives, responses held against their digests."""
    names = [c.split()[0] for c in RECORD.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for path in pdf["archive"]:
                fs, name = _opened(path)
                with fs.open_input_stream(name) as f:
                    data = f.read()
                rows = []
                for row in parse_archive(data):
                    rows.append(row if payloads else row[:-1] + (None,))
                    if len(rows) == batch:
                        yield _frame(rows, names)
                        rows = []
                if rows:
                    yield _frame(rows, names)

    n = max(1, manifest.count())
    spread = manifest.select("archive").repartition(min(n, 4096))
    return spread.mapInPandas(run, RECORD)


def _frame(rows: list[tuple], names: list[str]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=names).astype({"page_id": "Int64", "refers_to": "Int64"})


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Writes ``pages`` to archives in the shared folder and reads the records back, without payloads."""
    folder = scratch(pages.sparkSession, "warc")
    return read(write(pages, folder, **options), payloads=False).drop("payload")
