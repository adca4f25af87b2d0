"""Interleaved document sequences: HTML becomes an ordered list of text and media references, and digests resolve the
references to stored payloads; positions and captions stay with what they belong to.

Media are content-addressed: the digest is the SHA-256 of the stored form, a binary grey-scale image whose 8-bit samples
are the payload's bytes, 64 to a row. Payloads are read back and reduced to features where they are stored; only the
features travel to the references, once per digest, so copies never multiply.

Defined cases: null html has no segments, null text the empty payload (64 zero bytes); a reference whose digest is not
stored keeps its position and caption with null features; a malformed reference is kept with a null digest; repeated rows
resolve each; empty tables give no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import dealt, map_frames, stored

ROW = 64
SEGMENT = "array<struct<position:int,kind:string,text:string,digest:string,caption:string>>"
FEATURES = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_MEDIA = {"img", "video", "audio", "source", "embed"}
_HIDDEN = {"script", "style", "template", "noscript"}
_BLOCK = {"p", "div", "br", "li", "ul", "ol", "h1", "h2", "h3", "h4", "h5", "h6", "tr", "table", "article", "section", "figure", "blockquote", "pre"}
_DIGEST = re.compile(r"(?:sha256:)?([0-9a-f]{64})$")


class _Interleaver(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.out: list[dict] = []
        self.text: list[str] = []
        self.hidden = 0
        self.caption: list[str] | None = None
        self.figures: list[int] = []

    def flush(self) -> None:
        text = " ".join("".join(self.text).split())
        self.text = []
        if text:
            self.out.append({"position": len(self.out), "kind": "text", "text": text, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag in _HIDDEN:
            self.hidden += 1
        elif tag in _MEDIA:
            self.flush()
            a = dict(attrs)
            m = _DIGEST.search(a.get("data-digest") or a.get("src") or "")
            self.out.append({"position": len(self.out), "kind": "media", "text": None, "digest": m[1] if m else None, "caption": a.get("alt") or None})
        elif tag == "figcaption":
            self.flush()
            self.caption = []
        elif tag in _BLOCK:
            self.flush()
            if tag == "figure":
                self.figures.append(len(self.out))

    def handle_endtag(self, tag):
        if tag in _HIDDEN:
            self.hidden = max(0, self.hidden - 1)
        elif tag == "figcaption" and self.caption is not None:
            words, self.caption = " ".join("".join(self.caption).split()), None
            # the caption belongs to every media reference of its figure
            for x in self.out[self.figures[-1] if self.figures else len(self.out) - 1 :]:
                if x["kind"] == "media":
                    x["caption"] = words or x["caption"]
        elif tag in _BLOCK:
            self.flush()
            if tag == "figure" and self.figures:
                self.figures.pop()

    def handle_data(self, data):
        if not self.hidden:
            (self.text if self.caption is None else self.caption).append(data)


def interleave(html: str | None) -> list[dict]:
    if not html:
        return []
    p = _Interleaver()
    p.feed(html)
    p.close()
    p.flush()
    return p.out


def sequences(pages: DataFrame, key: str, html: str = "html") -> DataFrame:
    """key, segments: the ordered text and media references of each page."""
    ship(pages.sparkSession)
    kind = dict(pages.dtypes)[key]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({key: pdf[key], "segments": [interleave(x) for x in pdf["page_html"]]})

    return pages.select(key, F.col(html).alias("page_html")).mapInPandas(run, f"{key} {kind}, segments {SEGMENT}")


def payload_of(text: str | None) -> bytes:
    data = (text or "").encode("utf-8", "surrogatepass")
    return data + bytes(-len(data) % ROW or (0 if data else ROW))


def to_media(payload: bytes) -> bytes:
    return b"P5\n%d %d\n255\n" % (ROW, len(payload) // ROW) + payload


def from_media(media: bytes) -> np.ndarray:
    """The samples, row by row."""
    kind, size, _, samples = media.split(b"\n", 3)
    width, height = map(int, size.split())
    if kind != b"P5" or len(samples) != width * height:
        raise ValueError("not a stored payload")
    return np.frombuffer(samples, dtype=np.uint8).reshape(height, width)


def feature_of(samples: np.ndarray) -> str:
    """Mean, deviation and entropy of the samples, and the mean step between neighbours in a row."""
    h = np.bincount(samples.ravel(), minlength=256)
    n = int(h.sum())
    v = np.arange(256)
    total, square = int((h * v).sum()), int((h * v * v).sum())
    p = h[h > 0] / n
    mean = total / n
    step = int(np.abs(np.diff(samples.astype(np.int16), axis=1)).sum())
    return f"mean={mean:.4f};std={max(0.0, square / n - mean * mean) ** 0.5:.4f};entropy={float(-(p * np.log2(p)).sum()):.4f};step={step / n:.4f}"


def store(items: DataFrame, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame]:
    """(stored media: digest, media; one reference page per item: key, n_bytes, html). One pass writes both."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for k, t in zip(pdf[key], pdf["item_text"]):
                payload = payload_of(t)
                media = to_media(payload)
                digest = hashlib.sha256(media).hexdigest()
                name = "" if pd.isna(k) else int(k)
                page = f'<article><figure><img data-digest="sha256:{digest}"><figcaption>text {name}</figcaption></figure></article>'
                rows.append((None if pd.isna(k) else int(k), len((t or "").encode("utf-8", "surrogatepass")), page, digest, media))
            yield pd.DataFrame(rows, columns=[key, "n_bytes", "html", "digest", "media"]).astype({key: "Int64"})

    both = map_frames(items.select(key, F.col(text).alias("item_text")), run, f"{key} long, n_bytes long, html string, digest string, media binary")
    both = stored(both, "media")
    return both.select("digest", "media"), both.select(key, "n_bytes", "html")


def media_features(media: DataFrame) -> DataFrame:
    """One row of features per digest, from the bytes as stored; a stored form that does not match its digest fails."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows, seen = [], set()
            for digest, data in zip(pdf["digest"], pdf["media"]):
                if digest in seen:
                    continue
                seen.add(digest)
                data = bytes(data)
                own = hashlib.sha256(data).hexdigest()
                if own != digest:
                    raise ValueError(f"media {digest} is damaged")
                samples = from_media(data)
                payload = samples.tobytes()
                rows.append((digest, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(data), own, feature_of(samples)))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in FEATURES.split(", ")])

    return map_frames(media, run, FEATURES).dropDuplicates(["digest"])


def resolve(segments: DataFrame, features: DataFrame, most: int = 512) -> DataFrame:
    """Every media reference of the sequences, in place, with what its digest resolves to. References to a hot digest are dealt
    into parts of about ``most`` rows, and its features are sent once to each part."""
    rest = [c for c in segments.columns if c != "segments"]
    refs = segments.select(F.struct(*[F.col(f"`{c}`") for c in rest]).alias("held"), F.explode("segments").alias("s")).where("s.kind = 'media'")
    refs = stored(refs.select("held", "s.position", "s.digest", "s.caption", F.monotonically_increasing_id().alias("reference")), "media-references")
    refs = dealt(refs, ["digest"], ["reference"], most)
    # references without a digest find nothing, wherever they are
    slot = F.when(F.col("digest").isNull(), F.pmod("reference", F.lit(128)).cast("int")).otherwise(F.col("slot"))
    parts = refs.where("parts > 1").groupBy("digest").agg(F.max("parts").alias("parts"))
    spread = features.join(parts, "digest", "left").withColumn("slot", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("parts")
    out = refs.drop("parts").withColumn("slot", slot).join(stored(spread, "media-features"), ["digest", "slot"], "left")
    return out.select(*[F.col("held").getField(c).alias(c) for c in rest], "digest", "position", "caption", *[c for c in features.columns if c != "digest"])


def text_media(docs: DataFrame) -> DataFrame:
    """Each document's text stored as media, referenced from a page, parsed, resolved and described."""
    media, pages = store(docs)
    found = sequences(pages.withColumn("ref", F.struct("doc_id", "n_bytes")).select(F.to_json("ref").alias("ref"), "html"), "ref")
    row = F.from_json("ref", "doc_id long, n_bytes long")
    out = resolve(found, media_features(media)).withColumn("row", row)
    return out.select(
        "row.doc_id", "row.n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption"
    )
