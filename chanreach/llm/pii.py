"""Personal data by a semi-Markov conditional random field over whole candidate spans.

Base kinds (email, ip, card, phone) follow fixed patterns and always stay. The field scores every candidate segment by
features of the whole span (its shape, digits, checks, cue words before it), and a dynamic programme chooses boundaries and
kinds together. Kinds that no pattern knows come from it alone: local phone numbers without a country code, social security
numbers, bank account numbers and secret tokens. The weights are learned here, by maximum likelihood on sentences made from
templates.

A candidate segment holds a digit, only letters, digits, blanks and the signs @.()+_%-, at most MAX_TOKENS tokens, and begins
and ends in a stretch without blanks that has a digit or at-sign; groups of letters may stand inside. Windows are the
stretches of text that can hold such segments, so reading windows equals reading everything.

Defined cases: null and empty texts have no spans; texts of any length are read whole, in time linear in their length;
repeated rows are read each; an empty table gives no rows; further columns are ignored or carried along.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import random
import re
from collections import defaultdict
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import map_frames

#: Kinds in order (fixed values): the base kinds first, then the learned ones.
BASE = ("email", "ip", "card", "phone")
LEARNED = ("local_phone", "ssn", "iban", "secret")
KINDS = BASE + LEARNED
MAX_TOKENS = 17

_ANCHOR = re.compile(r"[0-9@]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")

Span = tuple[str, int, int]


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """The base kinds, each leftmost and non-overlapping; every scan is linear in the text."""
    out: list[Span] = []
    if not _ANCHOR.search(text):
        return out
    at, end = text.find("@"), 0
    while at >= 0:
        lo = at
        while lo > end and text[lo - 1] in _LOCAL:
            lo -= 1
        m = _DOMAIN.match(text, at) if lo < at else None
        if m:
            out.append(("email", lo, m.end()))
        # a run without a domain is not read again from the next at-sign, which it does not contain
        end = m.end() if m else at + 1
        at = text.find("@", end)
    for m in _DOTTED.finditer(text):
        if m.group().count(".") < 3:
            continue
        parts, pos = m.group().split("."), m.start()
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            n = sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                out.append(("ip", pos, pos + n))
            pos += n + 1
    for m in _CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(map(str.isdigit, m.group())) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


# --- windows, tokens and candidate segments ---

_TOKEN = re.compile(r"[0-9]+|[A-Za-z]+|[^0-9A-Za-z]")
#: What a segment may be made of, without blanks, around a digit or at-sign.
_CHUNK = re.compile(r"[A-Za-z0-9@.()+_%-]*[0-9@][A-Za-z0-9@.()+_%-]*")
_APART = re.compile(r"[^A-Za-z0-9@.()+ _%-]")
_CUES = {"token": "secret", "key": "secret", "secret": "secret", "password": "secret", "apikey": "secret", "ssn": "ssn", "social": "ssn", "security": "ssn",
         "iban": "iban", "account": "iban", "tel": "tel", "phone": "tel", "call": "tel", "mobile": "tel", "fax": "tel", "mail": "mail", "card": "card", "visa": "card"}
def windows(text: str) -> Iterator[tuple[int, int]]:
    """Maximal runs of chunks with a digit or at-sign that one segment could join: nothing between them but what segments are
    made of, in fewer tokens than a segment has."""
    lo = hi = None
    for m in _CHUNK.finditer(text):
        a, b = m.span()
        if lo is not None and not _APART.search(text, hi, a) and (a - hi <= 2 or len(_TOKEN.findall(text, hi, a)) <= MAX_TOKENS - 2):
            hi = b
        else:
            if lo is not None:
                yield lo, hi
            lo, hi = a, b
    if lo is not None:
        yield lo, hi


def _shape(span: str) -> str:
    out = re.sub(r"[0-9]+", lambda m: f"9{len(m.group())}" if len(m.group()) < 5 else "9+", span)
    return re.sub(r"[A-Za-z]+", lambda m: "a" if len(m.group()) > 2 else "a" + str(len(m.group())), out)[:40]


def _span_features(span: str, cue: str) -> tuple[str, ...]:
    """Features of a span; those of endless ones are not remembered."""
    return (_known_features if len(span) <= 128 else _features)(span, cue)


def _features(span: str, cue: str) -> tuple[str, ...]:
    digits = "".join(c for c in span if c.isdigit())
    letters = sum(c.isalpha() for c in span)
    out = [f"shape={_shape(span)}", f"digits={min(len(digits), 20)}", f"cue={cue}", f"letters={letters > 0}"]
    if any(k == "email" and e - s == len(span) for k, s, e in base_spans(span)):
        out.append("is_email")
    if any(k == "ip" and e - s == len(span) for k, s, e in base_spans(span)):
        out.append("is_ip")
    if 16 <= len(digits) <= 19 and not letters and luhn(digits):
        out.append("luhn")
    if re.fullmatch(r"\+[0-9][ ().0-9-]+[0-9]", span) and 8 <= len(digits) <= 15:
        out.append("international")
    if re.fullmatch(r"\(?[2-9][0-9]{2}\)?[ .-][0-9]{3}[ .-][0-9]{4}", span):
        out.append("area_code")
    if re.fullmatch(r"(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}", span):
        out.append("three_two_four")
    if re.fullmatch(r"[A-Z]{2}[0-9]{2}(?: ?[0-9A-Z]{4}){2,7}(?: ?[0-9A-Z]{1,3})?", span):
        flat = span.replace(" ", "")
        out.append("mod97" if int("".join(str(int(c, 36)) for c in flat[4:] + flat[:4])) % 97 == 1 else "not_mod97")
    if re.fullmatch(r"[A-Za-z0-9]{24,}", span) and len(digits) >= 4 and letters >= 4:
        out.append("long_mixed")
        out.append(f"long_mixed&cue={cue}")
    return tuple(out)


_known_features = lru_cache(maxsize=100_000)(_features)


def _tokens(text: str, lo: int, hi: int) -> list[tuple[int, int]]:
    return [(m.start(), m.end()) for m in _TOKEN.finditer(text, lo, hi)]


def _cue(text: str, at: int) -> str:
    """The cue of the last words before a segment."""
    for w in reversed(re.findall(r"[A-Za-z]+", text[max(0, at - 24) : at])[-2:]):
        if w.lower() in _CUES:
            return _CUES[w.lower()]
    return "none"


def candidates(text: str, lo: int, hi: int) -> tuple[list[tuple[int, int]], dict[int, list[tuple[int, int]]]]:
    """(tokens, for each end token the (first token, last token) pairs a segment may take).

    A segment starts at a word, number, plus or opening bracket and ends at a word or number, both in a chunk with a digit or
    at-sign, is bounded on both sides by something else, and runs over MAX_TOKENS tokens at most (an alphanumeric run counts
    as one).
    """
    raw = _tokens(text, lo, hi)
    toks: list[tuple[int, int]] = []
    for s, e in raw:
        # letters and digits that touch are one token: hexadecimal tokens alternate between them
        if toks and text[s].isalnum() and text[s].isascii() and toks[-1][1] == s and text[s - 1].isascii() and text[s - 1].isalnum():
            toks[-1] = (toks[-1][0], e)
        else:
            toks.append((s, e))
    ends: dict[int, list[tuple[int, int]]] = defaultdict(list)
    inside, chunks = [], [m.span() for m in _CHUNK.finditer(text, lo, hi)]
    k = 0
    for s, e in toks:
        while k < len(chunks) and chunks[k][1] <= s:
            k += 1
        inside.append(k < len(chunks) and chunks[k][0] <= s and e <= chunks[k][1])
    for j, (_, e) in enumerate(toks):
        if not (inside[j] and text[e - 1].isascii() and text[e - 1].isalnum()):
            continue
        for i in range(j, max(-1, j - MAX_TOKENS), -1):
            c = text[toks[i][0]]
            if _APART.match(c):
                break
            if inside[i] and (c.isalnum() or c in "+(") and _ANCHOR.search(text, toks[i][0], e):
                ends[j].append((i, j))
    return toks, ends


def _scored(text, toks, ends, weights) -> dict[tuple[int, int], list[float]]:
    out = {}
    for pairs in ends.values():
        for i, j in pairs:
            feats = _span_features(text[toks[i][0] : toks[j][1]], _cue(text, toks[i][0]))
            out[i, j] = [sum(weights.get((k, f), 0.0) for f in feats) + weights.get((k, "bias"), 0.0) for k in KINDS]
    return out


def best_segments(text: str, lo: int, hi: int, weights: dict) -> list[Span]:
    """The highest-scoring segmentation of a window; a token outside every segment scores 0."""
    toks, ends = candidates(text, lo, hi)
    score = _scored(text, toks, ends, weights)
    best, back = [0.0] * (len(toks) + 1), [None] * (len(toks) + 1)
    for j in range(len(toks)):
        best[j + 1] = best[j]
        for i, _ in ends.get(j, ()):
            for k, s in enumerate(score[i, j]):
                if best[i] + s > best[j + 1]:
                    best[j + 1], back[j + 1] = best[i] + s, (i, k)
    out, j = [], len(toks)
    while j > 0:
        if back[j] is None:
            j -= 1
        else:
            i, k = back[j]
            out.append((KINDS[k], toks[i][0], toks[j - 1][1]))
            j = i
    return out[::-1]


# --- learning ---


def _examples(n: int, seed: int) -> list[tuple[str, list[Span]]]:
    """Made sentences with their spans: every kind, and numbers that are nobody's."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice(["th", "er", "ou", "la", "de", "en", "ing", "on", "re", "st"]) for _ in range(rng.randint(1, 4)))
    num = lambda k: "".join(rng.choice("0123456789") for _ in range(k))

    def card() -> str:
        body = num(15)
        return next(body + d for d in "0123456789" if luhn(body + d))

    def iban() -> str:
        body, country = num(18), rng.choice(["DE", "FR", "ES", "GB"])
        check = 98 - int(body + "".join(str(int(c, 36)) for c in country) + "00") % 97
        flat = f"{country}{check:02d}{body}"
        return rng.choice([flat, " ".join(flat[k : k + 4] for k in range(0, len(flat), 4))])

    def british() -> str:
        body, bank = num(14), "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(4))
        check = 98 - int("".join(str(int(c, 36)) for c in bank + body + "GB") + "00") % 97
        flat = f"GB{check:02d}{bank}{body}"
        return rng.choice([flat, " ".join(flat[k : k + 4] for k in range(0, len(flat), 4))])

    def not_luhn() -> str:
        return next(x for x in iter(lambda: num(16), None) if not luhn(x))

    area = lambda: rng.choice("23456789") + num(2)
    made = {
        "email": lambda: f"{word()}.{num(2)}@{word()}{num(1)}.example.com",
        "ip": lambda: ".".join(str(rng.randint(0, 255)) for _ in range(4)),
        "card": card,
        "phone": lambda: f"+{rng.randint(1, 9)} ({area()}) {num(3)}-{num(4)}",
        "local_phone": lambda: rng.choice([f"({area()}) {num(3)}-{num(4)}", f"{area()}-{num(3)}-{num(4)}"]),
        "ssn": lambda: f"{rng.randint(100, 665)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}",
        "iban": lambda: rng.choice([iban, british])(),
        "secret": lambda: "".join(rng.choice("0123456789abcdef") for _ in range(40)),
    }
    cue = {"secret": ['token = "', "key: ", 'secret = "'], "ssn": ["SSN ", ""], "iban": ["IBAN ", ""], "local_phone": ["call ", "tel ", ""], "email": ["mail ", ""]}
    plain = [lambda: num(4), lambda: f"{num(1)}.{num(1)}", lambda: f"{num(4)}-{num(2)}-{num(2)}", not_luhn, lambda: f"{num(3)}.{num(2)}", lambda: f"{num(2)}:{num(2)}",
             lambda: f"v{num(1)}.{num(1)}.{num(2)}", lambda: f"{word()}{num(2)}", lambda: f"({num(2)}) {num(4)}", lambda: f"{num(3)}-{num(4)}", lambda: f"{num(8)}", lambda: f"@{word()}",
             lambda: "".join(rng.choice("0123456789abcdef") for _ in range(32)), lambda: f"300.{num(3)}.{num(2)}.{num(1)}", lambda: f"{num(4)}-{num(4)}", lambda: f"DE{num(20)}"]
    out = []
    for i in range(n):
        text, spans = word() + " ", []
        for _ in range(rng.randint(1, 2)):
            if rng.random() < 0.55:
                kind = KINDS[rng.randrange(len(KINDS))]
                text += rng.choice(cue.get(kind, [""]))
                value = made[kind]()
                spans.append((kind, len(text), len(text) + len(value)))
                text += value
            else:
                text += rng.choice(plain)()
            text += rng.choice([" ", ", ", ". ", '" ', "### "]) + word() + " " + word() + " "
        out.append((text, spans))
    return out


@lru_cache(maxsize=4)
def learned(examples: int = 700, epochs: int = 12, seed: int = 5) -> dict:
    """Weights by stochastic gradient ascent on the likelihood of the made sentences; the same on every run."""
    data = []
    for text, spans in _examples(examples, seed):
        for lo, hi in windows(text):
            toks, ends = candidates(text, lo, hi)
            feats = {p: (*_span_features(text[toks[p[0]][0] : toks[p[1]][1]], _cue(text, toks[p[0]][0])), "bias") for v in ends.values() for p in v}
            gold = {}
            for kind, s, e in spans:
                for i, j in feats:
                    if toks[i][0] == s and toks[j][1] == e:
                        gold[i, j] = KINDS.index(kind)
            data.append((len(toks), ends, feats, gold))
    w: dict = defaultdict(float)
    total: dict = defaultdict(float)
    rng, steps = random.Random(seed), 0
    for epoch in range(epochs):
        rate = 0.5 / (1 + 0.3 * epoch)
        rng.shuffle(data)
        for n, ends, feats, gold in data:
            score = {p: [sum(w[k, f] for f in fs) for k in KINDS] for p, fs in feats.items()}
            ahead = [0.0] * (n + 1)
            for j in range(n):
                ahead[j + 1] = _log_sum([ahead[j]] + [ahead[i] + s for i, _ in ends.get(j, ()) for s in score[i, j]])
            behind = [0.0] * (n + 1)
            starts = defaultdict(list)
            for i, j in feats:
                starts[i].append((i, j))
            for i in range(n - 1, -1, -1):
                behind[i] = _log_sum([behind[i + 1]] + [behind[j + 1] + s for _, j in starts.get(i, ()) for s in score[i, j]])
            for (i, j), fs in feats.items():
                for k, s in enumerate(score[i, j]):
                    g = (1.0 if gold.get((i, j)) == k else 0.0) - math.exp(min(0.0, ahead[i] + s + behind[j + 1] - ahead[n]))
                    if abs(g) > 1e-3:
                        for f in fs:
                            w[KINDS[k], f] += rate * g
            steps += 1
        if epoch >= epochs // 2:
            for key, v in w.items():
                total[key] += v
    kept = epochs - epochs // 2
    return {key: v / kept for key, v in total.items() if abs(v) > 1e-6}


def _log_sum(xs: list[float]) -> float:
    m = max(xs)
    return m + math.log(sum(math.exp(x - m) for x in xs))


# --- spans of texts ---


def all_spans(text: str | None, weights: dict) -> tuple[list[Span], list[Span]]:
    """(base spans, base spans with the learned ones that do not touch them), both by kind, then start."""
    if not text or not _ANCHOR.search(text):
        return [], []
    order = {k: i for i, k in enumerate(KINDS)}
    base = sorted(base_spans(text), key=lambda x: (order[x[0]], x[1]))
    taken = sorted((s, e) for _, s, e in base)
    reach = list(accumulate((e for _, e in taken), max))
    extra = []
    for lo, hi in windows(text):
        # the window reaches left over a bracket or plus and what a cue needs is read from the text itself
        lo = lo - 1 if lo and text[lo - 1] in "(+" else lo
        found = [x for x in best_segments(text, lo, hi, weights) if x[0] in LEARNED]
        for x in found:
            # of the base spans that begin before this one's end, does any end after its start
            at = bisect.bisect_left(taken, (x[2],))
            if not at or reach[at - 1] <= x[1]:
                extra.append(x)
    return base, sorted(base + extra, key=lambda x: (order[x[0]], x[1]))


def listed(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


FOUND = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long"


def find(docs: DataFrame) -> DataFrame:
    """One row of FOUND per document."""
    weights = docs.sparkSession.sparkContext.broadcast(learned())

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        w = weights.value
        none = hashlib.sha256(b"").hexdigest()
        for pdf in batches:
            rows = []
            for doc, text in zip(pdf["doc_id"], pdf["text"]):
                base, spans = all_spans(text, w)
                n = [0, 0, 0, 0]
                for k, _, _ in base:
                    n[BASE.index(k)] += 1
                sha = hashlib.sha256(listed(base).encode()).hexdigest() if base else none
                rows.append((doc, *n, sha, listed(spans), len(spans)))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in FOUND.split(", ")]).astype({"doc_id": "Int64"})

    return map_frames(docs.select("doc_id", "text"), run, FOUND)


def redact_text(text: str, spans: list[Span]) -> str:
    """Each span replaced by its kind in angle brackets; spans that overlap become one, of the first's kind."""
    out, end = [], 0
    for kind, s, e in sorted(spans, key=lambda x: (x[1], -x[2])):
        if s >= end:
            out += [text[end:s], f"<{kind.upper()}>"]
            end = e
        elif e > end:
            end = e
    return "".join([*out, text[end:]])


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with personal data replaced in ``text``; n_chars follows where there is one."""
    ship(docs.sparkSession)
    weights = docs.sparkSession.sparkContext.broadcast(learned())

    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = weights.value
        for b in (whole.slice(k, 1024) for whole in batches for k in range(0, whole.num_rows, 1024)):
            texts = [x if not x else redact_text(x, all_spans(x, w)[1]) for x in b.column(names.index("text")).to_pylist()]
            columns = [pa.array(texts, pa.string()) if c == "text" else b.column(i) for i, c in enumerate(names)]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    out = docs.mapInArrow(run, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in docs.columns else out
