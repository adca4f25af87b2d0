import hashlib
import random
import re
import time

from chanreach.llm import pii

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def brute(text):
    out = [("email", m.start(), m.end()) for m in EMAIL.finditer(text)]
    out += [("ip", m.start(), m.end()) for m in IP.finditer(text) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in CARD.finditer(text):
        d = re.sub("[^0-9]", "", m.group())
        if 16 <= len(d) <= 19 and pii.luhn(d):
            out.append(("card", m.start(), m.end()))
    for m in PHONE.finditer(text):
        if 8 <= len(re.sub("[^0-9]", "", m.group())) <= 15:
            out.append(("phone", m.start(), m.end()))
    return out


def test_base_equals_patterns():
    rng = random.Random(3)
    for _ in range(20_000):
        text = "".join(rng.choice("ab@@..12345+-() 0é") for _ in range(rng.randint(0, 40)))
        assert sorted(brute(text)) == sorted(pii.base_spans(text)), text


def test_learned_kinds():
    w = pii.learned()
    kinds = lambda t: [(k, t[s:e]) for k, s, e in pii.all_spans(t, w)[1]]
    assert kinds("call (279) 555-0216 now") == [("local_phone", "(279) 555-0216")]
    assert kinds("SSN 123-45-6789.") == [("ssn", "123-45-6789")]
    assert kinds("IBAN DE89370400440532013000 ok") == [("iban", "DE89370400440532013000")]
    secret = "11acdfb36bb72224148e6160f674b4be45601bff"
    assert kinds(f'of token = "{secret}" and') == [("secret", secret)]
    assert kinds("under CC BY-NC 4.0. Version 2.0, 2019-03-04 at 12:30 for 1234567 units, room 12-34") == []


def test_held_out_sentences():
    w = pii.learned()
    hit = wrong = total = 0
    for text, spans in pii._examples(400, 99):
        got = {x for x in pii.all_spans(text, w)[1] if x[0] in pii.LEARNED}
        want = {x for x in spans if x[0] in pii.LEARNED}
        total += len(want)
        hit += len(got & want)
        wrong += len(got - want)
    assert hit >= 0.95 * total and wrong <= 0.05 * total


def test_query_rows(docs_of):
    texts = ["a@b.co +1 (279) 555-0216", None, "", "plain words", "x 10.0.0.1 y 4111 1111 1111 1111", "é 10.0.0.1"] + ["same 10.0.0.2"] * 3
    rows = {r["doc_id"]: r for r in pii.find(docs_of(texts)).collect()}
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        order = {k: n for n, k in enumerate(pii.BASE)}
        want = sorted(brute(t or ""), key=lambda x: (order[x[0]], x[1]))
        assert rows[i]["base_sha256"] == hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in want).encode()).hexdigest()
        assert [rows[i][f"n_{k}"] for k in pii.BASE] == [sum(x[0] == k for x in want) for k in pii.BASE]
        assert set(pii.listed(want).split(",")) <= set(rows[i]["spans"].split(","))


def test_redaction(docs_of):
    docs = docs_of(["mail a@b.co now", None, "clean"])
    out = {r["doc_id"]: r for r in pii.redact(docs).collect()}
    assert out[0]["text"] == "mail <EMAIL> now" and out[0]["n_chars"] == len("mail <EMAIL> now") and out[1]["text"] is None and out[2]["text"] == "clean"
    assert pii.redact(docs).columns == docs.columns and pii.find(docs.where("false")).count() == 0


def test_linear_time():
    w = pii.learned()
    start = time.time()
    for text in ("1" * 300_000, "a" * 300_000 + "@", "@" * 100_000, "a1" * 100_000, "1.1.1" * 2_000, "+1" * 2_000):
        pii.all_spans(text, w)
    assert time.time() - start < 20
