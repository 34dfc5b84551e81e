import hashlib
import random
import re

from subsetsum.llm import pii

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits):
    total = 0
    for k, d in enumerate(reversed(digits)):
        v = int(d) * (1 + k % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def base(text):
    digits = lambda m: re.sub("[^0-9]", "", m)
    tests = (
        ("email", EMAIL, lambda m: True),
        ("ip", IP, lambda m: all(int(p) <= 255 for p in m.split("."))),
        ("card", CARD, lambda m: 13 <= len(digits(m)) <= 19 and luhn(digits(m))),
        ("phone", PHONE, lambda m: 9 <= len(digits(m)) <= 15),
    )
    return [f"{kind}:{m.start()}:{m.end()}" for kind, pattern, good in tests for m in pattern.finditer(text or "") if good(m[0])]


def test_base_spans_match_plain_search(spark):
    r = random.Random(4)
    parts = ["a@b.c", "a.b@c-d.e.f", "@", ".", "1.2.3.4", "300.1.1.1", "0255.1.2.3", "4111 1111 1111 1111", "4111111111111112", "79927398713", "+1 (555) 555-0100", "+", "-", " ", "é", "☃", "x", "_", "7", "mail ", "\n", "5500-0000-0000-0004", "%"]
    rows = [(k, "".join(r.choices(parts, k=r.randint(0, 14)))) for k in range(1500)] + [(9001, None), (9002, "9" * 30000), (9003, "a" * 30000 + "@"), (9004, "1." * 20000), (9005, "é" * 3000 + "a@b.co " * 500)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, kind string").repartition(4)
    got = {r.doc_id: r for r in pii.report(docs).collect()}
    for i, text in rows:
        spans = base(text)
        assert got[i].base_sha256 == hashlib.sha256(",".join(spans).encode()).hexdigest(), text
        for kind in pii.BASE:
            assert got[i][f"n_{kind}"] == sum(s.startswith(kind) for s in spans)


def test_checksums_and_context_add_spans(spark):
    texts = ["IBAN GB82 WEST 1234 5698 7654 32 ok", "GB82 WEST 1234 5698 7654 33", "my social security number is 078-05-1120", "code 078-05-1120", "DE89370400440532013000"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.spans for r in pii.report(docs).collect()}
    assert [any(k in got[i] for k in ("iban", "ssn")) for i in range(5)] == [True, False, True, False, True]


def test_redaction_keeps_the_rest(spark):
    docs = spark.createDataFrame([(1, "é a@b.co, +1 555 555 0100!", "kept"), (2, None, "y"), (3, "clean", "z")], "doc_id long, text string, __x string")
    got = {r.doc_id: (r.text, r["__x"]) for r in pii.redacted(docs).collect()}
    assert got == {1: ("é [EMAIL], [PHONE]!", "kept"), 2: (None, "y"), 3: ("clean", "z")}
    assert pii.redacted(docs.limit(0)).collect() == []


def test_context_reaches_over_earlier_matches(spark):
    many = [f"{k}23-45-678{k}" for k in range(1, 9)]
    texts = ["SSN: 123-45-6789, 234-56-7890", "ssn\n" + "\n".join(many), "SSN 123-45-6789" + " and other words" * 4 + " 234-56-7890", ", ".join(many)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.spans.count("ssn") for r in pii.report(docs).collect()}
    assert got == {0: 2, 1: 8, 2: 1, 3: 0}
    assert {r.doc_id: r.text for r in pii.redacted(docs).collect()}[0] == "SSN: [SSN], [SSN]"
