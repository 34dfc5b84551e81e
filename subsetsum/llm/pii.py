"""Personal data by patterns, checksums and context, with DataFrame functions only.

A regular expression proposes spans of each kind; a validator confirms them (parts of an address, the
Luhn sum of a card, the number of digits of a phone, mod 97 of an account number); words shortly before
a span raise its score.  The four base kinds (email, ip, card, phone) are reported whenever they are
valid.  The method adds account numbers (iban) that pass mod 97 and national numbers (ssn) that only
context confirms, each at a score of :data:`LEAST_SCORE` or more.  Context is the text just before a
span, earlier matches included; in a list or column (no letters between) a counted added kind is context for the next.

A place is a code point.  Places come from the lengths of what a split leaves between the matches, so
one walk over the matches of a text gives them all.  The patterns' possessive parts and guards change
nothing in what matches; they keep very long runs linear.

Defined results: null or empty text has no spans; spans of one kind never overlap, those of different
kinds may; repeated rows give repeated results; an empty table gives no rows; other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BASE = ("email", "ip", "card", "phone")
ADDED = ("iban", "ssn")
LEAST_SCORE = 0.6
_NEAR = 48  # characters before a span that count as its context
#: Proposed spans by kind (fixed values but for guards and possessive quantifiers).
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
}
#: A cheap test that a text without can have no span of the kind.
_HINTS = {
    "email": r"@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){12}", "phone": r"\+[0-9]", "iban": r"[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]{4}",
    "ssn": r"[0-9]-[0-9]{2}-[0-9]{4}",
}
#: Words that raise the score of a kind.
_CONTEXT = {
    "email": r"mail|contact|write", "ip": r"\bip\b|address|server|host", "card": r"card|visa|credit|payment", "phone": r"phone|tel|call|mobile|fax",
    "iban": r"iban|account|bank|konto|compte|cuenta", "ssn": r"ssn|social|security|insurance|national",
}
_SCORES = {"email": 0.9, "ip": 0.8, "card": 0.9, "phone": 0.7, "iban": 0.9, "ssn": 0.4}


def _digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def mod97(match: Column) -> Column:
    """Whether an account number leaves 1 modulo 97, letters counting 10 to 35, its head moved last."""
    solid = F.replace(match, F.lit(" "), F.lit(""))
    turned = F.concat(F.substring(solid, F.lit(5), F.length(solid)), F.substring(solid, 1, 4))
    value = lambda c: F.when(c >= "A", F.ascii(c) - 55).otherwise(F.ascii(c) - 48)
    step = lambda acc, c: F.when(value(c) > 9, acc * 100 + value(c)).otherwise(acc * 10 + value(c)) % 97
    return F.aggregate(F.regexp_extract_all(turned, F.lit("[A-Z0-9]"), F.lit(0)), F.lit(0), step) == 1


def valid(kind: str, match: Column) -> Column:
    """The validator of a kind."""
    if kind == "ip":
        part = "0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"
        return match.rlike(rf"^{part}(?:\.{part}){{3}}$")
    if kind == "card":
        digits = _digits(match)
        return F.when(F.length(digits).between(13, 19), F.call_function("luhn_check", digits)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(match)).between(9, 15)
    if kind == "iban":
        return F.when(F.length(F.replace(match, F.lit(" "), F.lit(""))).between(15, 34), mod97(match)).otherwise(False)
    return F.lit(True)


_SPAN = "struct<kind:string,start:int,end:int,score:double>"


def find(text: Column, kind: str) -> Column:
    """array of (kind, start, end, score) of one kind, by start; end is exclusive."""
    pattern = PATTERNS[kind]
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)
    both = F.zip_with(F.slice(between, F.lit(1), F.size(found)), found, lambda gap, match: F.struct(gap.alias("gap"), match.alias("match")))

    def walk(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        end = start + F.length(x["match"])
        before = F.right(F.concat(acc["before"], x["gap"]), F.lit(_NEAR))
        near = F.lower(before).rlike(_CONTEXT[kind])
        if kind in ADDED:  # the next item of a list or column whose last one counted
            near = near | (acc["counted"] & (F.length(x["gap"]) <= _NEAR) & ~x["gap"].rlike(r"\p{L}"))
        score = F.lit(_SCORES[kind]) + F.when(near, 0.3 if kind in ADDED else 0.1).otherwise(0.0)
        good = valid(kind, x["match"])
        if kind in ADDED:
            good = good & (score >= LEAST_SCORE)
        span = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), score.alias("score"))
        before = F.right(F.concat(before, x["match"]), F.lit(_NEAR))
        spans = F.when(good, F.array_append(acc["spans"], span)).otherwise(acc["spans"])
        return F.struct(end.alias("at"), before.alias("before"), good.alias("counted"), spans.alias("spans"))

    none = F.array().cast(f"array<{_SPAN}>")
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("before"), F.lit(False).alias("counted"), none.alias("spans"))
    walked = F.aggregate(both, start, walk, lambda acc: acc["spans"])
    return F.when(text.rlike(_HINTS[kind]), walked).otherwise(none)


def with_spans(docs: DataFrame) -> DataFrame:
    """``docs`` with ``__pii``: a struct of one array of spans for each kind."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.withColumn("__pii", F.struct(*[find(text, kind).alias(kind) for kind in (*BASE, *ADDED)]))


def _all(kinds) -> Column:
    return F.flatten(F.array(*[F.col("__pii")[k] for k in kinds]))


def listed(kinds) -> Column:
    """kind:start:end, comma-joined, kinds in order, then by start."""
    return F.array_join(F.transform(_all(kinds), lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with each span of ``text`` replaced by its kind in brackets; overlapping spans become one."""
    spans = F.sort_array(F.transform(_all((*BASE, *ADDED)), lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"), s["kind"].alias("kind"))))
    text = F.col("text").cast("string")

    def walk(acc: Column, s: Column) -> Column:
        end, fresh = -s["back"], s["start"] >= acc["at"]
        gap = F.substring(text, acc["at"] + 1, s["start"] - acc["at"])
        parts = F.when(fresh, F.array_append(acc["parts"], F.concat(gap, F.lit("["), F.upper(s["kind"]), F.lit("]")))).otherwise(acc["parts"])
        return F.struct(F.greatest(acc["at"], end).alias("at"), parts.alias("parts"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("parts"))
    masked = F.aggregate("__spans", start, walk, lambda acc: F.concat(F.array_join(acc["parts"], ""), F.substring(text, acc["at"] + 1, F.length(text))))
    marked = with_spans(docs).withColumn("__spans", spans)
    return marked.select(*[F.when(F.size("__spans") > 0, masked).otherwise(text).alias(c) if c == "text" else F.col(c) for c in docs.columns])


def report(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans) of every whole text."""
    counts = [F.size(F.col("__pii")[k]).cast("long").alias(f"n_{k}") for k in BASE]
    return with_spans(docs.select("doc_id", "text")).select("doc_id", *counts, F.sha2(listed(BASE), 256).alias("base_sha256"), listed((*BASE, *ADDED)).alias("spans"))
