"""Personal data: regular expressions propose spans, checksums confirm them, context words adjust a score.

DataFrame functions only. Each pattern runs in linear time on any text: repeated parts are possessive and
a run is entered at its first character only (``\\G`` lets a match begin where the last one ended).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .spans import by_start, find_spans, joined

EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Candidates of the two added kinds: account numbers checked by mod 97, and nine-digit identity numbers.
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"
IDENTITY = r"(?<![0-9-])(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9-])"
KINDS = ["email", "ip", "card", "phone", "iban", "identity"]
#: Score of a span by itself, and what a context word within reach adds. Spans under ADMIT are not added.
SCORES = {"email": 0.9, "ip": 0.6, "card": 0.9, "phone": 0.6, "iban": 0.9, "identity": 0.3}
CONTEXT = {
    "email": r"(?i:mail|contact|write)", "ip": r"(?i:\bip\b|address|host|server)", "card": r"(?i:card|visa|credit|pay)",
    "phone": r"(?i:phone|call|tel|mobile|fax)", "iban": r"(?i:iban|bank|account|konto)", "identity": r"(?i:ssn|social|security|identity)",
}
CONTEXT_GAIN, ADMIT, REACH = 0.3, 0.5, 40


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    from_right = F.split(F.reverse(digits), "")
    total = F.aggregate(
        F.transform(
            from_right,
            lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise((c.cast("int") * 2) % 10 + F.floor(c.cast("int") / 5).cast("int")),
        ),
        F.lit(0),
        lambda a, x: a + x,
    )
    return total % 10 == 0


def mod97(iban: Column) -> Column:
    """Whether an account number without blanks leaves 1 modulo 97, letters as 10..35, first four last."""
    turned = F.concat(F.substring(iban, 5, 64), F.substring(iban, 1, 4))

    def step(acc: Column, c: Column) -> Column:
        letter = F.ascii(c) >= 65
        value = F.when(letter, F.ascii(c) - 55).otherwise(F.ascii(c) - 48)
        return (acc * F.when(letter, 100).otherwise(10) + value) % 97

    return F.aggregate(F.split(turned, ""), F.lit(0), step) == 1


def digits_of(hit: Column) -> Column:
    return F.regexp_replace(hit, "[^0-9]", "")


def found_in(text: Column) -> Column:
    """Array of (kind, start, end, hit, score) of a text that is not null, by kind, then start."""
    part = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[0-9]{1,2})"
    checks = {
        "email": (EMAIL, lambda s: F.lit(True)),
        "ip": (IP, lambda s: s["hit"].rlike(rf"^{part}\.{part}\.{part}\.{part}$")),
        "card": (CARD, lambda s: F.when(F.length(digits_of(s["hit"])).between(16, 19), luhn(digits_of(s["hit"]))).otherwise(False)),
        "phone": (PHONE, lambda s: F.length(digits_of(s["hit"])).between(8, 15)),
        "iban": (IBAN, lambda s: mod97(F.replace(s["hit"], F.lit(" "), F.lit("")))),
        "identity": (IDENTITY, lambda s: F.lit(True)),
    }

    def scored(kind: str) -> Column:
        pattern, ok = checks[kind]

        def score(s: Column) -> Column:
            low = F.greatest(s["start"] - REACH, F.lit(0))
            before, after = F.substring(text, low + 1, s["start"] - low), F.substring(text, s["end"] + 1, F.lit(REACH))
            near = before.rlike(CONTEXT[kind]) | after.rlike(CONTEXT[kind])
            value = F.least(F.lit(1.0), F.lit(SCORES[kind]) + F.when(near, CONTEXT_GAIN).otherwise(0.0))
            return F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["hit"].alias("hit"), value.alias("score"))

        out = F.transform(F.filter(find_spans(text, kind, pattern), ok), score)
        return out if kind in KINDS[:4] else F.filter(out, lambda s: s["score"] >= ADMIT)

    return F.concat(*[scored(k) for k in KINDS])


def find_pii(docs: DataFrame) -> DataFrame:
    """doc_id, and ``found``: array of (kind, start, end, hit, score) by kind, then start; one row a row.

    Base kinds (email, ip, card, phone) stay whatever their score. ``iban`` must pass mod 97 and
    ``identity`` needs a context word to reach ADMIT. Null and empty texts give an empty array; repeated
    rows stay as they are; other columns of ``docs`` are not looked at.
    """
    return docs.select("doc_id", found_in(F.coalesce(F.col("text"), F.lit(""))).alias("found"))


def pii_report(docs: DataFrame) -> DataFrame:
    """One row a document: counts of the base kinds, digest of the base spans, all spans, largest score."""
    found = find_pii(docs)
    of = lambda k: F.filter(F.col("found"), lambda s: s["kind"] == k)
    base = F.filter(F.col("found"), lambda s: s["kind"].isin(KINDS[:4]))
    return found.select(
        "doc_id",
        *[F.size(of(k)).cast("long").alias(f"n_{k}") for k in KINDS[:4]],
        F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"),
        joined(F.col("found")).alias("spans"),
        F.coalesce(F.array_max(F.transform("found", lambda s: s["score"])), F.lit(0.0)).alias("top_score"),
    )


def redact(docs: DataFrame) -> DataFrame:
    """The documents with each found span replaced by its kind in angle brackets; later of two overlapping spans goes.

    A row's spans are found and replaced in one expression over its own text. Null texts stay null; all other columns stay.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        gap = F.substring(text, acc["at"] + 1, s["start"] - acc["at"])
        take = s["start"] >= acc["at"]
        return F.struct(
            F.when(take, s["end"]).otherwise(acc["at"]).alias("at"),
            F.when(take, F.concat(acc["out"], gap, F.lit("<"), s["kind"], F.lit(">"))).otherwise(acc["out"]).alias("out"),
        )

    whole = F.aggregate(by_start(found_in(text), KINDS), start, step, lambda a: F.concat(a["out"], F.substring(text, a["at"] + 1, F.length(text))))
    return docs.withColumn("text", F.when(F.col("text").isNotNull(), whole))
