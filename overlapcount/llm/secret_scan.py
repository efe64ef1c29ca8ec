"""Secrets: fixed patterns, and a randomness test battery over every other token, in DataFrame functions.

A candidate is a maximal run of at least 20 characters of the base64 alphabets that holds a digit and a
letter. Its encoding is inferred (hex, base32, alphanumeric, base64). Three tests follow, each against what
structured text of that encoding shows: chi-squared uniformity over the alphabet, runs of character
classes, and lag-one serial correlation. Their joint p-value is small if the token looks random, and per
document a Benjamini-Hochberg step with weights in proportion to token length holds the false-discovery rate
at ``ALPHA``.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .spans import by_start, find_spans, joined, let

ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}+"
HEX = r"(?<![0-9a-f])[0-9a-f]{24,}+"
RANDOM = r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])[A-Za-z0-9+/_-]{20,}+"
KINDS = ["assign", "access", "hex", "random"]
ALPHA = 0.01
#: Largest deviate of one test.
CAP = 4.0
# Fixed values, by encoding: size of the alphabet; mean and spread (times the root of the length) of the excess agreement, of
# the share of class changes and of the absolute serial correlation; spread of the sum of deviates. Measured on 3,000 tokens
# of 20 to 48 characters in the style that looks most random: half of the words of some documents, each capitalised, with many numbers and
# separators between them. On the other half of the words p is under 0.01 for 0.008, 0.011, 0.011 and 0.010 of such tokens, and for at most 0.009
# of tokens of mixed styles; of random tokens of 32 characters for 0.97, 0.93, 1.00 and 1.00.
NULL = {
    "hex": (16, (0.109, 0.339), (0.200, 0.376), (0.486, 0.797), 2.188),
    "base32": (32, (0.039, 0.098), (0.087, 0.243), (0.211, 0.842), 1.716),
    "alphanumeric": (62, (0.033, 0.081), (0.263, 0.209), (0.451, 1.072), 1.774),
    "base64": (64, (0.028, 0.074), (0.307, 0.246), (0.456, 0.929), 1.775),
}


def normal_cdf(z: Column) -> Column:
    """Standard normal distribution function by a rational approximation with error under 1e-7."""
    x = F.abs(z) / 1.4142135623730951
    t = 1.0 / (1.0 + 0.3275911 * x)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    erf = 1.0 - poly * F.exp(-x * x)
    return F.when(z >= 0, 0.5 * (1 + erf)).otherwise(0.5 * (1 - erf))


def total(values: Column, of: Callable[[Column], Column] = lambda x: x) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + of(x))


def neighbours(values: Column) -> Column:
    """Pairs (a, b) of adjacent elements."""
    return F.arrays_zip(F.slice(values, 1, F.size(values) - 1).alias("a"), F.slice(values, 2, F.size(values) - 1).alias("b"))


def battery(token: Column) -> Column:
    """P-value of a token under the null that it is structured text of its encoding; linear in its length.

    Each test's deviate is positive where the token looks more random than structured text of its encoding and
    is cut at CAP, so that no test decides alone: alternating classes pass the runs test but fail the serial one.
    Their sum over its spread on structured text is a normal deviate (Stouffer's rule for tests that depend on each other).
    """
    kind = lambda c: F.when(c.rlike("[0-9]"), 0).when(c.rlike("[a-z]"), 1).when(c.rlike("[A-Z]"), 2).otherwise(3)
    of = lambda i: encoding(token, [F.lit(float(v)) for v in i])
    held = list(NULL.values())
    facts = {"k": of([x[0] for x in held]), "spread": of([x[4] for x in held])}
    for name, at in (("u", 1), ("r", 2), ("s", 3)):
        facts |= {f"{name}_mean": of([x[at][0] for x in held]), f"{name}_sd": of([x[at][1] for x in held])}

    def uniformity(chars: Column, k: Column, n: Column) -> Column:
        """Chi-squared over the alphabet, as the chance that two characters agree beyond that of uniform draws."""
        squares = total(F.array_distinct(chars), lambda c: F.pow(F.size(F.filter(chars, lambda x: x == c)).cast("double"), F.lit(2.0)))
        return (squares - n) / (n * (n - 1.0)) - 1.0 / k

    def runs(classes: Column, n: Column) -> Column:
        return F.size(F.filter(neighbours(classes), lambda p: p["a"] != p["b"])).cast("double") / (n - 1.0)

    def serial(codes: Column, n: Column) -> Column:
        centred = lambda m: F.transform(codes, lambda x: x - m)
        ratio = lambda c: F.try_divide(total(neighbours(c), lambda p: p["a"] * p["b"]), total(c, lambda x: x * x))
        return F.abs(F.coalesce(let(let(total(codes) / n, centred), ratio), F.lit(1.0)))

    def joint(t: Column) -> Column:
        chars, n = t["chars"], F.size(t["chars"]).cast("double")
        cut = lambda z: F.greatest(F.lit(-CAP), F.least(F.lit(CAP), z))
        deviate = lambda name, value, sign: cut(sign * (value - t[f"{name}_mean"]) * F.sqrt(n) / t[f"{name}_sd"])
        u = deviate("u", uniformity(chars, t["k"], n), -1.0)
        r = deviate("r", let(F.transform(chars, kind), lambda c: runs(c, n)), 1.0)
        s = deviate("s", let(F.transform(chars, lambda c: F.ascii(c).cast("double")), lambda c: serial(c, n)), -1.0)
        return 1.0 - normal_cdf((u + r + s) / t["spread"])

    return let(F.struct(F.split(token, "").alias("chars"), *[v.alias(k) for k, v in facts.items()]), joint)


def encoding(token: Column, values: list[Column]) -> Column:
    """The value of the token's narrowest alphabet, in the order of NULL."""
    hex_, base32, letters, base64 = values
    return F.when(token.rlike("^[0-9a-f]+$"), hex_).when(token.rlike("^[A-Z2-7]+$"), base32).when(token.rlike("^[A-Za-z0-9]+$"), letters).otherwise(base64)


def discoveries(spans: Column) -> Column:
    """Spans kept by the length-weighted Benjamini-Hochberg step over one document's candidates."""
    tested = F.transform(spans, lambda s: F.struct(battery(s["hit"]).alias("p"), F.length(s["hit"]).cast("double").alias("n"), s.alias("s")))

    def weighted(t: Column) -> Column:
        mean = total(t, lambda x: x["n"]) / F.size(t)
        return let(mean, lambda m: F.array_sort(F.transform(t, lambda x: F.struct((x["p"] * m / x["n"]).alias("q"), x["s"].alias("s")))))

    def keep(r: Column) -> Column:
        passed = F.transform(r, lambda x, i: F.when(x["q"] <= ALPHA * (i + 1) / F.size(r), i + 1).otherwise(0))
        return let(F.array_max(passed), lambda cut: F.transform(F.slice(r, 1, cut), lambda x: x["s"]))

    return F.when(F.size(spans) == 0, spans).otherwise(let(let(tested, weighted), keep))


def find_secrets(docs: DataFrame) -> DataFrame:
    """doc_id, and the arrays assign, access, hex, random of (kind, start, end, hit); one row a row.

    ``random`` holds tokens kept by the battery that no base span overlaps. Null and empty texts give
    empty arrays; repeated rows stay as they are; other columns of ``docs`` are not looked at.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    raw = docs.select(
        "doc_id",
        F.filter(find_spans(text, "assign", ASSIGN), lambda s: F.length(F.regexp_extract(s["hit"], ASSIGN, 2)) >= 6).alias("assign"),
        find_spans(text, "access", ACCESS).alias("access"),
        find_spans(text, "hex", HEX).alias("hex"),
        find_spans(text, "random", RANDOM).alias("candidates"),
    )
    base = F.concat("assign", "access", "hex")
    alone = F.filter("candidates", lambda s: ~F.exists(base, lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))
    return raw.select("doc_id", "assign", "access", "hex", alone.alias("candidates")).select(
        "doc_id", "assign", "access", "hex", discoveries(F.col("candidates")).alias("random")
    )


def secrets_report(docs: DataFrame) -> DataFrame:
    """One row a document: counts of the base kinds, digest of the base spans, all spans."""
    base = by_start(F.concat("assign", "access", "hex"), KINDS)
    return find_secrets(docs).select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS[:3]],
        F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"),
        joined(by_start(F.concat("assign", "access", "hex", "random"), KINDS)).alias("spans"),
        F.size("random").cast("long").alias("n_random"),
    )
