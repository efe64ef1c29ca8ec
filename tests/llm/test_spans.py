import random
import re

import pytest
from pyspark.sql import functions as F

from overlapcount.llm import pii, secret_scan

from . import brute_spans as brute

PIECES = ["a@b.c", "@", ".", "-", " ", "+1", "4111 1111 1111 1111", "1.2.3.4", "999.1.1.1", "é", "漢", "\u0001", "token", "SECRET", '"', "=", ":", "api_key", "AKIA",
          "ABCD1234EFGH5678", "0123456789abcdef", "DE89370400440532013000", "(", ")", "x", "7", "\n", "𝔘", "078-05-1120", "ssn", "Password", "passwd:"]


@pytest.fixture(scope="module")
def texts(sf):
    import pyarrow.parquet as pq

    rng = random.Random(5)
    rows = ["".join(rng.choice(PIECES) for _ in range(rng.randint(0, 40))) for _ in range(600)]
    rows += [None, "", "1" * 60_000, "1 " * 30_000, "a" * 60_000, "a." * 30_000 + "@", "token" + " " * 50_000, "1.2.3.4 " * 3_000, "token: token: abcdefgh", "a@b.c.@d.e"]
    return rows + pq.read_table(f"{sf}/documents.parquet")["text"].to_pylist()


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate(texts)], "doc_id long, text string, kind string, spans int").repartition(8)


def parts(spans):
    return [(k, int(a), int(b)) for k, a, b in (s.split(":") for s in spans.split(",") if s)]


def test_pii_against_plain_python(spark, texts):
    got = {r.doc_id: r for r in pii.pii_report(frame(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        want = brute.pii(t)
        assert [s for s in parts(got[i].spans) if s[0] in pii.KINDS[:4]] == want, (i, t and t[:200])
        assert got[i].base_sha256 == brute.digest(want)
        assert got[i].n_email == sum(s[0] == "email" for s in want)


def test_secrets_against_plain_python(spark, texts):
    got = {r.doc_id: r for r in secret_scan.secrets_report(frame(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        want = brute.secrets(t)
        assert [s for s in parts(got[i].spans) if s[0] != "random"] == want, (i, t and t[:200])
        assert got[i].base_sha256 == brute.digest(want)


def test_checksums(spark):
    row = spark.range(1).select(
        pii.luhn(F.lit("4111111111111111")).alias("a"), pii.luhn(F.lit("4111111111111112")).alias("b"),
        pii.mod97(F.lit("DE89370400440532013000")).alias("c"), pii.mod97(F.lit("DE88370400440532013000")).alias("d"),
    ).first()
    assert tuple(row) == (True, False, True, False)


def test_battery_tells_random_tokens_from_words(spark):
    rng = random.Random(1)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    keys = ["".join(rng.choice(alphabet) for _ in range(40)) for _ in range(50)]
    plain = [f"the_release_of_the_internationalisation_version_{i}" for i in range(50)]
    rows = secret_scan.secrets_report(frame(spark, [f"see {k} here" for k in keys + plain])).orderBy("doc_id").collect()
    assert sum(r.n_random for r in rows[:50] if re.search("[0-9]", keys[r.doc_id])) >= 45
    assert sum(r.n_random for r in rows[50:]) == 0


def test_empty_table_and_null_ids(spark):
    docs = spark.createDataFrame([(None, "a@b.c"), (None, "a@b.c"), (1, None)], "doc_id long, text string")
    assert sorted(r.n_email for r in pii.pii_report(docs).collect()) == [0, 1, 1]
    assert secret_scan.secrets_report(docs.limit(0)).count() == 0 == pii.pii_report(docs.limit(0)).count()


def test_redaction(spark):
    docs = spark.createDataFrame([(1, "mail a@b.c now, call +1 555 123 4567", "k")], "doc_id long, text string, found string")
    row = pii.redact(docs.withColumn("found", F.lit(1)).drop("found")).first()
    assert row.text == "mail <email> now, call <phone>"


def test_redaction_keeps_each_text_with_its_own_spans(spark):
    rows = [(i % 7, None if i % 11 == 0 else f"{'x' * i} a{i}@b.c end{i}", i) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, found int").repartition(6)
    for r in pii.redact(docs).collect():
        assert r.text == (None if r.found % 11 == 0 else f"{'x' * r.found} <email> end{r.found}")


def plain_battery(token):
    """The p-value by plain arithmetic."""
    import math
    from collections import Counter

    name = "hex" if re.fullmatch("[0-9a-f]+", token) else "base32" if re.fullmatch("[A-Z2-7]+", token) else "alphanumeric" if re.fullmatch("[A-Za-z0-9]+", token) else "base64"
    k, *nulls, spread = secret_scan.NULL[name]
    n, counts = len(token), Counter(token)
    kinds = ["d" if c.isdigit() else "l" if c.islower() else "u" if c.isupper() else "o" for c in token]
    codes = [ord(c) for c in token]
    mean = sum(codes) / n
    spread2 = sum((c - mean) ** 2 for c in codes)
    serial = abs(sum((a - mean) * (b - mean) for a, b in zip(codes, codes[1:], strict=False)) / spread2) if spread2 else 1.0
    seen = [sum(v * (v - 1) for v in counts.values()) / (n * (n - 1)) - 1 / k, sum(a != b for a, b in zip(kinds, kinds[1:], strict=False)) / (n - 1), serial]
    deviates = [sign * (x - m) * math.sqrt(n) / s for x, (m, s), sign in zip(seen, nulls, (-1, 1, -1), strict=True)]
    return math.erfc(sum(max(-4.0, min(4.0, z)) for z in deviates) / spread / math.sqrt(2)) / 2


ALPHABETS = {"hex": "0123456789abcdef", "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "alphanumeric": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"}
ALPHABETS["base64"] = ALPHABETS["alphanumeric"] + "+/"


def structured(rng, words):
    """An identifier: each has its own shares of separators, numbers and capitals."""
    parts, sep, number, capital = [], rng.uniform(0, 0.7), rng.uniform(0.1, 0.5), rng.choice([0, 0.3, 1])
    size = rng.randint(22, 44)
    while sum(map(len, parts)) < size:
        word = rng.choice(words).lower()
        parts.append(word.capitalize() if rng.random() < capital else word)
        if rng.random() < number:
            parts.append(str(rng.choice([rng.randint(0, 99), rng.randint(1990, 2026)])))
        if rng.random() < sep:
            parts.append(rng.choice("_-/"))
    return "".join([*parts, "7"])


def test_battery_against_plain_arithmetic_and_false_discoveries(spark, sf):
    rng = random.Random(31)
    texts = [r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    words = sorted({w for t in texts for w in re.findall("[A-Za-z]{3,12}", t)})
    plain = [structured(rng, words) for _ in range(400)]
    drawn = [(name, "".join(rng.choice(a) for _ in range(rng.choice([24, 32, 40])))) for name, a in ALPHABETS.items() for _ in range(60)]
    tokens = plain + [t for _, t in drawn] + ["a1b2c3d4" * 4, "abcdefgh12345678ijklmnop"]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(tokens)], "i int, t string").select("i", secret_scan.battery(F.col("t")).alias("p")).collect()
    p = {r.i: r.p for r in rows}
    assert all(abs(p[i] - plain_battery(t)) < 1e-6 for i, t in enumerate(tokens))
    # the null holds its level on structured tokens, and random ones stand out in each encoding
    assert sum(p[i] < 0.05 for i in range(400)) <= 0.08 * 400
    for name in ALPHABETS:
        own = [p[400 + i] for i, (n, _) in enumerate(drawn) if n == name]
        assert sum(x < 0.01 for x in own) >= 0.85 * len(own), name
    assert p[len(tokens) - 2] > 0.01 and p[len(tokens) - 1] > 0.01
    # planted among structured tokens, one document each: few of the discoveries are false
    docs, planted = [], set()
    for i in range(120):
        secret = "".join(rng.choice(ALPHABETS["base64"][:62]) for _ in range(32)) + "9a"
        planted.add((i, secret))
        docs.append((i, " . ".join([*rng.sample(plain, 6), secret])))
    found = spark.createDataFrame(docs, "doc_id long, text string")
    hits = [(r.doc_id, s["hit"]) for r in secret_scan.find_secrets(found).collect() for s in r.random]
    true = sum(h in planted for h in hits)
    assert true >= 0.95 * len(planted) and len(hits) - true <= 0.03 * len(hits)
