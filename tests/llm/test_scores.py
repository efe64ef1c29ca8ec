"""Predictions and scores against plain Python, from a fixture that plain Python can go through."""

import math
import random
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from overlapcount.llm import quality, queries, toxicity
from overlapcount.llm.folds import fold

WORDS = {"en": "the house and a river with some trees under rain".split(), "de": "das haus und ein fluss mit vielen bäumen im regen".split(), "el": "το σπίτι και ένα ποτάμι με δέντρα στη βροχή".split()}
NASTY = "vile scum filth hate".split()


def drawn(seed=3, n=90):
    rng = random.Random(seed)
    docs, labels = [], []
    for i in range(n):
        lang = rng.choice(list(WORDS))
        bad = rng.random() < 0.4
        text = " ".join(rng.choice(WORDS[lang] + (NASTY if bad else [])) for _ in range(rng.randint(1, 25)))
        docs.append((i, rng.choice([text, text + "!  42", text.upper()]), None if i % 11 == 0 else lang, "s", len(text)))
        labels.append((i, int(not bad), int(bad)))
    docs += [(n, None, "en", "s", None), (n + 1, "", "de", "s", 0), (n + 2, " 12 .. ", "en", "s", 7), (5, docs[5][1], docs[5][2], "s", 1)]
    return docs, labels


def remainder(doc_id, parts):
    return zlib.crc32(str(doc_id).encode()) % parts


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    docs, labels = drawn()
    folder = str(tmp_path_factory.mktemp("scores"))
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder, docs, labels


def spelled(text, known):
    """Letters in lower case (one sign for all unknown ones), a run of anything else as one blank."""
    out = ""
    for c in text:
        sign = (c.lower() if c.lower() in known else "?") if c.isalpha() else " "
        out += "" if sign == " " and out[-1:] == " " else sign
    return out


def phrases(text, learned):
    count = at = 0
    while at < len(text):
        size = 1
        while at + size < len(text) and text[at : at + size + 1] in learned:
            size += 1
        at += size if text[at] in learned else 1
        count += 1
    return count


def test_language_query_against_plain_search(spark, tables):
    folder, docs, _ = tables
    own = defaultdict(list)
    for i, text, lang, *_ in docs:
        if text is not None and lang is not None and remainder(i, 5):
            place = xxhash.xxh64_intdigest(i.to_bytes(8, "little"), 42)
            own[lang].append((place - (1 << 64) * (place >> 63), text))
    raw = {lang: "".join("\n" + t for _, t in sorted(rows)) for lang, rows in own.items()}
    known = {c for t in raw.values() for c in t.lower() if c.isalpha()}
    learned = {lang: spelled(t, known) for lang, t in sorted(raw.items())}
    want = []
    for i, text, *_ in docs:
        code = spelled(text or "", known)
        bits = {lang: max(1, phrases(code, t)) * math.log2(max(2, len(t))) / max(1, len(code)) for lang, t in learned.items()}
        least = min(bits, key=bits.get)
        seen = any(c.isalpha() for c in text or "")
        want.append((i, remainder(i, 5) == 0, least if seen else "und", round(1 / sum((bits[least] / b) ** 4 for b in bits.values()), 9) if seen else 0.0))
    got = queries.queries()["op1_language_id"](spark, folder).collect()
    assert sorted((r.doc_id, r.held_out, r.lang_pred, round(r.score, 9)) for r in got) == sorted(want)


def plain_grams(text, bits=quality.BITS):
    data, out = text.encode(), set()
    for n in range(1, 5):
        for a in range(len(data) - n + 1):
            code = int.from_bytes(data[a : a + n], "big")
            out.add(((code + n * 0x61C88647) * 0x9E3779B1) % (1 << 32) >> (32 - bits))
    return out


def test_quality_query_against_plain_arithmetic(spark, tables):
    folder, docs, labels = tables
    table = lambda name: spark.read.parquet(f"{folder}/{name}.parquet")
    model = quality.fit(table("documents"), table("labels"), fold("doc_id", 3) != 1)
    marks = {i: q for i, q, _ in labels if remainder(i, 3) != 1}
    rows = [(plain_grams(t or ""), marks[i]) for i, t, *_ in docs if i in marks]
    size = [sum(y == c for _, y in rows) for c in (0, 1)]
    for g in sorted({g for own, _ in rows for g in own})[::37]:
        share = [(1 + sum(g in own and y == c for own, y in rows)) / (2 + size[c]) for c in (0, 1)]
        assert model.ratio[g] == pytest.approx(math.log(share[1] / share[0]))
    for r in queries.queries()["op3_quality"](spark, folder).collect():
        own = sorted(plain_grams(next(t for i, t, *_ in docs if i == r.doc_id) or ""))
        length = math.sqrt(sum(model.ratio[g] ** 2 for g in own))
        margin = model.bias + (sum(model.ratio[g] * model.weights[g] for g in own) / length if own else 0)
        score = 1 / (1 + math.exp(-(model.shift + model.slope * margin)))
        assert r.score == pytest.approx(score, abs=1e-9) and r.predicted == (r.score >= 0.5) and r.held_out == (remainder(r.doc_id, 3) == 1)


def test_toxicity_scores_are_sums_over_a_documents_terms(tables):
    _, docs, labels = tables
    marks = {i: y for i, _, y in labels}
    part = pa.record_batch({"text": pa.array([t for _, t, *_ in docs], pa.string())})
    sets = [set(np.asarray(s).tolist()) for s in toxicity.term_sets(part)]
    rows = [i for i, d in enumerate(docs) if d[0] in marks]
    model = toxicity.SparseLinear([np.array(sorted(sets[i]), np.uint64) for i in rows], np.array([0.95 if marks[docs[i][0]] else 0.05 for i in rows]))
    weight = dict(zip(model.terms.tolist(), model.weights.tolist(), strict=True))
    assert weight
    want = [1 / (1 + math.exp(-(model.bias + sum(w for t, w in weight.items() if t in own)))) for own in sets]
    assert model.scores(part).tolist() == pytest.approx(want, abs=1e-9)


def test_toxicity_is_fitted_in_a_task(spark, tables, monkeypatch):
    """The driver gets the models and never holds the sample's term sets."""
    folder, docs, labels = tables
    texts, train = {d[0]: d[1] for d in docs}, [(i, y) for i, _, y in labels if remainder(i, 5)]
    sets = toxicity.term_sets(pa.record_batch({"text": pa.array([texts[i] for i, _ in train], pa.string())}))
    counts = {c: sum(y == c for _, y in train) for c in (0, 1)}
    want, votes = toxicity.fitted(sorted({(y, s.tobytes()) for (_, y), s in zip(train, sets, strict=True)}), counts)

    def refuse(*_):
        raise AssertionError("fitted on the driver")

    for name in ("Counted", "mined", "votes"):
        monkeypatch.setattr(toxicity, name, refuse)
    read = lambda t: spark.read.parquet(f"{folder}/{t}.parquet")
    got, model = toxicity.fit(read("documents"), read("labels"), fold("doc_id", 5) != 0)
    assert got.terms.tolist() == want.terms.tolist() and got.weights.tolist() == want.weights.tolist() and got.bias == want.bias
    assert model.log_odds.tolist() == votes.log_odds.tolist()


@pytest.mark.parametrize("name,label,parts,out", [("op3_quality", "quality", 3, 1), ("op6_toxicity", "toxic", 5, 0)])
def test_held_out_labels_and_sources_change_no_score(spark, tables, tmp_path, name, label, parts, out):
    folder, docs, labels = tables
    other = [(i, *((1 - q, 1 - t) if remainder(i, parts) == out else (q, t))) for i, q, t in labels]
    spark.createDataFrame([(*d[:2], "xx", "elsewhere", d[4]) for d in docs], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(other, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = [sorted((r.doc_id, r.held_out, r.score, r.predicted) for r in queries.queries()[name](spark, d).collect()) for d in (folder, str(tmp_path))]
    assert got[0] == got[1] and len(got[0]) == len(docs)
    assert all(held == (remainder(i, parts) == out) for i, held, *_ in got[0])
