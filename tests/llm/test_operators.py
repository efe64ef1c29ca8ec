import hashlib
import random
import re
from collections import defaultdict

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from overlapcount.llm import decontaminate, edit_prints, language_id, line_dedup, mixing, oracles, quality, toxicity, words
from overlapcount.llm.folds import fold

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Each operator must take these: nulls, empty, long, tied and repeated rows.
ODD = [
    (None, None, None, None, None), (1, None, "en", "a", None), (2, "", "en", None, 0), (3, "\n\n", None, "a", 2), (4, "x" * 200_000, "en", "a", 200_000),
    (5, "same text here", "en", "b", 14), (5, "same text here", "en", "b", 14), (6, "same text here", "de", "b", 14), (None, "é漢𝔘 \u0001", "fr", "b", 5),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(None, 1, 1), (1, None, None), (2, 1, 0), (5, 0, 1), (5, 1, 0), (77, 1, 1)], "doc_id long, quality int, toxic int")


def clashing(df, names):
    return df.withColumns({n: F.lit("clash") for n in names})


# --- words ---------------------------------------------------------------------------------------------


def test_word_and_window_hashes():
    rng = random.Random(2)
    texts = ["".join(rng.choice(["a", "B", "7", " ", ".", "é", "\n", "-"]) for _ in range(rng.randint(0, 60))) for _ in range(80)] + ["", "abc", "ABC abc"]
    data = [t.encode() for t in texts]
    offsets = np.cumsum([0, *map(len, data)])
    got = words.Words(np.frombuffer(b"".join(data), np.uint8), offsets)
    spelled = [(i, w) for i, t in enumerate(texts) for w in re.findall("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))]
    assert [(int(r), got.spelled(i, 1).decode()) for i, r in enumerate(got.row)] == spelled
    by = defaultdict(set)
    for h, (_, w) in zip(got.hash.tolist(), spelled, strict=True):
        by[w].add(h)
    assert all(len(x) == 1 for x in by.values()) and len({h for x in by.values() for h in x}) == len(by)
    at, hashes = got.windows(3)
    seen = {}
    for a, h in zip(at.tolist(), hashes.tolist(), strict=True):
        assert len({r for r, _ in spelled[a : a + 3]}) == 1
        assert seen.setdefault(tuple(w for _, w in spelled[a : a + 3]), h) == h
    assert len(set(seen.values())) == len(seen)


# --- line deduplication ----------------------------------------------------------------------------------


def plain_lines(rows, min_chars=40, min_docs=5):
    strip = " \t\n\x0b\x0c\r"
    key = lambda line: re.sub("[A-Z]", lambda m: m[0].lower(), line.strip(strip))
    holders = defaultdict(set)
    for n, (i, t) in enumerate(rows):
        for line in (t or "").split("\n"):
            if len(key(line)) >= min_chars:
                holders[key(line)].add((line_dedup.LEAST if i is None else i, n))
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        own = line_dedup.LEAST if i is None else i
        kept = [x for x in lines if len(holders.get(key(x), ())) < min_docs or own >= max(holders[key(x)])[0]]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("max_bytes", [line_dedup.MAX_BYTES, 0])
def test_lines_against_plain_python(spark, max_bytes):
    rng = random.Random(7)
    pool = ["License line number %d that many documents repeat" % i for i in range(12)] + ["short", "", "  \tPadded LICENSE line, longer than forty points\r", "padded license line, longer than forty points"]
    rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(0, 9)))) for i in range(60)]
    rows += [(59, rows[59][1]), (None, pool[0]), (None, None), (70, None), (71, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    out = line_dedup.drop_lines(clashing(docs, ["kept"]), max_bytes=max_bytes, texts=False)
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.kept_sha256) for r in out.collect()), key=repr) == plain_lines(rows)


def test_perfect_hash_is_minimal_and_rejects_most_strangers():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**63, 5000).astype(np.uint64))
    mph = line_dedup.PerfectHash.load(*line_dedup.PerfectHash(keys).dump())
    assert sorted(mph.find(keys).tolist()) == list(range(len(keys)))
    assert line_dedup.PerfectHash(keys[:0]).find(keys[:3]).tolist() == [-1, -1, -1]
    assert len(line_dedup.shard_of([xxhash.xxh3_128_digest(b"x")], 7)) == 1


def test_lines_keep_columns_and_nulls(odd):
    out = line_dedup.dedup_lines(odd)
    assert out.columns == odd.columns and out.count() == len(ODD)
    assert out.filter("text IS NULL").count() == 2
    assert line_dedup.dedup_lines(odd.limit(0)).count() == 0


# --- decontamination -------------------------------------------------------------------------------------


@pytest.mark.parametrize("max_bytes", [decontaminate.MAX_BYTES, 2000])
def test_benchmark_hits_against_sql(spark, sf, max_bytes):
    docs, bench = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    extra = spark.createDataFrame([(9001, "two words", None), (9002, "TWO, words! two words", None), (9003, None, None), (9004, "..", None)], "doc_id long, text string, lang string")
    docs = docs.select("doc_id", "text", "lang").union(extra)
    bench = bench.select("item_id", "text").union(spark.createDataFrame([(777, "Two words"), (778, None), (779, "--"), (780, "Two words")], "item_id long, text string"))
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    con.register("benchmark", bench.toPandas())
    want = sorted(con.sql(oracles.OP7).df()[["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"]].itertuples(index=False, name=None))
    got = decontaminate.contamination_report(docs, bench, max_bytes=max_bytes).collect()
    assert sorted((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got) == want


def test_spans_and_documents_go(spark):
    passage = " ".join(f"w{i}" for i in range(14))
    docs = clashing(spark.createDataFrame([(1, f"Before. {passage}! After"), (2, "clean words only"), (3, None)], "doc_id long, text string"), ["hit", "n_words"])
    bench = spark.createDataFrame([(1, passage.upper())], "item_id long, text string")
    assert sorted(r.doc_id for r in decontaminate.decontaminate(docs, bench).collect()) == [2, 3]
    assert {r.doc_id: r.text for r in decontaminate.decontaminate(docs.drop("hit", "n_words"), bench, "spans").collect()} == {1: "Before. ! After", 2: "clean words only", 3: None}
    assert decontaminate.decontaminate(docs, bench.limit(0)).count() == 3
    with pytest.raises(ValueError):
        decontaminate.decontaminate(docs, bench, "all")


def test_odd_rows_in_decontamination(odd, spark):
    bench = spark.createDataFrame([(None, "same text here")], "item_id long, text string")
    got = decontaminate.contamination_report(odd, bench).collect()
    assert len(got) == len(ODD) and sum(r.contaminated for r in got) == 3 and {r.n_items for r in got} == {0}


# --- language --------------------------------------------------------------------------------------------


def test_suffix_automaton_and_parse_against_plain_search():
    rng = random.Random(3)
    texts = {"xx": "".join(rng.choice("abc ") for _ in range(300)), "yy": "".join(rng.choice("bcd ") for _ in range(300))}
    parser = language_id.CrossParser(texts)
    samples = ["".join(rng.choice("abcdé .1") for _ in range(rng.randint(0, 90))) for _ in range(60)]
    codes = [parser.symbols.encode(t) for t in samples]
    got = parser.phrases(codes)
    for i, code in enumerate(codes):
        for j, name in enumerate(parser.languages):
            known, at, n, want = bytes(parser.symbols.encode(texts[name])), 0, len(code), 0
            while at < n:
                size = 0
                while at + size < n and bytes(code[at : at + size + 1]) in known:
                    size += 1
                at, want = at + max(1, size), want + 1
            assert got[i, j] == want


def test_language_held_out_accuracy_and_odd_rows(spark, sf, odd):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = language_id.labelled_texts(docs, fold("doc_id", 5) != 0)
    out = language_id.identify(docs.select("doc_id", "text", "lang"), texts).filter(fold("doc_id", 5) == 0)
    right = out.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert right >= 0.97
    got = language_id.identify(clashing(odd, ["score"]), texts).collect()
    assert len(got) == len(ODD) and all((r.lang_pred == "und") == (not r.text or not any(c.isalpha() for c in r.text)) for r in got)
    assert all(0 <= r.score <= 1 for r in got)
    assert {r.lang_pred for r in language_id.identify(odd, language_id.labelled_texts(odd.limit(0), F.lit(True))).collect()} == {"und"}


def test_every_language_and_every_letter_counts(spark):
    rng = random.Random(6)
    sets = {f"l{k:03d}": [chr(0x4E00 + 12 * k + i) for i in range(12)] for k in range(150)}
    say = lambda k, n: "".join(rng.choice(sets[k]) for _ in range(n))
    rows = [(i, say(k, 200), k) for i, k in enumerate(sets)]
    texts = language_id.labelled_texts(spark.createDataFrame(rows, "doc_id long, text string, lang string"), F.lit(True))
    assert sorted(texts) == sorted(sets)
    docs = spark.createDataFrame([(k, say(k, 60)) for k in sets], "lang string, text string")
    assert all(r.lang == r.lang_pred for r in language_id.identify(docs, texts).collect())
    symbols = language_id.CrossParser(texts).symbols
    assert len({symbols.encode(c).tobytes() for letters in sets.values() for c in letters}) == 1800


# --- quality and toxicity --------------------------------------------------------------------------------


def auc(y, s):
    rank = np.argsort(np.argsort(s)) + 1
    n1, n0 = (y == 1).sum(), (y == 0).sum()
    return (rank[y == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * n0)


def test_quality_held_out(spark, odd, labels):
    d = "/root/testdata/sf0.01"
    docs, marks = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    model = quality.fit(docs, marks, fold("doc_id", 3) != 1)
    rows = quality.score(docs.select("doc_id", "text"), model).join(marks, "doc_id").filter(fold("doc_id", 3) == 1).select("quality", "score").toPandas()
    assert auc(rows.quality.to_numpy(), rows.score.to_numpy()) > 0.93
    for m in (model, quality.fit(odd, labels, F.lit(True)), quality.fit(odd, labels.limit(0), F.lit(True))):
        got = quality.score(clashing(odd, ["score"]), m).collect()
        assert len(got) == len(ODD) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
        assert quality.score(odd.limit(0), m).count() == 0


def test_grams_are_the_distinct_byte_ngrams():
    texts = [b"", b"a", b"abab", "é!".encode()]
    grams = quality.Grams(np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)]))
    assert [len(grams.of(i)) for i in range(4)] == [len({t[i : i + n] for n in range(1, 5) for i in range(len(t) - n + 1)}) for t in texts]


def test_toxicity_held_out(spark, odd, labels):
    d = "/root/testdata/sf0.1"
    docs, marks = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    linear, model = toxicity.fit(docs, marks, fold("doc_id", 5) != 0)
    rows = toxicity.score(docs.select("doc_id", "text"), linear).join(marks, "doc_id").filter(fold("doc_id", 5) == 0).select("toxic", "score", "predicted").toPandas()
    y, s = rows.toxic.to_numpy(), rows.score.to_numpy()
    assert auc(y, s) > 0.95
    assert rows.predicted[y == 1].mean() > 0.85 and rows.predicted[y == 0].mean() < 0.01
    assert ((model.weight > 0) & (model.weight <= 1)).all()
    for m in (linear, toxicity.fit(odd, labels, F.lit(True))[0], toxicity.fit(odd, labels.limit(0), F.lit(True))[0]):
        got = toxicity.score(clashing(odd, ["score"]), m).collect()
        assert len(got) == len(ODD) and all(0 <= r.score <= 1 for r in got)
        assert toxicity.drop_toxic(clashing(odd, ["score"]), m).columns == clashing(odd, ["score"]).columns


def test_label_model_finds_good_and_correlated_voters():
    rng = np.random.default_rng(0)
    y = rng.random(4000) < 0.3
    flip = lambda right: np.where(rng.random(4000) < right, y, ~y)
    a, b, c = flip(0.9), flip(0.85), flip(0.6)
    table = np.stack([a, a, b, c], 1) * 2 - 1
    model = toxicity.LabelModel(table)
    assert model.weight[0] < model.weight[2] and model.weight[1] < model.weight[2]
    assert ((model.posterior(table) > 0.5) == y).mean() > 0.85


# --- edit fingerprints -----------------------------------------------------------------------------------


def plain_print(text):
    """The walk step by step, then its samples."""
    walk = edit_prints.Walk()
    symbols = walk.symbols(text).tolist()
    level = max(0, len(symbols) - 1).bit_length()
    steps, i, j = {}, 0, 0
    while i < len(symbols):
        for k in range(walk.wait[symbols[i]][j % edit_prints.PERIOD]):
            steps[j + k] = symbols[i]
        j += walk.wait[symbols[i]][j % edit_prints.PERIOD]
        i += 1
    say = lambda k: "".join(edit_prints.DIGITS[steps[p]] if p in steps else "." for p in walk.steps(max(0, k)).tolist())
    return f"{level:02d}{say(level)}{say(level - 1)}"


@pytest.mark.parametrize("parts", [1, 5])
def test_edit_report_against_plain_python(spark, sf, parts):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").filter("n_chars < 4000").limit(50).collect()]
    rows += [(10_000, None), (10_001, ""), (10_002, "é漢𝔘abc"), (-5, "first of all")]
    got = {r.doc_id: r for r in edit_prints.edit_report(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), parts).collect()}
    order = sorted(rows)
    assert len(got) == len(rows)
    for (i, t), (_, after) in zip(order, [*order[1:], order[0]], strict=True):
        t, after = t or "", after or ""
        edited = t[: len(t) - len(t) // 4] + after[: len(t) // 4]
        r = got[i]
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == (plain_print(t), plain_print(edited))
        assert r.near_edited == edit_prints.likeness(r.fingerprint, r.edited_fingerprint)
        assert r.near_next == edit_prints.likeness(r.fingerprint, plain_print(after))


def test_edit_report_tells_edits_from_strangers(spark, sf):
    got = edit_prints.edit_report(spark.read.parquet(f"{sf}/documents.parquet").filter("n_chars > 300")).toPandas()
    assert got.near_edited.mean() > 0.7 and got.near_next.mean() < 0.3


def test_edit_classes_and_odd_rows(spark, odd):
    rng = random.Random(4)
    base = ["".join(rng.choice("abcdefghijklmnop qrst") for _ in range(900)) for _ in range(12)]
    rows = [(i, t) for i, t in enumerate(base)]
    for i, t in enumerate(base[:6]):
        at = rng.randrange(400, 800)
        rows.append((100 + i, t[:at] + "XYZ" + t[at + 1 :]))
    rows.append((200, base[0]))
    got = {r.doc_id: r.class_id for r in edit_prints.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i] == i for i in range(12)) and all(got[100 + i] == i for i in range(6)) and got[200] == 0
    assert edit_prints.edit_report(odd).count() == len(ODD) and edit_prints.edit_report(odd.limit(0)).count() == 0
    prints = {r.fingerprint for r in edit_prints.edit_report(odd).filter("doc_id IN (5, 6)").collect()}
    assert len(prints) == 1


def test_edit_links_behind_an_unlike_first_member(spark):
    rng = random.Random(4)
    chars = lambda n: "".join(rng.choice("abcdefghij") for _ in range(n))
    base, texts = chars(1500), []
    for k in range(0, 1500, 50):  # smaller ids share a part of the text each, and are not alike
        texts.append(chars(k) + base[k : k + 400] + chars(max(0, 1100 - k)))
    texts += [base, base[:700] + "z" + base[701:], base[:200] + "yy" + base[202:]]
    rows = [(i, t) for i, t in enumerate(texts)] + [(None, base[:900] + "x" + base[901:])]
    prints = [edit_prints.Walk().fingerprint(t) for _, t in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if edit_prints.likeness(prints[i], prints[j]) >= 0.8 and root[i] != root[j]:
                root = [min(root[i], root[j]) if r in (root[i], root[j]) else r for r in root]
    assert len(set(root)) == len(texts) - 2
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for cap in (4096, 4):
        got = sorted((r.doc_id is None, r.doc_id or 0, r.class_id) for r in edit_prints.near_duplicates(docs, cap=cap).collect())
        assert got == sorted((i is None, i or 0, r) for (i, _), r in zip(rows, root, strict=True))


# --- mixing ----------------------------------------------------------------------------------------------


def test_budgets_pour_shortages_to_siblings_before_ancestors():
    tokens = {("w", "en", "a"): 100, ("w", "en", "b"): 1000, ("w", "de", "a"): 1000, ("b", "en", "a"): 50, ("b", "en", "z"): 10}
    weight = {("w",): 0.5, ("b",): 0.5, ("w", "en"): 0.5, ("w", "de"): 0.5, ("w", "en", "a"): 0.9, ("w", "en", "b"): 0.1, ("w", "de", "a"): 1.0, ("b", "en"): 1.0, ("b", "en", "a"): 1.0}
    got = mixing.budgets(tokens, lambda n: weight.get(n, 0.0), 800)
    # b gives 50 at most, the rest goes to w; of en's 375 leaf a gives 100, its sibling b the rest
    assert got == {("w", "en", "a"): 100, ("w", "en", "b"): 275, ("w", "de", "a"): 375, ("b", "en", "a"): 50, ("b", "en", "z"): 0}
    more = mixing.budgets(tokens, lambda n: weight.get(n, 0.0), 800, max_epochs=3.0)
    assert more[("b", "en", "a")] == 150 and sum(more.values()) == pytest.approx(800)
    assert sum(mixing.budgets(tokens, lambda n: weight.get(n, 0.0), 10**9).values()) == 2150


def plain_mix(rows, given, seed=42):
    out = {}
    by = defaultdict(list)
    for i, text, lang, source, _ in rows:
        by["text", lang or "unknown", source or "unknown"].append((i, len((text or "").split())))
    for leaf, own in by.items():
        n = sum(t for _, t in own)
        whole = int(given[leaf] // n) if n else 0
        rest, total = given[leaf] - whole * n, 0
        for _, i, t in sorted((hashlib.sha256(f"{seed}|{whole}|{i}".encode()).hexdigest(), i, t) for i, t in own):
            copies = whole + (total < rest)
            total += t
            if copies:
                out[i] = copies
    return out


@pytest.mark.parametrize(("share", "epochs"), [(0.6, 1.0), (1.7, 2.5)])
def test_mix_against_plain_python(spark, share, epochs):
    rng = random.Random(8)
    rows = [(i, "word " * rng.randint(1, 30), rng.choice(["en", "de"]), rng.choice(["a", "a", "b", None]), 1) for i in range(300)]
    weights = {("text", "en"): 0.3, ("text", "de"): 0.7}
    got = {r.doc_id: r.copies for r in mixing.mix(clashing(spark.createDataFrame(rows, DOCS), ["copies"]), weights, share, epochs).collect()}
    sizes = defaultdict(int)
    for _, t, lang, source, _ in rows:
        sizes["text", lang, source or "unknown"] += len(t.split())
    held = mixing.capacities(sizes, 1.0)
    given = mixing.budgets(sizes, lambda n: weights.get(n, held[n]), share * held[()], epochs)
    assert got == plain_mix(rows, given)


def test_mix_of_odd_rows(odd):
    got = mixing.mix(odd, share=1.0).collect()
    assert 0 < len(got) <= len(ODD) and mixing.mix(odd.limit(0)).count() == 0


def test_mix_spreads_rows_without_an_id(spark):
    rows = [(None, f"w{i} " * 3, "en", "a", 1) for i in range(200)] + [(None, "same words here", "en", "a", 1)] * 40
    got = mixing.mix(spark.createDataFrame(rows, DOCS), share=0.5).collect()
    taken = sum(r.n_tokens for r in got)
    # half of 720 tokens, and at most the one group of equal rows beyond
    assert 360 <= taken <= 360 + 120 and sum(r.text == "same words here" for r in got) in (0, 40)


def test_lines_of_many_shards_are_probed_where_they_lie(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "SHARD_KEYS", 5)
    monkeypatch.setattr(line_dedup, "PROBES", 30)
    rng = random.Random(4)
    lines = [f"line {i} " + "x" * 40 for i in range(60)]
    rows = [(i, "\n".join([lines[0], *rng.sample(lines, 5), f"own {i}"])) for i in range(120)] + [(None, lines[0])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    plans = [sorted(tuple(r) for r in line_dedup.drop_lines(docs, max_bytes=b, texts=False).select("doc_id", "n_dropped", "kept_sha256").fillna(-1).collect()) for b in (line_dedup.MAX_BYTES, 0)]
    assert plans[0] == plans[1] and sum(r[1] for r in plans[0]) > 500
