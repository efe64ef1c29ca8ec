import random

import numpy as np
import xxhash

from overlapcount.llm import simhash
from overlapcount.llm.components import components


def plain_fingerprint(text):
    words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    for c in "\t\n\x0b\x0c\r":
        words = words.replace(c, " ")
    words = [w for w in words.split(" ") if w]
    if not words:
        return 0
    spelled = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) >= 3 else [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in spelled]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def plain_components(items, linked):
    root = list(range(len(items)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(items)):
        for j in range(i):
            if linked(items[i], items[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(items))]


def clusters(rng, n, flips):
    seeds = [rng.getrandbits(64) for _ in range(max(1, n // 12))]
    out = set()
    while len(out) < n:
        x = rng.choice(seeds)
        for b in rng.sample(range(64), rng.randint(0, flips)):
            x ^= 1 << b
        out.add(x)
    return sorted(out)


def test_fingerprints_and_classes_against_plain_python(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame([(1000, None), (1001, ""), (1002, " \t"), (1003, "One\x0bTWO"), (1004, "one two"), (1004, "one two"), (None, "é")], "doc_id long, text string"))
    rows = docs.collect()
    got = sorted((r.doc_id is None, r.doc_id or 0, r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs).collect())
    prints = [plain_fingerprint(r.text) for r in rows]
    roots = plain_components(prints, lambda a, b: (a ^ b).bit_count() <= 3)
    least = {}
    for r, k in zip(rows, roots, strict=True):
        if r.doc_id is not None:
            least[k] = min(least.get(k, r.doc_id), r.doc_id)
    want = sorted((r.doc_id is None, r.doc_id or 0, f"{p:016x}", least.get(k)) for r, p, k in zip(rows, prints, roots, strict=True))
    assert got == want


def test_index_links_like_brute_force():
    rng = random.Random(3)
    for n, flips in ((1, 0), (2, 1), (60, 4), (400, 6), (900, 3)):
        codes = np.array(clusters(rng, n, flips), np.uint64)
        rng.shuffle(codes)
        group = np.array([rng.randint(0, 2) for _ in range(n)])
        index = simhash.GrayIndex(group, codes)
        left, right = index.links(3)
        assert all((int(index.codes[a]) ^ int(index.codes[b])).bit_count() <= 3 for a, b in zip(left, right, strict=True))
        got = plain_components(list(range(n)), lambda a, b, have=set(zip(left.tolist(), right.tolist(), strict=True)): (a, b) in have or (b, a) in have)
        want = plain_components(list(zip(index.group.tolist(), index.codes.tolist(), strict=True)), lambda a, b: a[0] == b[0] and (a[1] ^ b[1]).bit_count() <= 3)
        assert got == want


def test_cuts_and_blocks_lose_no_link(spark):
    codes = clusters(random.Random(9), 300, 5)
    want = plain_components(codes, lambda a, b: (a ^ b).bit_count() <= 3)
    fps = spark.createDataFrame([(simhash.signed(c),) for c in codes], "fp long")
    for cap, cuts in ((4096, 2), (4, 0), (4, 2)):
        got = {r.node & (2**64 - 1): r.root for r in components(simhash.near_edges(fps, 3, cap, cuts)).collect()}
        mine = {}
        for c, k in zip(codes, want, strict=True):
            mine.setdefault(k, []).append(c)
        for group in mine.values():
            assert len({got.get(c, c) for c in group}) == 1
        assert len({got[c] for c in got}) == sum(len(g) > 1 for g in mine.values())


def test_components_of_a_long_path_and_stars(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, x) for x in range(101, 140)] + [(5, 5)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == dict.fromkeys(range(61), 0) | dict.fromkeys(range(100, 140), 100)
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_dedup_keeps_one_of_near_copies_and_all_others(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    base = [[word() for _ in range(300)] for _ in range(30)]
    rows = [(i, " ".join(w)) for i, w in enumerate(base)]
    for i, w in enumerate(base[:20]):
        for k in range(3):  # up to four changed words leave at least 0.87 of the five-word shingles
            copy = list(w)
            for at in rng.sample(range(300), k + 1):
                copy[at] = word()
            rows.append((100 + 10 * i + k, " ".join(copy)))
    rows += [(0, rows[0][1]), (900, None), (901, "")]
    docs = spark.createDataFrame([(i, t, "x", "y") for i, t in rows], "doc_id long, text string, vertex string, sig string")
    out = simhash.dedup(docs)
    assert out.columns == docs.columns
    assert sorted(r.doc_id for r in out.collect()) == [*range(30), 900]
    assert simhash.dedup(docs.limit(0)).count() == 0


def jaccard(a, b):
    a, b = ({tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (a.split(), b.split()))
    return len(a & b) / len(a | b)


def pairs_at(rng, wanted, n=200):
    """Two texts of n words whose five-word shingles are about ``wanted`` alike: one changed word at a time, far apart."""
    left = [f"w{rng.getrandbits(40):x}" for _ in range(n)]
    right, at = list(left), 3
    while jaccard(" ".join(left), " ".join(right)) > wanted and at < n:
        right[at] = f"w{rng.getrandbits(40):x}"
        at += 6
    return " ".join(left), " ".join(right)


def test_pairs_under_the_bound_are_not_merged(spark):
    rng = random.Random(12)
    texts = [pairs_at(rng, w) for w in (0.70, 0.72, 0.74, 0.76, 0.78) for _ in range(40)]
    assert all(0.65 < jaccard(a, b) < 0.8 for a, b in texts)
    rows = [(2 * i + k, t) for i, pair in enumerate(texts) for k, t in enumerate(pair)]
    got = simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert [r.doc_id for r in got if r.doc_id != r.component_id] == [] and len(got) == len(rows)


def test_no_link_is_lost_behind_unlike_documents(spark):
    rng = random.Random(21)
    texts = [t for w in (0.70, 0.74, 0.78, 0.80, 0.81, 0.83, 0.86) for _ in range(12) for t in pairs_at(rng, w, rng.choice((60, 90, 200)))]
    passage = " ".join(f"p{i}" for i in range(400))  # most texts share long parts and are not alike
    many = passage.split()
    base = [f"b{i}" for i in range(200)]
    for k in range(80):  # versions about 0.7 alike to each other, each with one that is alike
        own = [f"v{k}" if at in (5 + 2 * k % 30, 45 + 3 * k % 40, 95 + 7 * k % 40, 150 + 5 * k % 40) else w for at, w in enumerate(base)]
        twin = [f"t{k}" if at in (20, 60, 120, 180) and w[0] == "b" else w for at, w in enumerate(own)]
        texts += [" ".join(own), " ".join(twin)]
    texts += [" ".join(many[i : i + 150] + [f"q{i}x{j}" for j in range(k)]) for i in range(0, 40, 2) for k in (0, 20, 35)]
    texts += [" ".join(many[:n]) for n in (1, 4, 5, 6, 8, 9, 10)] + ["", " "]
    rng.shuffle(texts)
    sets = [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset() for w in (t.split() for t in texts)]
    want = plain_components(sets, lambda a, b: a == b or 5 * len(a & b) >= 4 * len(a | b))
    assert 10 < len(set(want)) < len(texts)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for cap in (4096, 5):
        got = {r.doc_id: r.component_id for r in simhash.similar_documents(docs, cap=cap).collect()}
        assert [got[i] for i in range(len(texts))] == want


def test_turns_leave_no_garbage_on_the_driver(spark, monkeypatch):
    """Each turn ends with a collection, so that the driver's heap doesn't grow with the turns."""
    calls, turns = [], []
    collected, proposed = simhash.collected, simhash.candidates
    monkeypatch.setattr(simhash, "collected", lambda s: calls.append(collected(s)))
    monkeypatch.setattr(simhash, "candidates", lambda *a: turns.append(a[-1]) or proposed(*a))
    base = [f"w{i}" for i in range(60)]
    docs = spark.createDataFrame([(i, " ".join(base[:58] + [f"x{i}"])) for i in range(30)], "doc_id long, text string")
    assert {r.component_id for r in simhash.similar_documents(docs).collect()} == {0}
    assert len(calls) == len(turns) + 1 > 2


def test_components_in_one_task_and_in_rounds_agree(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1060)] + [(5, 5), (7, None)]
    df = spark.createDataFrame(edges, "a long, b long")
    parent = {x: x for e in edges if None not in e and e[0] != e[1] for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for x, y in edges:
        if y is not None and x != y:
            x, y = root(x), root(y)
            parent[max(x, y)] = min(x, y)
    want = sorted((x, root(x)) for x in parent)
    for local in (0, 1 << 20):
        assert sorted((r.node, r.root) for r in components(df, local=local).collect()) == want
    assert components(df.filter("a < 0")).count() == 0
