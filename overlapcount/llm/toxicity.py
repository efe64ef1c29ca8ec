"""Toxicity by weak supervision: voters, a generative label model, and a linear classifier on its posterior.

Voters look at the words of a document and vote toxic, clean, or not at all: lexicon groups, patterns,
and words that the training fold's labels single out. The label model estimates, from votes alone, how
often each voter fires on either class (expectation maximisation), and how strongly pairs of voters agree
beyond that; correlated voters share their weight. A sparse linear classifier over term indicators is then
trained on the posterior labels and scores all documents.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.folders import discard
from .batches import checkpointed, map_slices, schema_of, utf8
from .folds import labelled_sample
from .words import BASE, U, Words, between

# Insults, by what they attack.
LEXICON = {
    "mind": ["idiot", "idiots", "moron", "morons", "stupid", "dumb", "imbecile", "fool", "clown", "brainless", "dummkopf", "imbécile", "estúpido", "idiota"],
    "worth": ["worthless", "pathetic", "loser", "losers", "useless", "nobody", "failure", "nutzlos", "inútil"],
    "disgust": ["scum", "disgusting", "filth", "filthy", "trash", "garbage", "vermin", "abschaum", "ordure", "basura"],
    "harm": ["kill", "murder", "hate", "töten", "hassen", "matar", "odiar"],
    "curse": ["damn", "bastard", "crap", "shit", "fuck", "fucking", "bitch", "asshole", "scheiße", "merde", "mierda"],
}
# Words of address before an insult.
ADDRESS = ["you", "your", "youre", "du", "tu", "vous", "eres"]
#: Bytes of the word beginnings that count as features beside the words: inflected and compound insults share them.
STEMS = (4, 5, 6)
#: A term is dense in a text if it makes up so large a share of the words; that is a feature of its own.
DENSE = 1 / 120
#: Labelled rows of a class that the models are fitted on, and how many words the labels may single out.
PER_CLASS, MINED, MINED_VOTERS = 2000, 192, 4
#: A word becomes a voter or feature if so many sample documents hold it.
LEAST_DOCS = 8
#: Times as often, at least, that toxic-labelled documents hold a mined term.
PURITY = 15
#: Words that the classifier may weigh, by how far they lie from the mean posterior.
FEATURES = 512


ONE = U(1)


class Terms(Words):
    """Words and word beginnings of texts, as even 64-bit hashes; the odd hash after one stands for the term being dense."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        super().__init__(data, offsets)
        prefix = self.sums
        kinds, rows = [self.hash], [self.row]
        for n in STEMS:
            long = np.flatnonzero(self.end - self.begin > n)
            kinds.append(between(prefix, self.begin[long], self.begin[long] + n, BASE) + U(n))
            rows.append(self.row[long])
        self.term, self.term_row = np.concatenate(kinds) & ~ONE, np.concatenate(rows)
        #: Times from which on a term is dense in a text.
        self.many = np.maximum(1, np.diff(self.first) * DENSE)


def term_of(word: str) -> int:
    data = np.frombuffer(word.encode(), np.uint8)
    return int(Words(data, np.array([0, len(data)])).hash[0] & ~ONE)


def term_sets(part: pa.RecordBatch) -> list[np.ndarray]:
    """The distinct terms of each text, and those dense in it, sorted."""
    terms = Terms(*utf8(part.column("text")))
    order = np.argsort(terms.term_row, kind="stable")
    out = []
    for x, many in zip(np.split(terms.term[order], np.searchsorted(terms.term_row[order], np.arange(1, part.num_rows))), terms.many, strict=True):
        own, count = np.unique(x, return_counts=True)
        out.append(np.sort(np.concatenate([own, own[count >= many] | ONE])))
    return out


class Counted:
    """All terms that at least LEAST_DOCS of some term sets hold; their weighted document counts."""

    def __init__(self, rows: list[np.ndarray]):
        self.sizes = [len(r) for r in rows]
        whole = np.concatenate([*rows, np.zeros(0, U)])
        order = np.argsort(whole, kind="stable")
        ordered = whole[order]
        heads = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]])) if len(whole) else np.zeros(0, int)
        width = np.diff(np.append(heads, len(whole)))
        often = width >= LEAST_DOCS
        self.terms = ordered[heads[often]]
        self.at, self.place = order[np.repeat(often, width)], np.repeat(np.arange(often.sum()), width[often])

    def counts(self, weights: np.ndarray) -> np.ndarray:
        return np.bincount(self.place, np.repeat(weights, self.sizes)[self.at], minlength=len(self.terms))


def mined(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """Terms that toxic-labelled rows hold far more often than others, the clearest first."""
    held = Counted(rows)
    counts = [held.counts((y == c).astype(float)) for c in (0, 1)]
    n = [max(1, int((y == c).sum())) for c in (0, 1)]
    p = [(c + 0.5) / (m + 1) for c, m in zip(counts, n, strict=True)]
    z = (p[1] - p[0]) / np.sqrt(p[1] * (1 - p[1]) / n[1] + p[0] * (1 - p[0]) / n[0])
    found = np.flatnonzero((counts[1] >= LEAST_DOCS) & (z > 4) & (p[1] > PURITY * p[0]))
    return held.terms[found[np.argsort(-z[found], kind="stable")][:MINED]]


def voter_terms(found: np.ndarray) -> list[np.ndarray]:
    """Terms of each voter: the lexicon groups, then the mined terms dealt out in turn."""
    lexicon = [np.array(sorted({term_of(w) for w in group}), U) for group in LEXICON.values()]
    return lexicon + [np.sort(found[i::MINED_VOTERS]) for i in range(MINED_VOTERS)]


def votes(rows: list[np.ndarray], voters: list[np.ndarray]) -> np.ndarray:
    """A row of 1 (toxic), -1 (clean) and 0 (no vote) for each document.

    After one voter for each list come three patterns: several lists hit at once; an insult and a
    word of address; and no listed word at all, the only vote for clean.
    """
    lists = [*voters, np.array(sorted({term_of(w) for w in ADDRESS}), U)]
    found = np.array([[bool(np.isin(v, r, assume_unique=True).any()) for v in lists] for r in rows], bool).reshape(len(rows), len(lists))
    hit, near = found[:, :-1], found[:, -1]
    insult = hit[:, : len(LEXICON)].any(1)
    patterns = np.stack([hit.sum(1) >= 2, insult & near], 1)
    return np.concatenate([hit, patterns, -(~hit.any(1))[:, None].astype(int)], 1).astype(int)


class LabelModel:
    """P(vote | class) of each voter under a latent class, with the pull of correlated voters shared out."""

    def __init__(self, table: np.ndarray, prior: float = 0.2, rounds: int = 50):
        n, m = table.shape
        one_hot = np.stack([table == v for v in (-1, 0, 1)], 2).astype(float)
        post = np.where((table == 1).any(1), 0.9, 0.05)
        self.weight = np.ones(m)
        for step in range(rounds):
            self.prior = float(np.clip(post.mean() if n else prior, 0.01, 0.99))
            table_1 = (1 + np.einsum("i,ijv->jv", post, one_hot)) / (3 + post.sum())
            table_0 = (1 + np.einsum("i,ijv->jv", 1 - post, one_hot)) / (3 + (1 - post).sum())
            self.log_odds = np.log(table_1) - np.log(table_0)
            if step == rounds // 2 and n > 1:
                self.weight = self.shares(table, post, table_1, table_0)
            post = self.posterior(table)
        self.accuracy = (table_1[:, 2] * self.prior + table_0[:, 0] * (1 - self.prior)) / np.maximum(1e-9, ((table_1[:, 2] + table_1[:, 0]) * self.prior + (table_0[:, 0] + table_0[:, 2]) * (1 - self.prior)))

    @staticmethod
    def shares(table: np.ndarray, post: np.ndarray, table_1: np.ndarray, table_0: np.ndarray) -> np.ndarray:
        """1 / (1 + sum of the correlations with other voters), once the class has explained its part."""
        mean_1, mean_0 = table_1[:, 2] - table_1[:, 0], table_0[:, 2] - table_0[:, 0]
        rest = table - np.outer(post, mean_1) - np.outer(1 - post, mean_0)
        spread = rest.std(0)
        together = (rest.T @ rest) / len(rest) / np.maximum(1e-9, np.outer(spread, spread))
        np.fill_diagonal(together, 0)
        return 1 / (1 + np.where(together > 0.2, together, 0).sum(1))

    def posterior(self, table: np.ndarray) -> np.ndarray:
        own = self.log_odds[np.arange(table.shape[1]), table + 1] * self.weight
        return 1 / (1 + np.exp(-np.clip(np.log(self.prior / (1 - self.prior)) + own.sum(1), -30, 30)))


class SparseLinear:
    """Logistic regression on soft labels over term indicators, with an L1 penalty (proximal gradient)."""

    def __init__(self, rows: list[np.ndarray], target: np.ndarray, penalty: float = 2e-4, rounds: int = 400):
        held = Counted(rows)
        # screening: how far a term's documents lie from the mean posterior, in standard errors
        mean, spread = (float(target.mean()), max(1e-9, float(target.std()))) if len(rows) else (0.0, 1.0)
        counts = held.counts(np.ones(len(rows)))
        far = np.abs(held.counts(target) - counts * mean) / (spread * np.sqrt(np.maximum(1, counts)))
        pick = np.argsort(-far, kind="stable")[:FEATURES]
        self.terms = np.sort(held.terms[pick[far[pick] > 3]])
        x = np.array([np.isin(self.terms, r, assume_unique=True) for r in rows], np.float32).reshape(len(rows), len(self.terms))
        w, b, n = np.zeros(x.shape[1], np.float32), float(np.log((target.sum() + 0.5) / ((1 - target).sum() + 0.5))) if len(rows) else -2.0, max(1, len(rows))
        move, before, t = w.copy(), w.copy(), 1.0
        norm = np.ones(x.shape[1], np.float32)
        for _ in range(20 if x.size else 0):
            norm = x.T @ (x @ norm)
            norm /= max(1e-9, float(np.linalg.norm(norm)))
        step = 4 * n / max(1e-9, float(np.linalg.norm(x @ norm)) ** 2 + n) if x.size else 1.0
        for _ in range(rounds if len(rows) else 0):
            q = 1 / (1 + np.exp(-np.clip(x @ move + b, -30, 30)))
            g = (q - target).astype(np.float32)
            w = move - step * (x.T @ g) / n
            w = np.sign(w) * np.maximum(0, np.abs(w) - step * penalty)
            b -= step * float(g.mean())
            after = (1 + np.sqrt(1 + 4 * t * t)) / 2
            move, before, t = w + (t - 1) / after * (w - before), w, after
        kept = np.flatnonzero(w)
        self.terms, self.weights, self.bias = self.terms[kept], w[kept].astype(float), b

    def scores(self, part: pa.RecordBatch) -> np.ndarray:
        terms = Terms(*utf8(part.column("text")))
        z = np.full(part.num_rows, self.bias)
        if len(self.terms) and len(terms.term):
            base, bits = np.unique(self.terms & ~ONE), np.zeros(1 << 16, bool)
            weight = [np.zeros(len(base)), np.zeros(len(base))]
            for dense in (0, 1):
                own = (self.terms & ONE) == U(dense)
                weight[dense][np.searchsorted(base, self.terms[own] & ~ONE)] = self.weights[own]
            bits[(base >> U(48)).astype(np.int64)] = True
            near = np.flatnonzero(bits[(terms.term >> U(48)).astype(np.int64)])
            at = np.minimum(np.searchsorted(base, terms.term[near]), len(base) - 1)
            hit = base[at] == terms.term[near]
            pair, count = np.unique(terms.term_row[near[hit]] * len(base) + at[hit], return_counts=True)
            row, term = pair // len(base), pair % len(base)
            np.add.at(z, row, weight[0][term] + (count >= terms.many[row]) * weight[1][term])
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fitted(got: list[tuple[int, bytes]], counts: dict[int, int]) -> tuple[SparseLinear, LabelModel]:
    """Both models from the labels and packed term sets of a sample, and the classes' counts outside of it."""
    y, sets = np.array([g[0] for g in got], int), [np.frombuffer(g[1], U) for g in got]
    voters = voter_terms(mined(sets, y))
    table = votes(sets, voters)
    model = LabelModel(table)
    linear = SparseLinear(sets, model.posterior(table))
    n1, n0 = counts.get(1, 0), counts.get(0, 0)
    if n1 and n0 and (y == 1).any() and (y == 0).any():
        linear.bias += float(np.log(n1 / n0) - np.log((y == 1).sum() / (y == 0).sum()))
    return linear, model


def fit(docs: DataFrame, labels: DataFrame, train: Column, label: str = "toxic", per_class: int = PER_CLASS) -> tuple[SparseLinear, LabelModel]:
    """Both models from about ``per_class`` labelled rows of each class among those that ``train`` (over labels) admits.

    Labels single out the mined words, and their counts by class move the intercept: the sample's classes are
    weighed back to their true share. The label model sees votes only, and the classifier learns from its posterior.
    One task fits them, whose size ``per_class`` bounds; the driver gets the models, not the sample.
    """
    sample, counts = labelled_sample(labels, label, train, per_class)
    rows = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id")

    def make():
        return lambda part: [part.column("y"), pa.array([s.tobytes() for s in term_sets(part)], pa.binary())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # copies of a document count once: what they share would look like evidence
        got = sorted({row for x in batches for row in zip(x.column("y").to_pylist(), x.column("words").to_pylist(), strict=True)})
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(fitted(got, counts))], pa.binary())], ["models"])

    held = checkpointed(map_slices(rows, make, schema_of(rows, ["y"], "words binary")))
    found = held.coalesce(1).mapInArrow(run, "models binary").first()
    discard(held)
    return pickle.loads(found.models) if found else fitted([], counts)


def score(docs: DataFrame, model: SparseLinear) -> DataFrame:
    """The rows of ``docs`` with ``score`` (0 to 1) and ``predicted``; null and empty texts have no words.

    Repeated rows stay; columns of these two names are replaced.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)
    names = [c for c in docs.columns if c not in ("score", "predicted")]

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            scores = held.value.scores(part)
            return [*[part.column(c) for c in names], pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))]

        return kernel

    return map_slices(docs.select(*names), make, schema_of(docs, names, "score double, predicted int"))


def drop_toxic(docs: DataFrame, model: SparseLinear) -> DataFrame:
    """The documents that the model does not reject; columns are those of ``docs``."""
    return score(docs.select(*docs.columns), model).filter(F.col("predicted") == 0).select(*docs.columns)
