"""Language identification by cross-parsing entropy.

Each language has a suffix automaton of labelled text. A document is parsed greedily into the longest
phrases that occur in that text; the fewer phrases, the closer the language. Phrases are normalised to
bits a symbol, ``phrases * log2(length of the labelled text) / symbols``. A parse starts anew every
``SEGMENT`` symbols, so that all segments of many documents are parsed side by side in numpy.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .batches import checkpointed, map_slices, schema_of
from .folds import draw

#: Bounds of the labelled text: symbols of a language, of all languages together, least of a language; documents drawn.
SYMBOLS, ALL_SYMBOLS, LEAST, DRAWN = 1 << 15, 1 << 20, 256, 48
SEGMENT, ALPHABET = 2048, 64
#: If letters outnumber symbols: the most frequent have one each, all others one of TRAIL first and then as many of TRAIL more as it takes.
SINGLE, TRAIL = 30, 16
UNDETERMINED = "und"


class Symbols:
    """Code points as 6-bit symbols, one or more each: 0 a run of non-letters, 63 any letter that the labelled text lacks."""

    def __init__(self, texts: list[str]):
        counts: dict[str, int] = {}
        for t in texts:
            for c in t.lower():
                if c.isalpha():
                    counts[c] = counts.get(c, 0) + 1
        self.known = sorted(sorted(counts), key=lambda c: -counts[c])
        singles = len(self.known) if len(self.known) <= ALPHABET - 2 else SINGLE
        self.width = 1
        while TRAIL**self.width < len(self.known) - singles:
            self.width += 1
        #: Symbols below ALPHABET; from there on, letters of more symbols.
        self.table = np.zeros(0x110000, np.int32)
        self.table[[i for i in range(0x110000) if chr(i).isalpha()]] = ALPHABET - 1
        for i, c in enumerate(self.known):
            code = i + 1 if i < singles else ALPHABET + i - singles
            self.table[ord(c)] = code
            if len(c.upper()) == 1:
                self.table[ord(c.upper())] = code

    def encode(self, text: str) -> np.ndarray:
        codes = self.table[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")]
        if not len(codes):
            return codes.astype(np.uint8)
        codes = codes[(codes > 0) | np.concatenate([[True], codes[:-1] > 0])]
        rare = codes >= ALPHABET
        if not rare.any():
            return codes.astype(np.uint8)
        end = np.cumsum(np.where(rare, self.width, 1))
        out = np.zeros(end[-1], np.uint8)
        out[end[~rare] - 1] = codes[~rare]
        rest = codes[rare] - ALPHABET
        for back in range(1, self.width + 1):
            first = back == self.width
            out[end[rare] - back] = 1 + SINGLE + (0 if first else TRAIL) + rest % TRAIL
            rest //= TRAIL
        return out


def suffix_automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the smallest automaton of all factors of a sequence; state 0 is the root."""
    moves, link, length, last = [{}], [-1], [0], 0
    for c in symbols:
        cur = len(moves)
        moves.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in moves[p]:
            moves[p][c] = cur
            p = link[p]
        if p >= 0:
            q = moves[p][c]
            if length[q] == length[p] + 1:
                link[cur] = q
            else:
                clone = len(moves)
                moves.append(dict(moves[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and moves[p].get(c) == q:
                    moves[p][c] = clone
                    p = link[p]
                link[q] = link[cur] = clone
        last = cur
    return moves


class CrossParser:
    """The automata of all languages in one table: entry 2 * ALPHABET * state + 1 if a phrase begins."""

    def __init__(self, texts: dict[str, str], symbols: int = SYMBOLS):
        self.languages = sorted(texts)
        self.symbols = Symbols(list(texts.values()))
        tables, self.roots, self.bits, base = [], [], [], 0
        for name in self.languages:
            own = self.symbols.encode(texts[name])[:symbols].tolist()
            moves = suffix_automaton(own)
            root = np.full(ALPHABET, base, np.int64)
            for c, to in moves[0].items():
                root[c] = base + to
            table = np.tile(root * 2 * ALPHABET + 1, (len(moves), 1))
            for state, out in enumerate(moves[1:], 1):
                for c, to in out.items():
                    table[state, c] = (base + to) * 2 * ALPHABET
            tables.append(table.astype(np.int32))
            self.roots.append(base * ALPHABET)
            self.bits.append(np.log2(max(2, len(own))))
            base += len(moves)
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)

    def phrases(self, codes: list[np.ndarray]) -> np.ndarray:
        """Phrases of each sequence (row) under each language (column)."""
        row, begin = [], []
        for i, c in enumerate(codes):
            cuts = range(0, len(c), SEGMENT)
            row += [i] * len(cuts)
            begin += cuts
        out = np.zeros((len(codes), len(self.languages)), np.int64)
        if not row:
            return out
        size = np.array([min(SEGMENT, len(codes[i]) - b) for i, b in zip(row, begin, strict=True)])
        order = np.argsort(-size, kind="stable")
        lanes = np.zeros((size.max(), len(order)), np.uint8)
        for lane, k in enumerate(order):
            lanes[: size[k], lane] = codes[row[k]][begin[k] : begin[k] + size[k]]
        alive = np.searchsorted(-size[order], -np.arange(1, len(lanes) + 1), "right")
        state = np.repeat(np.array(self.roots, np.int32)[:, None], len(order), axis=1)
        counts = np.zeros(state.shape, np.int32)
        for step, n in enumerate(alive.tolist()):
            to = self.table[state[:, :n] + lanes[step, :n]]
            counts[:, :n] += to & 1
            state[:, :n] = to >> 1
        np.add.at(out, np.array(row)[order], counts.T)
        return out

    def judge(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """The language of each text and the winner's share of the inverse entropies, to the fourth power."""
        codes = [self.symbols.encode(t or "") for t in texts]
        letters = np.array([bool(c.any()) for c in codes], bool)
        if not self.languages:
            return [UNDETERMINED] * len(texts), np.zeros(len(texts))
        sizes = np.maximum(1, [len(c) for c in codes])
        entropy = np.maximum(1, self.phrases(codes)) * np.array(self.bits) / sizes[:, None]
        best = entropy.argmin(1)
        power = (entropy.min(1, keepdims=True) / entropy) ** 4
        return [self.languages[b] if ok else UNDETERMINED for b, ok in zip(best, letters, strict=True)], np.where(letters, 1 / power.sum(1), 0.0)


def bound_of(languages: int, symbols: int) -> int:
    """Labelled symbols of each of so many languages."""
    return min(symbols, max(LEAST, ALL_SYMBOLS // max(1, languages)))


def labelled_texts(docs: DataFrame, train: Column, symbols: int = SYMBOLS) -> dict[str, str]:
    """For each language there is, text of about DRAWN documents drawn by a hash of their ids, each cut after ``symbols`` code points."""
    known = docs.filter(train & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = checkpointed(known.groupBy("lang").agg(F.least(F.lit(1.0), DRAWN / F.count("*")).alias("share")))
    bound = bound_of(counts.count(), symbols)
    drawn = known.join(F.broadcast(counts), "lang").filter(draw(F.col("share")))
    rows = drawn.select("lang", F.xxhash64("doc_id").alias("h"), F.substring("text", 1, min(symbols, 2 * bound)).alias("text")).collect()
    texts: dict[str, str] = {}
    for r in sorted(rows, key=lambda r: (r.h, r.text)):
        if len(texts.get(r.lang, "")) < bound:
            texts[r.lang] = (texts.get(r.lang, "") + "\n" + r.text)[: 2 * bound]
    return texts


_parsers: dict[int, CrossParser] = {}


def identify(docs: DataFrame, texts: dict[str, str], symbols: int = SYMBOLS) -> DataFrame:
    """The rows of ``docs`` with ``lang_pred`` and ``score`` (0 to 1), from labelled text per language.

    Null texts and texts without a letter are ``und`` with score 0, as is every text where no language is
    known. Ties go to the first language by name. Whole texts count; repeated rows stay; columns of these
    two names are replaced.
    """
    held = docs.sparkSession.sparkContext.broadcast(texts)
    bound = bound_of(len(texts), symbols)
    names = [c for c in docs.columns if c not in ("lang_pred", "score")]

    def make():
        key = hash(frozenset(held.value.items()))
        if key not in _parsers:  # workers are used again: one table each
            _parsers.clear()
            _parsers[key] = CrossParser(held.value, bound)
        parser = _parsers[key]

        def kernel(part: pa.RecordBatch) -> list:
            found, scores = parser.judge(part.column("text").to_pylist())
            return [*[part.column(c) for c in names], pa.array(found, pa.string()), pa.array(scores)]

        return kernel

    return map_slices(docs.select(*names), make, schema_of(docs, names, "lang_pred string, score double"), size=4 << 20)
