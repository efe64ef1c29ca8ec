"""Benchmark decontamination: windows of benchmark words against all windows of each document.

The windows of the benchmark form a hash set that is broadcast while it is under ``max_bytes``; a larger
benchmark is cut by hash into shards under that bound, and the documents pass over the shards one after
another, carrying what was hit. Each hash hit is verified on the words themselves.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batches import checkpointed, map_slices, schema_of, utf8
from .words import U, Words

WINDOW = 10
#: Largest broadcast hash set, by the bytes of its windows plus ENTRY for each; python sets take some times that.
MAX_BYTES, ENTRY = 16 << 20, 64


def benchmark_windows(benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """Distinct (item, n, hash, words) of the windows of all items; an item of fewer words is one window.

    Null or empty items have none. Items with a null id count as one item without a name.
    """

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            words = Words(*utf8(part.column("text")))
            counts = np.diff(words.first)
            at, hashes = words.windows(window)
            sizes = np.full(len(at), window)
            prefix = words.prefix()
            for n in np.unique(counts[(counts > 0) & (counts < window)]):
                more, h = words.windows(int(n), prefix)
                own = counts[words.row[more]] == n
                at, hashes = np.concatenate([at, more[own]]), np.concatenate([hashes, h[own]])
                sizes = np.concatenate([sizes, np.full(own.sum(), n)])
            spelled = [words.spelled(a, n) for a, n in zip(at, sizes, strict=True)]
            return [part.column("item").take(pa.array(words.row[at])), pa.array(sizes.astype(np.int32)), pa.array(hashes.view(np.int64)), pa.array(spelled, pa.binary())]

        return kernel

    rows = benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text"))
    return map_slices(rows, make, schema_of(rows, ["item"], "n int, hash bigint, words binary")).distinct()


class HashSet:
    """Windows by length: a sorted hash array behind a bit table, and what each hash stands for."""

    def __init__(self, rows: list):
        self.by: dict[int, dict[int, list[tuple[bytes, str | None]]]] = defaultdict(lambda: defaultdict(list))
        for item, n, h, words in rows:
            self.by[n][h & (2**64 - 1)].append((bytes(words), item))
        self.tables = {}
        for n, entries in self.by.items():
            bits = np.zeros(1 << 20, bool)
            hashes = np.sort(np.array(list(entries), U))
            bits[(hashes >> U(44)).astype(np.int64)] = True
            self.tables[n] = (bits, hashes)

    def find(self, words: Words) -> tuple[np.ndarray, dict[int, set]]:
        """Which words lie in an occurrence; the items that occur in each text."""
        edges, items = np.zeros(len(words.begin) + 1, np.int64), defaultdict(set)
        prefix = words.prefix()
        for n, (bits, hashes) in self.tables.items():
            at, h = words.windows(n, prefix)
            near = np.flatnonzero(bits[(h >> U(44)).astype(np.int64)])
            near = near[hashes[np.minimum(np.searchsorted(hashes, h[near]), len(hashes) - 1)] == h[near]]
            for begin, key in zip(at[near].tolist(), h[near].tolist(), strict=True):
                spelled = words.spelled(begin, n)
                if found := [item for w, item in self.by[n][key] if w == spelled]:
                    edges[begin] += 1
                    edges[begin + n] -= 1
                    items[int(words.row[begin])].update(found)
        return np.cumsum(edges[:-1]) > 0, items


def scan(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, max_bytes: int = MAX_BYTES) -> DataFrame:
    """The rows of ``docs`` with ``n_words``, ``n_hit``, ``hit`` (a bit for each word) and ``items`` (sorted item ids).

    Null and empty texts have no words. Rows keep their number, order and columns; columns of these four
    names are replaced. An empty benchmark hits nothing.
    """
    spark = docs.sparkSession
    windows = checkpointed(benchmark_windows(benchmark, window))
    count, size = windows.agg(F.count("*"), F.coalesce(F.sum(F.length("words") + F.coalesce(F.length("item"), F.lit(0))), F.lit(0))).first()
    shards = max(1, -(-(size + ENTRY * count) // max_bytes))
    added = ["n_words", "n_hit", "hit", "items"]
    names = [c for c in docs.columns if c not in added]
    none = [F.lit(0).cast("bigint"), F.lit(0).cast("bigint"), F.lit(None).cast("binary"), F.array().cast("array<string>")]
    rows = docs.select(*names, *[c.alias(n) for c, n in zip(none, added, strict=True)])
    for shard in range(shards):
        own = windows.filter(F.pmod("hash", F.lit(shards)) == shard) if shards > 1 else windows
        held = spark.sparkContext.broadcast([tuple(r) for r in own.collect()])

        def make(held=held):
            known = HashSet(held.value)

            def kernel(part: pa.RecordBatch) -> list:
                words = Words(*utf8(part.column("text")))
                hits, items = known.find(words)
                before = [part.column(c).to_pylist() for c in ("hit", "items")] if shard else None
                counts, bits, ids = [], [], []
                for i, (a, b) in enumerate(zip(words.first[:-1].tolist(), words.first[1:].tolist(), strict=True)):
                    row, named = hits[a:b], {x for x in items.get(i, ()) if x is not None}
                    if before and before[0][i]:
                        row = row | np.unpackbits(np.frombuffer(before[0][i], np.uint8))[: b - a].astype(bool)
                    counts.append(int(np.count_nonzero(row)))
                    bits.append(np.packbits(row).tobytes() if counts[-1] else None)
                    ids.append(sorted(named.union(before[1][i] if before else ())))
                kept = [part.column(c) for c in names]
                return [*kept, np.diff(words.first), pa.array(counts, pa.int64()), pa.array(bits, pa.binary()), pa.array(ids, pa.list_(pa.string()))]

            return kernel

        rows = map_slices(rows, make, rows.schema)
        if shards > 1:
            rows = checkpointed(rows)
    return rows


def contamination_report(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, max_bytes: int = MAX_BYTES) -> DataFrame:
    """One row a document: words, words hit, items that occur, a digest of their ids, and the verdict."""
    found = scan(docs.select("doc_id", "text"), benchmark, window, max_bytes)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def decontaminate(docs: DataFrame, benchmark: DataFrame, remove: str = "documents", window: int = WINDOW, max_bytes: int = MAX_BYTES) -> DataFrame:
    """The documents without those that hold a benchmark window, or with the hit spans cut out (``remove="spans"``).

    Columns are those of ``docs``. A span reaches from the first to the last byte of adjacent hit words.
    """
    if remove not in ("documents", "spans"):
        raise ValueError("remove must be 'documents' or 'spans'")
    found = scan(docs, benchmark, window, max_bytes)
    if remove == "documents":
        return found.filter(F.col("hit").isNull()).select(*docs.columns)
    names = found.columns

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            data, offsets = utf8(part.column("text"))
            words = Words(data, offsets, hashed=False)
            texts = part.column("text").to_pylist()
            for i, h in enumerate(part.column("hit").to_pylist()):
                if not h:
                    continue
                a, b = words.first[i], words.first[i + 1]
                hit = np.unpackbits(np.frombuffer(h, np.uint8))[: b - a].astype(bool)
                steps = np.flatnonzero(np.diff(np.concatenate([[False], hit, [False]])))
                keep, at = [], offsets[i]
                for first, last in zip(steps[::2], steps[1::2], strict=True):
                    keep.append(data[at : words.begin[a + first]].tobytes())
                    at = words.end[a + last - 1]
                texts[i] = b"".join([*keep, data[at : offsets[i + 1]].tobytes()]).decode()
            return [pa.array(texts, pa.string()) if c == "text" else part.column(c) for c in names]

        return kernel

    return map_slices(found, make, found.schema).select(*docs.columns)
