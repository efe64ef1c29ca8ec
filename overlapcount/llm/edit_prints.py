"""Document fingerprints by a randomised edit embedding.

A walk with shared random bits goes over the characters of a text: at step j it writes the current
character and moves on if the bit for (j, character) is set. Texts a few edits apart soon walk in step
again, so the walks differ (Hamming) about where the texts differ (edit). A fingerprint samples the walk at
shared random steps: ``SAMPLES`` steps for the text's own length class (lengths up to a power of two) and
as many for the class below, so that texts of neighbouring classes compare too. Bands of samples find
candidate pairs; the likeness of the whole fingerprints verifies them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.endpoints import Splits, bucket_of
from ..sources.packages import ship
from .batches import checkpointed, map_slices, schema_of
from .components import components
from .simhash import CAP, in_blocks

SAMPLES, BAND, SEED = 128, 8, 7
#: The walk's bits repeat after so many steps.
PERIOD = 1 << 16
#: Ranges of ids that a task takes on average.
RANGES = 6
DIGITS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"
PAD = "."
LEAST = -(2**63)


class Walk:
    """Waiting times of the walk, and the sampled steps of each length class."""

    def __init__(self, seed: int = SEED, samples: int = SAMPLES):
        rng = np.random.default_rng(seed)
        moves = rng.random((64, PERIOD)) < 0.5
        moves[:, -1] = True
        # steps spent on a character that is reached at step j: up to and with the first set bit
        where = np.where(moves, np.arange(PERIOD), PERIOD)
        first = np.minimum.accumulate(where[:, ::-1], axis=1)[:, ::-1]
        self.wait = [bytes(np.minimum(255, row - np.arange(PERIOD) + 1).astype(np.uint8)) for row in first]
        self.share = np.sort(rng.random((40, samples)), axis=1)
        self.samples = samples

    def steps(self, level: int) -> np.ndarray:
        """Sampled steps of the class of lengths up to 2**level; a walk takes about two steps a character."""
        return (self.share[level] * 2 ** (level + 1)).astype(np.int64)

    @staticmethod
    def symbols(text: str) -> np.ndarray:
        codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
        return ((codes * np.uint32(0x9E3779B1)) >> np.uint32(26)).astype(np.uint8)

    def arrive(self, symbols: np.ndarray, at: list[int]) -> list[int]:
        """``at``, the steps at which characters are reached, continued over more characters (in place)."""
        j, wait, mask, add = at[-1], self.wait, PERIOD - 1, at.append
        for c in symbols.tobytes():
            j += wait[c][j & mask]
            add(j)
        return at

    def print(self, symbols: np.ndarray, at: list[int]) -> str:
        level = max(0, len(symbols) - 1).bit_length()
        reached = np.array(at)
        parts = [f"{level:02d}"]
        for k in (level, level - 1):
            steps = self.steps(max(k, 0))
            place = np.searchsorted(reached, steps, "right") - 1
            parts.append("".join(DIGITS[symbols[p]] if p < len(symbols) else PAD for p in place))
        return "".join(parts)

    def fingerprint(self, text: str) -> str:
        symbols = self.symbols(text)
        return self.print(symbols, self.arrive(symbols, [0]))


def likeness(a: str, b: str) -> float:
    """Share of equal samples among those that either walk reaches, at a class that both fingerprints have; else 0."""
    if a == b:
        return 1.0
    m, level_a, level_b = (len(a) - 2) // 2, int(a[:2]), int(b[:2])
    if abs(level_a - level_b) > 1:
        return 0.0
    x = a[2 : 2 + m] if level_a <= level_b else a[2 + m :]
    y = b[2 : 2 + m] if level_b <= level_a else b[2 + m :]
    u, v = np.frombuffer(x.encode(), np.uint8), np.frombuffer(y.encode(), np.uint8)
    live = (u != ord(PAD)) | (v != ord(PAD))
    return float((u == v)[live].mean()) if live.any() else 0.0


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) a row; null texts count as empty."""

    def make():
        walk = Walk()
        return lambda part: [part.column("doc_id"), pa.array([walk.fingerprint(t or "") for t in part.column("text").to_pylist()], pa.string())]

    return map_slices(docs.select("doc_id", "text"), make, schema_of(docs, ["doc_id"], "fingerprint string"))


def order_of(name: str = "doc_id") -> Column:
    return F.coalesce(F.col(name).cast("bigint"), F.lit(LEAST))


def with_next(docs: DataFrame, parts: int) -> DataFrame:
    """Rows (own, ord, doc_id, text) dealt into ranges of doc_id and sorted there; each range ends with the next one's first row.

    ``own`` is false for that borrowed row. Range bounds are constants from one pass over the ids, and a
    range borrows one id's rows, so no row depends on how another task was cut.
    """
    ids, ranges = docs.select(order_of().alias("ord")), parts * RANGES
    low = ids.agg(F.min("ord")).first()[0]
    if low is None:
        return docs.select(F.lit(True).alias("own"), F.lit(0).alias("range"), order_of().alias("ord"), "doc_id", "text")
    bounds = Splits(int(b) + 1 for b in sorted(set(ids.approxQuantile("ord", [i / ranges for i in range(1, ranges)], 0.2 / ranges)))) if ranges > 1 else Splits()
    place = bucket_of(F.col("ord"), bounds).cast("int")
    heads = {r.p: r.m for r in ids.groupBy(place.alias("p")).agg(F.min("ord").alias("m")).collect()}
    used = sorted(heads)
    # the range before each head borrows it; the last one borrows the first of all; one row a range
    lender = F.broadcast(docs.sparkSession.createDataFrame([(heads[p], used[i - 1]) for i, p in enumerate(used)], "ord bigint, lent int"))
    rows = docs.select(order_of().alias("ord"), "doc_id", "text").join(lender, "ord", "left")
    dealt = rows.select(
        F.explode(F.array_compact(F.array(F.struct(F.lit(True).alias("own"), place.alias("range")), F.when(F.col("lent").isNotNull(), F.struct(F.lit(False).alias("own"), F.col("lent").alias("range")))))).alias("p"),
        "ord", "doc_id", "text",
    )
    # several ranges a partition: by hash they come out about even
    return (
        dealt.select("p.own", "p.range", "ord", "doc_id", "text")
        .repartition(parts, "range")
        .sortWithinPartitions("range", F.desc("own"), "ord", F.xxhash64("text"), "text")
    )


def edit_report(docs: DataFrame, parts: int | None = None) -> DataFrame:
    """Each document's fingerprint and that of its edited text, with likenesses; one row a row.

    The edited text has its last quarter (floor of its code points / 4) replaced by as many first code points
    of the next document, or all it has. The next document is the next row by doc_id, null ids first,
    repeated ids by a hash of the text; the first follows the last. Null texts count as empty.
    """
    parts = parts or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        walk = Walk()
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        held = None

        def judged(row: tuple, after: tuple) -> list:
            doc_id, text, symbols, at, print_ = row
            n = len(text)
            keep = n - n // 4
            more = after[1][: n // 4]
            tail = after[2][: n // 4]
            edited = walk.print(np.concatenate([symbols[:keep], tail]), walk.arrive(tail, at[: keep + 1]))
            sha = hashlib.sha256((text[:keep] + more).encode("utf-8", "surrogatepass")).hexdigest()
            return [doc_id, n, sha, print_, edited, likeness(print_, edited), likeness(print_, after[4])]

        def packed(out: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

        types, out = None, []
        for batch in batches:
            types = types or [batch.schema.field("doc_id").type, pa.int64(), *[pa.string()] * 3, *[pa.float64()] * 2]
            for own, part, doc_id, text in zip(*[batch.column(c) for c in ("own", "range", "doc_id", "text")], strict=True):
                own, part, text = own.as_py(), part.as_py(), text.as_py() or ""
                if not own and (held is None or held[0] != part):
                    continue  # a further row of the borrowed id
                symbols = walk.symbols(text)
                at = walk.arrive(symbols, [0])
                row = (doc_id.as_py(), text, symbols, at, walk.print(symbols, at))
                if held is not None and held[0] == part:
                    out.append(judged(held[1], row))
                held = (part, row) if own else None
                if len(out) >= 2000:
                    yield packed(out)
                    out = []
        if out:
            yield packed(out)

    schema = schema_of(docs, ["doc_id"], "n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    ship(docs.sparkSession)
    return with_next(docs, parts).select("own", "range", "doc_id", "text").mapInArrow(run, schema)


def near_duplicates(docs: DataFrame, threshold: float = 0.8, band: int = BAND, cap: int = CAP) -> DataFrame:
    """(doc_id, class_id): documents linked by fingerprints at least ``threshold`` alike; class_id is the smallest id of the class.

    Equal fingerprints are one vertex. All pairs of vertices that share a band of ``band`` samples are judged on
    the whole fingerprints; a band of over ``cap`` is dealt into blocks, every two of which meet. A row without
    an id takes part, but names its class only if no row there has an id.
    """
    prints = checkpointed(fingerprints(docs).withColumn("vertex", F.xxhash64("fingerprint")))
    vertices = checkpointed(prints.groupBy("vertex").agg(F.min("doc_id").alias("first"), F.first("fingerprint").alias("fingerprint")))
    count = SAMPLES // band
    level = F.substring("fingerprint", 1, 2).cast("int")
    bands = F.transform(
        F.sequence(F.lit(0), F.lit(2 * count - 1)),
        lambda i: F.struct(F.concat((level - F.floor(i / count).cast("int")).cast("string"), F.lit(":"), (i % count).cast("string"), F.lit(":"), F.substring(F.col("fingerprint"), (3 + i * band).cast("int"), F.lit(band))).alias("key")),
    )
    keyed = vertices.select("vertex", "fingerprint", F.explode(bands).alias("b")).select("vertex", "fingerprint", F.xxhash64("b.key").alias("key"))
    sizes = checkpointed(keyed.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1"))
    kept = ["fingerprint", "vertex"]
    hot = in_blocks(keyed.join(sizes.filter(F.col("n") > cap), "key"), cap, kept)
    dealt = keyed.join(sizes.filter(F.col("n") <= cap), "key").select(*kept, "key").unionByName(hot)

    def links(key: np.ndarray, vertex: np.ndarray, codes: np.ndarray, level: np.ndarray) -> Iterator[pa.RecordBatch]:
        """The pairs of equal keys that are alike: rows, then all rows so many places on."""
        m = (codes.shape[1]) // 2
        at, step = np.arange(len(key)), 1
        while len(at):
            at = at[at < len(key) - step]
            at = at[key[at] == key[at + step]]
            for i in range(0, len(at), 8192):
                x, y = at[i : i + 8192], at[i : i + 8192] + step
                up, down = level[x] > level[y], level[x] < level[y]
                u, v = np.where(up[:, None], codes[x, m:], codes[x, :m]), np.where(down[:, None], codes[y, m:], codes[y, :m])
                live = (u != ord(PAD)) | (v != ord(PAD))
                share = ((u == v) & live).sum(1) / np.maximum(1, live.sum(1))
                good = (abs(level[x] - level[y]) <= 1) & (share >= threshold) & (vertex[x] != vertex[y])
                if good.any():
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(vertex[x], vertex[y])[good]), pa.array(np.maximum(vertex[x], vertex[y])[good])], ["a", "b"])
            step += 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            texts = np.frombuffer("".join(batch.column("fingerprint").to_pylist()).encode(), np.uint8).reshape(batch.num_rows, -1)
            level = (texts[:, 0].astype(np.int64) - 48) * 10 + texts[:, 1] - 48
            rows = [batch.column("key").to_numpy(), batch.column("vertex").to_numpy(), texts[:, 2:], level]
            held = rows if held is None else [np.concatenate(x) for x in zip(held, rows, strict=True)]
            # the last key may go on in the next batch
            whole = int(np.searchsorted(held[0], held[0][-1]))
            yield from links(*[x[:whole] for x in held])
            held = [x[whole:] for x in held]
        if held is not None:
            yield from links(*held)

    pairs = dealt.repartition("key").sortWithinPartitions("key").select("key", "vertex", "fingerprint").mapInArrow(run, "a bigint, b bigint").distinct()
    roots = components(pairs).select(F.col("node").alias("vertex"), "root")
    labelled = vertices.select("vertex", "first").join(roots, "vertex", "left").withColumn("root", F.coalesce("root", "vertex"))
    least = labelled.groupBy("root").agg(F.min("first").alias("class_id"))
    return prints.select("doc_id", "vertex").join(labelled.join(least, "root").select("vertex", "class_id"), "vertex").select("doc_id", "class_id")
