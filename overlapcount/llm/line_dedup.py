"""Line deduplication: a sharded minimal perfect hash over repeated line keys, probed by the documents.

A line's key is the line stripped of ASCII white space with A-Z lower-cased. One aggregation over key
hashes finds the keys of enough documents. Their 128-bit hashes are cut into shards; each shard gets a
minimal perfect hash function that maps a key to its place in three arrays: fingerprint, count, and the
document that keeps the line. Documents then probe the arrays; no line is joined. Keys that too few
documents hold have no place in the arrays, as no probe of theirs could drop a line. The arrays are broadcast while they are under
``max_bytes``; beyond that they stay where they are, and the documents' key hashes travel to them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .batches import checkpointed, map_slices, schema_of

MIN_CHARS, MIN_DOCS = 40, 5
#: Largest broadcast index; keys of a shard on average.
MAX_BYTES, SHARD_KEYS = 64 << 20, 1 << 15
#: Probes of one shard that a task makes.
PROBES = 1 << 20
STRIP = " \t\n\x0b\x0c\r"
U = np.uint64
GAMMA, LEVELS = 2, 48
#: The keeper of a document without an id.
LEAST = -(2**63)


def key_hash(line: str, min_chars: int) -> bytes | None:
    """128-bit hash of a line's key; None if the key is under ``min_chars`` code points."""
    if len(line) < min_chars:
        return None
    key = line.strip(STRIP)
    return xxhash.xxh3_128_digest(key.encode().lower()) if len(key) >= min_chars else None


class PerfectHash:
    """Minimal perfect hash of distinct 64-bit keys by levels of bit tables.

    At each level a key that is alone at its place in the table is settled there, the rest goes on to the
    next; a key's value is the number of set bits before its place. What is left after LEVELS levels (as
    good as never) is kept as a sorted list.
    """

    def __init__(self, keys: np.ndarray):
        self.bits, rest = [], np.sort(keys)
        while len(rest) and len(self.bits) < LEVELS:
            size = GAMMA * len(rest) + 1
            at = self.place(rest, len(self.bits), size)
            alone = np.bincount(at, minlength=size) == 1
            self.bits.append(alone)
            rest = rest[~alone[at]]
        self.rest = rest
        self.index()

    def index(self) -> None:
        self.ranks, base = [], 0
        for bits in self.bits:
            self.ranks.append(base + np.cumsum(bits) - bits)
            base += int(bits.sum())
        self.base = base

    @staticmethod
    def place(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        h = (keys ^ U((level + 1) * 0x9E3779B97F4A7C15 & (2**64 - 1))) * U(0xC2B2AE3D27D4EB4F)
        h = (h ^ (h >> U(29))) * U(0x165667B19E3779F9)
        return ((h ^ (h >> U(32))) % U(size)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The value of each key, -1 where the key surely isn't one of the set; any value for other strangers."""
        out = np.full(len(keys), -1, np.int64)
        left = np.arange(len(keys))
        for level, bits in enumerate(self.bits):
            at = self.place(keys[left], level, len(bits))
            here = bits[at]
            out[left[here]] = self.ranks[level][at[here]]
            left = left[~here]
        if len(self.rest) and len(left):
            at = np.minimum(np.searchsorted(self.rest, keys[left]), len(self.rest) - 1)
            here = self.rest[at] == keys[left]
            out[left[here]] = self.base + at[here]
        return out

    def dump(self) -> tuple[list[bytes], list[int], bytes]:
        return [np.packbits(b).tobytes() for b in self.bits], [len(b) for b in self.bits], self.rest.tobytes()

    @classmethod
    def load(cls, bits: list[bytes], sizes: list[int], rest: bytes) -> PerfectHash:
        out = cls.__new__(cls)
        out.bits = [np.unpackbits(np.frombuffer(b, np.uint8))[:n].astype(bool) for b, n in zip(bits, sizes, strict=True)]
        out.rest = np.frombuffer(rest, U)
        out.index()
        return out


def line_keys(rows: DataFrame, ids: list[str], min_chars: int = MIN_CHARS) -> DataFrame:
    """``key`` and the id columns: the distinct key hashes of each row's text."""

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            keys, at = [], []
            for i, text in enumerate(part.column("text").to_pylist()):
                own = {h for line in (text or "").split("\n") if (h := key_hash(line, min_chars))}
                keys += own
                at += [i] * len(own)
            return [pa.array(keys, pa.binary()), *[part.column(c).take(pa.array(at, pa.int64())) for c in ids]]

        return kernel

    schema = T.StructType([T.StructField("key", T.BinaryType()), *[rows.schema[c] for c in ids]])
    return map_slices(rows.select(*ids, "text"), make, schema)


def doc_order(name: str = "doc_id") -> Column:
    """A document's rank among those that hold a line; a null id is the smallest."""
    return F.coalesce(F.col(name).cast("bigint"), F.lit(LEAST))


def repeated_keys(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """(key, n_docs, keeper) of the keys that at least ``min_docs`` documents hold; partial counts come before the shuffle."""
    rows = docs.select(doc_order().alias("doc"), "text")
    found = line_keys(rows, ["doc"], min_chars).groupBy("key").agg(F.count("*").alias("n_docs"), F.max("doc").alias("keeper"))
    return found.filter(F.col("n_docs") >= min_docs)


def index_shards(keys: DataFrame, shards: int) -> DataFrame:
    """One row a shard: its perfect hash function and its fingerprint, count and keeper arrays."""

    def build(group: pa.Table) -> pa.Table:
        whole = np.frombuffer(b"".join(group["key"].to_pylist()), ">u8").reshape(-1, 2).astype(U)
        mph = PerfectHash(whole[:, 0])
        order = np.empty(len(whole), np.int64)
        order[mph.find(whole[:, 0])] = np.arange(len(whole))
        bits, sizes, rest = mph.dump()
        arrays = [whole[order, 1], group["n_docs"].to_numpy()[order], group["keeper"].to_numpy()[order]]
        values = [group["shard"][:1].combine_chunks(), [bits], [sizes], [rest], *[[x.tobytes()] for x in arrays]]
        return pa.table([v if isinstance(v, pa.Array) else pa.array(v, t.type) for v, t in zip(values, arrow, strict=True)], schema=arrow)

    arrow = pa.schema([("shard", pa.int64()), ("bits", pa.list_(pa.binary())), ("sizes", pa.list_(pa.int64())), *[(c, pa.binary()) for c in ("rest", "prints", "counts", "keepers")]])
    sharded = keys.withColumn("shard", F.pmod(F.xxhash64("key"), F.lit(shards)))
    return sharded.groupBy("shard").applyInArrow(build, "shard bigint, bits array<binary>, sizes array<bigint>, rest binary, prints binary, counts binary, keepers binary")


class LineIndex:
    """The shards' arrays end to end, and lookups in them."""

    def __init__(self, rows: list, shards: int):
        self.shards, self.parts = shards, [None] * shards
        for r in rows:
            mph = PerfectHash.load([bytes(b) for b in r["bits"]], r["sizes"], bytes(r["rest"]))
            self.parts[r["shard"]] = (mph, np.frombuffer(r["prints"], U), np.frombuffer(r["counts"], np.int64), np.frombuffer(r["keepers"], np.int64))

    def look_up(self, keys: list[bytes], shard: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(known, keeper, documents) for each key hash."""
        known, keeper, n = np.zeros(len(keys), bool), np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        whole = np.frombuffer(b"".join(keys), ">u8").reshape(-1, 2).astype(U)
        for s in np.unique(shard):
            if self.parts[s] is None:
                continue
            mph, prints, counts, keepers = self.parts[s]
            own = np.flatnonzero(shard == s)
            at = mph.find(whole[own, 0])
            hit = (at >= 0) & (prints[np.maximum(at, 0)] == whole[own, 1])
            known[own[hit]], keeper[own[hit]], n[own[hit]] = True, keepers[at[hit]], counts[at[hit]]
        return known, keeper, n


def shard_of(keys: list[bytes], shards: int) -> np.ndarray:
    return np.array([xxhash.xxh64_intdigest(k, 42) for k in keys], U).view(np.int64) % shards


def dealt_probes(keyed: DataFrame, ids: list[str], index: DataFrame, shards: int, min_chars: int, min_docs: int) -> DataFrame:
    """(ids, key): the key hashes that each document loses, found by probing the shards' arrays where these lie.

    Key hashes travel to their shard, a large shard's to several tasks, each with the shard's arrays ahead of
    them; a task holds one shard and one batch at a time, however often a line occurs. No line is joined to another.
    """
    names = ["bits", "sizes", "rest", "prints", "counts", "keepers"]
    keys = line_keys(keyed, ids, min_chars).withColumn("shard", F.pmod(F.xxhash64("key"), F.lit(shards)))
    # probes that a task should make for one shard
    many = checkpointed(keys.groupBy("shard").agg(F.ceil(F.count("*") / PROBES).cast("int").alias("tasks")))
    salted = keys.join(F.broadcast(many), "shard").withColumn("salt", F.pmod(F.xxhash64(*ids), F.col("tasks")).cast("int"))
    arrays = index.join(F.broadcast(many), "shard").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("tasks") - 1)))
    none = lambda frame, c: F.lit(None).cast(frame.schema[c].dataType).alias(c)
    rows = salted.select("shard", "salt", "key", *ids, *[none(index, c) for c in names]).unionByName(
        arrays.select("shard", "salt", none(keys, "key"), *[none(keys, c) for c in ids], *names)
    )

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            key, shard = batch.column("key"), batch.column("shard").to_numpy()
            cuts = [*np.flatnonzero(key.is_null().to_numpy(zero_copy_only=False)).tolist(), batch.num_rows]
            begin = 0
            for at in cuts:
                if at > begin and held is not None:
                    own = batch.slice(begin, at - begin)
                    known, keeper, n = held.look_up(own.column("key").to_pylist(), shard[begin:at] * 0)
                    gone = known & (n >= min_docs) & (keeper > own.column("_doc").to_numpy())
                    if gone.any():
                        yield own.filter(pa.array(gone)).select([*ids, "key"])
                if at < batch.num_rows:
                    held = LineIndex([{c: batch.column(c)[at].as_py() for c in names} | {"shard": 0}], 1)
                begin = at + 1

    dealt = rows.repartition("shard", "salt").sortWithinPartitions("shard", "salt", F.col("key").isNotNull())
    return dealt.mapInArrow(probe, T.StructType([*[keys.schema[c] for c in ids], keys.schema["key"]]))


def drop_lines(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, max_bytes: int = MAX_BYTES, texts: bool = True) -> DataFrame:
    """The rows of ``docs`` with ``kept`` (the text left, if ``texts``), ``n_lines``, ``n_dropped`` and ``kept_sha256``.

    A key of at least ``min_chars`` code points found in at least ``min_docs`` documents loses its lines in
    all documents but the one of the largest doc_id (all rows of that id, if it repeats). Each row counts
    as a document; a null id is the smallest. Null and empty texts are one empty line, which stays.
    """
    spark = docs.sparkSession
    names = [c for c in docs.columns if c not in ("kept", "n_lines", "n_dropped", "kept_sha256", "_drop")]
    keys = checkpointed(repeated_keys(docs, min_chars, min_docs))
    count = keys.count()
    # 16 bytes of hash, 8 each of fingerprint, count and keeper, and the bit tables with their ranks
    broadcast = 64 * count <= max_bytes
    shards = max(1, -(-count // SHARD_KEYS))
    index = index_shards(keys, shards)
    if broadcast:
        held = spark.sparkContext.broadcast([r.asDict() for r in index.collect()])
        rows = docs.select(*names)
    else:
        ids = ["_doc", "_print"]
        keyed = docs.select(*names, doc_order().alias("_doc"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("_print"))
        gone = dealt_probes(keyed, ids, checkpointed(index), shards, min_chars, min_docs)
        # a document's own lines at most; equal rows of one id lose the same
        lists = gone.groupBy(*ids).agg(F.collect_set("key").alias("_drop"))
        rows = keyed.join(lists, ids, "left").select(*names, "_drop")
    rest = ("kept string, " if texts else "") + "n_lines bigint, n_dropped bigint, kept_sha256 string"

    def make():
        index = LineIndex(held.value, shards) if broadcast else None

        def kernel(part: pa.RecordBatch) -> list:
            lines = [(t or "").split("\n") for t in part.column("text").to_pylist()]
            own = [np.int64(LEAST if x is None else x) for x in part.column("doc_id").to_pylist()]
            drops = [set() for _ in lines]
            hashes = [[key_hash(x, min_chars) for x in of] for of in lines]
            if broadcast:
                keys, rows = [], []
                for i, hs in enumerate(hashes):
                    found = {h for h in hs if h}
                    keys += found
                    rows += [i] * len(found)
                if keys:
                    known, keeper, n = index.look_up(keys, shard_of(keys, shards) if shards > 1 else np.zeros(len(keys), np.int64))
                    for j in np.flatnonzero(known & (n >= min_docs)):
                        if keeper[j] > own[rows[j]]:
                            drops[rows[j]].add(keys[j])
            else:
                drops = [set(x or ()) for x in part.column("_drop").to_pylist()]
            kept = ["\n".join(x for x, h in zip(of, hs, strict=True) if h not in gone) if gone else "\n".join(of) for of, hs, gone in zip(lines, hashes, drops, strict=True)]
            n_dropped = [sum(h in gone for h in hs) if gone else 0 for hs, gone in zip(hashes, drops, strict=True)]
            out = [part.column(c) for c in names]
            out += [pa.array(kept, pa.string())] * texts
            return [*out, pa.array([len(x) for x in lines], pa.int64()), pa.array(n_dropped, pa.int64()), [hashlib.sha256(k.encode()).hexdigest() for k in kept]]

        return kernel

    return map_slices(rows, make, schema_of(docs, names, rest))


def dedup_lines(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, max_bytes: int = MAX_BYTES) -> DataFrame:
    """The documents with repeated lines dropped from their texts; columns are those of ``docs``.

    ``n_chars``, where there is one, follows the new text. A null text stays null.
    """
    out = drop_lines(docs, min_chars, min_docs, max_bytes)
    text = F.when(F.col("text").isNotNull(), F.col("kept"))
    cols = [text.alias("text") if c == "text" else F.length(text).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns]
    return out.select(*cols)
