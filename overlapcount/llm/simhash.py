"""SimHash near-duplicates over a Gray-ordered hierarchical index.

Distinct fingerprints meet in groups that share a quarter of their bits (with at most three differing
bits, one quarter must agree). A group over ``CAP`` members is cut again by quarters of the bits left;
what is still larger then is dealt into blocks, every two of which meet. Within a group the fingerprints
are sorted by Gray rank; runs of eight form nodes that hold the bits all their members share and no node
above them holds. A search adds up differing bits from the root down and drops a node, with all below it,
as soon as the sum passes the limit. A group gives the edges of a spanning forest, not its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.folders import collected, discard
from .batches import checkpointed, map_slices, schema_of
from .components import components

SHINGLE, DIFFER, SEED = 3, 3, 42
#: Members of a group that one task sorts and searches; times that a larger group is cut by bits.
CAP, CUTS = 4096, 2
FANOUT = 8
U = np.uint64
#: Documents drawn to find frequent shingles, and how many of these are known at most; both only order the work.
DRAWN, FREQUENT = 1 << 15, 1 << 16
#: Parts of the hashes whose parities screen pairs before their sets are fetched.
PARITIES = 1024
#: Turns of one partner a row at most, before all pairs still apart; so many open pairs a row call for a further turn in any case.
TURNS, CROWDED = 12, 64
#: Bounds on sizes are eased by this, against rounding; the likeness itself is not.
SLACK = 1e-9


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """64 bits: each is 1 if set in over half of the hashes of the word shingles, repeats included."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    spelled = map(b" ".join, zip(*[words[i:] for i in range(shingle)], strict=False)) if len(words) >= shingle else [b" ".join(words)]
    n = max(1, len(words) - shingle + 1)
    digest, seed = xxhash.xxh64_intdigest, SEED
    return majority(np.fromiter((digest(s, seed) for s in spelled), "<u8", n))


def majority(hashes: np.ndarray) -> int:
    """The bits set in over half of the hashes; zero if there are none."""
    return int(np.packbits(bit_counts(hashes) * 2 > len(hashes), bitorder="little").view("<u8")[0]) if len(hashes) else 0


def bit_counts(hashes: np.ndarray) -> np.ndarray:
    """How many rows have each bit; rows of one or more 64-bit words."""
    rows = hashes.reshape(len(hashes), -1).view(np.uint8)
    counts = np.zeros(rows.shape[1] * 8, np.int64)
    for i in range(0, len(rows), 255):  # sums of 255 bits fit a byte
        counts += np.unpackbits(rows[i : i + 255], axis=1, bitorder="little").sum(0, dtype=np.uint8)
    return counts


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp) a row; fp is the fingerprint as a signed bigint, zero for null and wordless texts."""

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            values = [fingerprint(t, shingle) for t in part.column("text").to_pylist()]
            return [part.column("doc_id"), pa.array(np.array(values, U).view(np.int64))]

        return kernel

    return map_slices(docs.select("doc_id", "text"), make, schema_of(docs, ["doc_id"], "fp bigint"))


def masks(cuts: int, parts: int) -> list[int]:
    """Bit masks of all ways to pick a part of the bits, then a part of the rest, and so on."""

    def split(bits: list[int]) -> list[list[int]]:
        return [bits[len(bits) * i // parts : len(bits) * (i + 1) // parts] for i in range(parts)]

    def cut(rest: list[int], held: int, depth: int) -> list[int]:
        if not depth:
            return [held]
        return [m for own in split(rest) for m in cut([b for b in rest if b not in own], held | sum(1 << b for b in own), depth - 1)]

    return cut(list(range(64)), 0, cuts + 1)


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """Position of each code in the order in which neighbours differ in one bit."""
    rank = codes.copy()
    for shift in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> U(shift)
    return rank


class GrayIndex:
    """Fingerprints of many groups, by group and Gray rank, under nodes of FANOUT children."""

    def __init__(self, group: np.ndarray, codes: np.ndarray):
        order = np.lexsort((gray_rank(codes), group))
        self.order, self.group, self.codes = order, group[order], codes[order]
        both_and, both_or, owner = self.codes, self.codes, self.group
        begin = np.arange(len(codes))
        #: From the leaves up: shared bits, their values, first child, first leaf.
        self.levels = [(~(both_and ^ both_or), both_and, None, begin)]
        while True:
            heads = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]])) if len(owner) else np.zeros(0, int)
            if len(heads) == len(owner) and len(self.levels) > 1:
                break
            within = np.arange(len(owner)) - np.repeat(heads, np.diff(np.append(heads, len(owner))))
            first = np.flatnonzero(within % FANOUT == 0)
            both_and, both_or = np.bitwise_and.reduceat(both_and, first), np.bitwise_or.reduceat(both_or, first)
            owner, begin = owner[first], begin[first]
            self.levels.append((~(both_and ^ both_or), both_and, first, begin))

    def links(self, limit: int) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of positions that join all members within ``limit`` bits of each other, by chains."""
        n = len(self.codes)
        step = np.bitwise_count(self.codes[1:] ^ self.codes[:-1]) <= limit
        step &= self.group[1:] == self.group[:-1]
        run = np.concatenate([[0], np.cumsum(~step)])
        chain = np.flatnonzero(step)
        left, right = [chain], [chain + 1]
        ends = [np.append(begin[1:], n) for *_, begin in self.levels]
        roots = np.searchsorted(self.group[self.levels[-1][3]], self.group)
        for a in range(0, n, 1024):
            query = np.arange(a, min(n, a + 1024))
            node, held, sum_ = roots[query], np.zeros(len(query), U), np.zeros(len(query), np.uint8)
            for level in range(len(self.levels) - 1, -1, -1):
                shared, value, first, begin = self.levels[level]
                own = shared[node] & ~held
                sum_ = sum_ + np.bitwise_count((self.codes[query] ^ value[node]) & own)
                end = ends[level][node]
                # nothing beyond the limit, nothing before the query itself, nothing that its own chain joins
                ok = (sum_ <= limit) & (end > query + 1) & ~((run[begin[node]] == run[query]) & (run[end - 1] == run[query]))
                query, node, sum_ = query[ok], node[ok], sum_[ok]
                if not level:
                    break
                held = shared[node]
                last = np.append(first[1:], len(self.levels[level - 1][0]))
                width = last[node] - first[node]
                query, sum_, held = np.repeat(query, width), np.repeat(sum_, width), np.repeat(held, width)
                node = np.repeat(first[node], width) + np.arange(width.sum()) - np.repeat(np.cumsum(width) - width, width)
            _, one = np.unique(run[query] * n + run[node], return_index=True)
            left.append(query[one])
            right.append(node[one])
        return np.concatenate(left), np.concatenate(right)


def forest(left: np.ndarray, right: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The links, taken in order, that join two parts not joined before."""
    parent = list(range(n))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    kept = []
    for i, (x, y) in enumerate(zip(left.tolist(), right.tolist(), strict=True)):
        x, y = find(x), find(y)
        if x != y:
            parent[max(x, y)] = min(x, y)
            kept.append(i)
    return left[kept], right[kept]


def group_edges(groups: DataFrame, limits: tuple[int, ...] = (DIFFER,)) -> DataFrame:
    """(a, b) edges of a spanning forest of each group; ``groups`` has ``key``, ``fp`` and ``vertex``, what an edge names.

    With several limits, in ascending order, edges of fewer differing bits go before others.
    """

    def edges(key: np.ndarray, fp: np.ndarray, vertex: np.ndarray) -> pa.RecordBatch:
        size = np.diff(np.append(np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])), len(key)))
        many = np.repeat(size, size) > 1
        a = b = np.zeros(0, np.int64)
        if many.any():
            index = GrayIndex(key[many], fp[many].view(U))
            names = vertex[many][index.order]
            found = [index.links(limit) for limit in limits]
            a, b = (names[x] for x in forest(*(np.concatenate(x) for x in zip(*found, strict=True)), len(names)))
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 3
        for batch in batches:
            if not batch.num_rows:
                continue
            held = [np.concatenate([x, batch.column(c).to_numpy()]) for x, c in zip(held, ("key", "fp", "vertex"), strict=True)]
            # the last group may go on in the next batch
            whole = int(np.searchsorted(held[0], held[0][-1]))
            if whole:
                yield edges(*[x[:whole] for x in held])
                held = [x[whole:] for x in held]
        if len(held[0]):
            yield edges(*held)

    dealt = groups.select("key", "fp", "vertex").repartition("key").sortWithinPartitions("key")
    return dealt.mapInArrow(run, "a bigint, b bigint")


def in_blocks(hot: DataFrame, cap: int, columns: Sequence[str] = ("fp", "vertex")) -> DataFrame:
    """Groups of ``n`` members over ``cap`` as pairs of blocks of about ``cap``: every two members meet in one."""
    blocks = hot.withColumn("k", F.ceil(F.col("n") / cap).cast("int")).withColumn("own", F.pmod(F.xxhash64("vertex"), F.col("k")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("other")
    dealt = blocks.select(*columns, "key", "own", other)
    return dealt.select(*columns, F.xxhash64("key", F.least("own", "other"), F.greatest("own", "other")).alias("key"))


def near_edges(fps: DataFrame, limit: int = DIFFER, cap: int = CAP, cuts: int = CUTS) -> DataFrame:
    """Edges that join all distinct fingerprints at ``limit`` or fewer differing bits, through chains.

    ``fps`` has distinct ``fp``. The key of a group is a hash of the mask and the bits under it; groups that
    a collision throws together are searched as one, which adds no false link.
    """
    left, out = fps.select("fp"), None
    ways: list[int] = []
    for depth in range(cuts + 1):
        ways = masks(depth, limit + 1)
        # the cuts of a mask follow each other in the list of the next depth
        own = F.col("way") * (limit + 1) if depth else F.lit(0)
        next_ = F.transform(F.sequence(F.lit(0), F.lit(limit)), lambda j: (own + j).cast("int"))
        cut = left.select("fp", F.explode(next_).alias("way"))
        mask = F.element_at(F.array(*[F.lit(signed(m)) for m in ways]), F.col("way") + 1)
        keyed = cut.select("fp", F.col("fp").alias("vertex"), "way", F.xxhash64("way", F.col("fp").bitwiseAND(mask)).alias("key"))
        sizes = checkpointed(keyed.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") > cap))
        hot = not sizes.isEmpty()
        edges = group_edges(keyed.join(sizes, "key", "left_anti") if hot else keyed, (limit,))
        out = edges if out is None else out.unionByName(edges)
        if not hot:
            return out
        left = keyed.join(sizes, "key")
    return out.unionByName(group_edges(in_blocks(left, cap), (limit,)))


def near_duplicates(docs: DataFrame, limit: int = DIFFER, shingle: int = SHINGLE, cap: int = CAP) -> DataFrame:
    """(doc_id, fingerprint, component_id) a row of ``docs``; component_id is the smallest doc_id reachable.

    Null and wordless texts have fingerprint zero and link like any other; a null id takes part but is never
    the smallest unless it is alone. Repeated rows stay.
    """
    signs = checkpointed(fingerprints(docs, shingle))
    fps = checkpointed(signs.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = components(near_edges(fps, limit, cap)).select(F.col("node").alias("fp"), "root")
    labelled = fps.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = labelled.groupBy("root").agg(F.min("first").alias("component_id"))
    named = labelled.join(least, "root").select("fp", "component_id")
    return signs.join(named, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def shingles(text: str | None, shingle: int) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; a text of fewer words is one shingle, a wordless text has none."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, U)
    spelled = set(map(b" ".join, zip(*[words[i:] for i in range(shingle)], strict=False))) if len(words) >= shingle else {b" ".join(words)}
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(s, SEED) for s in spelled), U, len(spelled)))


def named(sets: list[np.ndarray]) -> np.ndarray:
    """A vertex for each shingle set: equal sets are one vertex."""
    return np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], U).view(np.int64)


def prefix_size(n: np.ndarray | int, similarity: float):
    """So many first shingles of a set of n, in one order for all sets: two sets that are alike share one of them."""
    return n - np.ceil(similarity * n - SLACK).astype(np.int64) + 1


def frequent(docs: DataFrame, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes, sorted, and counts of the shingles that are frequent in a sample of about DRAWN documents.

    They only order the shingles, rare ones first, so that few sets meet at a prefix; any order is exact.
    """
    share = min(1.0, DRAWN / max(1, docs.count()))
    drawn = docs.filter(F.pmod(F.xxhash64("text"), F.lit(1 << 20)) < int(share * (1 << 20))).select("text")

    def make():
        return lambda part: [pa.array(np.concatenate([shingles(t, shingle) for t in part.column("text").to_pylist()]).view(np.int64))]

    each = map_slices(drawn, make, schema_of(docs, [], "h bigint"))
    top = each.groupBy("h").agg(F.count("*").alias("n")).filter("n > 2").orderBy(F.desc("n"), "h").limit(FREQUENT).toArrow()
    h, n = top.column("h").to_numpy().view(U), top.column("n").to_numpy()
    order = np.argsort(h)
    return h[order], n[order]


def prefixes(docs: DataFrame, similarity: float, shingle: int) -> DataFrame:
    """(key, vertex, size, rest): the prefix shingles of each document's set; rest counts the shingles from this one on."""
    held = docs.sparkSession.sparkContext.broadcast(frequent(docs, shingle))

    def make():
        known, counts = held.value

        def ordered(s: np.ndarray) -> np.ndarray:
            if not len(known) or not len(s):
                return s
            at = np.minimum(np.searchsorted(known, s), len(known) - 1)
            return s[np.lexsort((s, np.where(known[at] == s, counts[at], 0)))]

        def kernel(part: pa.RecordBatch) -> list:
            sets = [shingles(t, shingle) for t in part.column("text").to_pylist()]
            size = np.array([len(s) for s in sets], np.int64)
            many = np.where(size > 0, prefix_size(size, similarity), 0)
            key = np.concatenate([ordered(s)[:n] for s, n in zip(sets, many, strict=True)]).view(np.int64)
            rest = np.repeat(size + np.cumsum(many) - many, many) - np.arange(many.sum())
            return [pa.array(key), pa.array(np.repeat(named(sets), many)), pa.array(np.repeat(size, many).astype(np.int32)), pa.array(rest.astype(np.int32))]

        return kernel

    return map_slices(docs.select("text"), make, schema_of(docs, [], "key bigint, vertex bigint, size int, rest int"))


def shared(rows: DataFrame) -> DataFrame:
    """The rows whose key another vertex has too; of equal rows one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # the last row is held back until the next one is known
        held, met = None, False
        for batch in batches:
            if not batch.num_rows:
                continue
            if held is not None:
                batch = pa.Table.from_batches([held, batch]).combine_chunks().to_batches()[0]
            key, vertex = (batch.column(c).to_numpy() for c in ("key", "vertex"))
            new = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (vertex[1:] != vertex[:-1])]))
            key = key[new]
            next_ = np.concatenate([key[1:] == key[:-1], [False]])
            keep = next_ | np.concatenate([[met], next_[:-1]])
            out = batch.take(pa.array(new))
            yield out.slice(0, len(new) - 1).filter(pa.array(keep[:-1]))
            held, met = out.slice(len(new) - 1), bool(keep[-1])
        if held is not None and met:
            yield held

    dealt = rows.repartition("key").sortWithinPartitions("key", "size", "vertex")
    return dealt.mapInArrow(run, rows.schema)


def candidates(rows: DataFrame, similarity: float, turn: int | None = None) -> DataFrame:
    """(a, b): pairs of vertices with different ``root`` that share a key and may be alike by their sizes and rests.

    All pairs of a key, or in a ``turn`` each row with the next one of another root, in an order of the
    vertices that each turn draws anew. Rests are short at a key that two sets share after their first
    common one, so later keys seldom propose a pair again.
    """
    whole = turn is None

    def pairs(key: np.ndarray, order: np.ndarray, size: np.ndarray, rest: np.ndarray, vertex: np.ndarray, root: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, int)
        open_ = np.minimum.reduceat(root, first) < np.maximum.reduceat(root, first) if len(key) else np.zeros(0, bool)
        at, step = np.flatnonzero(np.repeat(open_, np.diff(np.append(first, len(key))))), 1
        ends = np.append(np.flatnonzero((key[1:] != key[:-1]) | (root[1:] != root[:-1])) + 1, len(key))
        while len(at) and (whole or step == 1):
            to = at + step if whole else ends[np.searchsorted(ends, at, "right")]
            at, to = at[to < len(key)], to[to < len(key)]
            # all pairs go by ascending size: once the other set is too large, all further ones are
            near = (key[at] == key[to]) & (np.minimum(size[at], size[to]) >= similarity * np.maximum(size[at], size[to]) - SLACK)
            at, to = at[near], to[near]
            hit = (root[at] != root[to]) & (np.minimum(rest[at], rest[to]) * (1 + similarity) >= similarity * (size[at] + size[to]) - SLACK)
            yield np.minimum(vertex[at[hit]], vertex[to[hit]]), np.maximum(vertex[at[hit]], vertex[to[hit]])
            step += 1

    def packed(columns: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        found, n = [], 0
        for pair in pairs(*columns):
            found.append(pair)
            n += len(pair[0])
            if n > 1 << 16:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], ["a", "b"])
                found, n = [], 0
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], ["a", "b"])

    names = ["key", "order", "size", "rest", "vertex", "root"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * len(names)
        for batch in batches:
            if not batch.num_rows:
                continue
            held = [np.concatenate([x, batch.column(c).to_numpy()]) for x, c in zip(held, names, strict=True)]
            # the last key may go on in the next batch
            end = int(np.searchsorted(held[0], held[0][-1])) if whole else len(held[0])
            yield from packed([x[:end] for x in held])
            held = [x[end if whole else end - 1 :] for x in held]
        yield from packed(held)

    order = F.col("size").cast("bigint") if whole else F.xxhash64("vertex", F.lit(turn))
    dealt = rows.withColumn("order", order).select(*names).repartition("key").sortWithinPartitions("key", "order", "vertex")
    return dealt.mapInArrow(run, "a bigint, b bigint").distinct()


def open_pairs(rows: DataFrame) -> int:
    """How many pairs of rows share a key and have different roots."""
    sizes = rows.groupBy("key", "root").agg(F.count("*").alias("n")).groupBy("key").agg(F.sum("n").alias("n"), F.sum(F.col("n").cast("decimal(38,0)") * F.col("n")).alias("own"))
    return int(sizes.agg(F.sum(F.col("n").cast("decimal(38,0)") * F.col("n") - F.col("own")) / 2).first()[0] or 0)


def parities(s: np.ndarray) -> bytes:
    """Whether each of PARITIES parts of the hashes holds an odd number of the set; two sets differ in at least as many shingles as parts."""
    return np.packbits(np.bincount((s >> U(64 - PARITIES.bit_length() + 1)).astype(np.int64), minlength=PARITIES) & 1).tobytes()


def screened(pairs: DataFrame, vertices: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) without those whose parities differ in more parts than alike sets differ in shingles."""
    of = lambda end: vertices.select(F.col("vertex").alias(end), F.col("size").alias(f"size_{end}"), F.col("parity").alias(f"parity_{end}"))

    def screen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), U).reshape(batch.num_rows, -1) for c in ("parity_a", "parity_b"))
            sizes = batch.column("size_a").to_numpy() + batch.column("size_b").to_numpy()
            may = np.bitwise_count(x ^ y).sum(1, dtype=np.int64) * (1 + similarity) <= (1 - similarity) * sizes + SLACK
            yield batch.filter(pa.array(may)).select(["a", "b"])

    return pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "size_a", "size_b", "parity_a", "parity_b").mapInArrow(screen, "a bigint, b bigint")


def shingle_sets(docs: DataFrame, vertices: DataFrame, shingle: int) -> DataFrame:
    """(vertex, shingles) for the given vertices at least, one row each; the set as packed 64-bit hashes.

    ``vertices`` names a text of each by its hash (``print``). A bit map of these, of fixed size, keeps nearly all
    other texts from being cut into shingles.
    """
    place = vertices.select(F.shiftrightunsigned("print", 44).alias("word"), F.expr("shiftleft(1L, cast(shiftrightunsigned(print, 38) & 63 as int))").alias("bit"))
    found = place.groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    bits = np.zeros(1 << 20, U)
    bits[found.column("word").to_numpy()] = found.column("bits").to_numpy().view(U)
    held = docs.sparkSession.sparkContext.broadcast(bits)

    def make():
        wanted = held.value

        def kernel(part: pa.RecordBatch) -> list:
            p = part.column("print").to_numpy().view(U)
            keep = np.flatnonzero(wanted[p >> U(44)] >> (p >> U(38) & U(63)) & U(1))
            sets = [shingles(t, shingle) for t in part.column("text").take(pa.array(keep)).to_pylist()]
            return [pa.array(named(sets)), pa.array([s.tobytes() for s in sets], pa.binary())]

        return kernel

    return map_slices(docs.select("text", text_print().alias("print")), make, schema_of(docs, [], "vertex bigint, shingles binary")).dropDuplicates(["vertex"])


def text_print() -> Column:
    return F.xxhash64(F.coalesce("text", F.lit("")))


class ShingleSets:
    """The whole shingle sets of the vertices asked for so far, each read from the documents once and held in the shared folder."""

    def __init__(self, docs: DataFrame, vertices: DataFrame, shingle: int):
        self.docs, self.vertices, self.shingle, self.parts = docs, vertices.select("vertex", "print"), shingle, []

    def of(self, pairs: DataFrame) -> DataFrame:
        """(vertex, shingles) of the ends of some pairs."""
        wanted = pairs.select(F.explode(F.array("a", "b")).alias("vertex")).distinct()
        missing = wanted
        for part in self.parts:
            missing = missing.join(part, "vertex", "left_anti")
        missing = checkpointed(missing.join(self.vertices, "vertex"))
        if not missing.isEmpty():
            more = shingle_sets(self.docs, missing, self.shingle).join(missing.select("vertex"), "vertex", "left_semi")
            self.parts.append(checkpointed(more))
        discard(missing)
        held = self.parts[0]
        for part in self.parts[1:]:
            held = held.unionByName(part)
        return held.join(wanted, "vertex", "left_semi") if len(self.parts) > 1 else held

    def discard(self) -> None:
        discard(*self.parts)


def confirmed(pairs: DataFrame, sets: ShingleSets, similarity: float) -> DataFrame:
    """The pairs (a, b) of vertices whose whole shingle sets are at least ``similarity`` alike (Jaccard); ``pairs`` is read twice."""
    if pairs.isEmpty():
        return pairs
    held = sets.of(pairs)
    of = lambda end: held.select(F.col("vertex").alias(end), F.col("shingles").alias(f"set_{end}"))

    def alike(x: bytes, y: bytes) -> bool:
        x, y = np.frombuffer(x, U), np.frombuffer(y, U)
        both = len(np.intersect1d(x, y, assume_unique=True))
        return both / (len(x) + len(y) - both) >= similarity

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = [alike(x.as_py(), y.as_py()) for x, y in zip(batch.column("set_a"), batch.column("set_b"), strict=True)]
            yield batch.filter(pa.array(good, pa.bool_())).select(["a", "b"])

    return checkpointed(pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "set_a", "set_b").mapInArrow(verify, "a bigint, b bigint"))


def gray_pairs(vertices: DataFrame, limit: int = DIFFER, cap: int = CAP) -> DataFrame:
    """(a, b): vertices linked by their fingerprints through the Gray-ordered index, by chains; equal fingerprints go through one vertex."""
    heads = checkpointed(vertices.groupBy("fp").agg(F.min("vertex").alias("head")))
    of = lambda end: heads.select(F.col("fp").alias(end), F.col("head").alias(f"head_{end}"))
    across = near_edges(heads, limit, cap).join(of("a"), "a").join(of("b"), "b").select(F.col("head_a").alias("a"), F.col("head_b").alias("b"))
    same = vertices.join(heads, "fp").filter("vertex <> head").select(F.col("vertex").alias("a"), F.col("head").alias("b"))
    return across.unionByName(same).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def similar_documents(docs: DataFrame, similarity: float = 0.8, shingle: int = 5, cap: int = CAP) -> DataFrame:
    """(doc_id, component_id): documents linked by word-shingle sets at least ``similarity`` alike (Jaccard).

    The Gray-ordered index over 64-bit SimHash fingerprints proposes pairs first. No bound on differing bits
    both finds all sets this alike and leaves the others, so the rest comes from an exact search: alike sets share one of their first
    shingles in a common order, and all pairs that share one and may be alike by size, place and parities
    are confirmed on the whole sets, as is every pair of the index. One partner of another part for each row goes
    first, in turns, while many pairs are left and most partners are alike; then all pairs whose ends are
    still apart. Nulls, ties and repeated rows as in ``near_duplicates``.
    """

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            sets = [shingles(t, shingle) for t in part.column("text").to_pylist()]
            codes = np.array([majority(x) for x in sets], U).view(np.int64)
            return [part.column("doc_id"), part.column("print"), pa.array(named(sets)), pa.array(codes), pa.array([len(x) for x in sets], pa.int64()), pa.array([parities(x) for x in sets], pa.binary())]

        return kernel

    texts = docs.select("doc_id", text_print().alias("print"), "text")
    signs = checkpointed(map_slices(texts, make, schema_of(docs, ["doc_id"], "print bigint, vertex bigint, fp bigint, size bigint, parity binary")))
    facts = (("doc_id", "first"), ("print", "print"), ("fp", "fp"), ("size", "size"), ("parity", "parity"))
    vertices = checkpointed(signs.groupBy("vertex").agg(*[F.min(c).alias(n) for c, n in facts]))
    rows, sets = checkpointed(shared(prefixes(docs, similarity, shingle))), ShingleSets(docs, vertices, shingle)
    collected(docs.sparkSession)
    n = rows.count()

    def turn_of(proposed: DataFrame) -> tuple[DataFrame, float]:
        """The links among some pairs, and their share of those that the screen let through."""
        screened_ = checkpointed(screened(proposed, vertices, similarity))
        found = confirmed(screened_, sets, similarity)
        share = found.count() / max(1, screened_.count())
        if found is not screened_:
            discard(screened_)
        collected(docs.sparkSession)
        return found, share

    def apart() -> DataFrame:
        parts = components(near).select(F.col("node").alias("vertex"), "root")
        return checkpointed(rows.join(parts, "vertex", "left").withColumn("root", F.coalesce("root", "vertex")))

    tried = checkpointed(gray_pairs(vertices, cap=cap).unionByName(candidates(rows.withColumn("root", F.col("vertex")), similarity, 0)).distinct())
    near, share = turn_of(tried)
    left = apart()
    for turn in range(1, TURNS):
        pairs = open_pairs(left)
        if share == 0 or pairs <= n or (share < 0.75 and pairs <= CROWDED * n):
            break
        fresh = checkpointed(candidates(left, similarity, turn).join(tried, ["a", "b"], "left_anti"))
        found, share = turn_of(fresh)
        if share:
            tried, near = tried.unionByName(fresh), near.unionByName(found)
            discard(left)
            left = apart()
    large = checkpointed(left.groupBy("key").agg(F.count("*").alias("n"), (F.min("root") < F.max("root")).alias("open")).filter(F.col("n") > cap))
    rest = left
    if not large.isEmpty():
        kept = ["size", "rest", "vertex", "root"]
        hot = in_blocks(left.join(large.filter("open").drop("open"), "key"), cap, kept)
        rest = left.join(large, "key", "left_anti").select(*kept, "key").unionByName(hot)
    others = checkpointed(candidates(rest, similarity).join(tried, ["a", "b"], "left_anti"))
    found, _ = turn_of(others)
    roots = components(near.unionByName(found)).select(F.col("node").alias("vertex"), "root")
    discard(rows, left, large, others)
    sets.discard()
    labelled = checkpointed(vertices.select("vertex", "first").join(roots, "vertex", "left").withColumn("root", F.coalesce("root", "vertex")))
    discard(vertices)
    least = labelled.groupBy("root").agg(F.min("first").alias("component_id"))
    return signs.select("doc_id", "vertex").join(labelled.join(least, "root").select("vertex", "component_id"), "vertex").select("doc_id", "component_id")


def dedup(docs: DataFrame, similarity: float = 0.8, shingle: int = 5) -> DataFrame:
    """The documents with the smallest doc_id of each group of similar documents, one row each; columns are those of ``docs``.

    Rows without an id stay only if their group has no id at all; of several such rows one stays.
    """
    found = similar_documents(docs, similarity, shingle)
    name = F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("_id")
    keep = found.filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(name).distinct()
    return docs.withColumn("_id", name).join(keep, "_id", "left_semi").dropDuplicates(["_id"]).select(*docs.columns)
