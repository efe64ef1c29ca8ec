"""Interval joins that make the pairs, and naive counting over them."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.intervals import END, START
from . import kernels, tiles
from .flow import join_counts

#: Bytes of a pair of longs, for the memory that the pairs would take.
PAIR_BYTES = 16
#: Comparisons that one nested loop makes; beyond them each tile is one of its own.
MAX_COMPARED = 1_000_000_000
#: Tiles of a partition where the pairs come in order.
PART_TILES = 16
#: Members of a class in one row.
MEMBERS = 1024


class GuardError(ValueError):
    """The pairs are predicted to be more than allowed."""


def guard(predicted: int, max_pairs: int | None) -> None:
    if max_pairs is not None and predicted > max_pairs:
        raise GuardError(f"{predicted} pairs ({predicted * PAIR_BYTES} bytes) are over the limit of {max_pairs}")


def guard_compared(probes: int, counted: int, limit: int | None = None) -> None:
    """A nested loop compares every two rows of the sides; it is for small ones."""
    limit = limit or MAX_COMPARED
    if probes * counted > limit:
        raise GuardError(f"{probes} x {counted} comparisons are over the limit of {limit}; tiled, sweep and forward make the same pairs")


def _sides(probes: DataFrame, counted: DataFrame, r: list[str], s: list[str]) -> tuple[DataFrame, DataFrame]:
    return (
        probes.filter(F.col(START) < F.col(END)).select(*r, F.col(START).alias("_r0"), F.col(END).alias("_r1")),
        counted.select(*s, F.col(START).alias("_s0"), F.col(END).alias("_s1")),
    )


MATCH = (lambda: (F.col("_r0") < F.col("_s1")) & (F.col("_s0") < F.col("_r1")))


def theta(probes: DataFrame, counted: DataFrame, r: list[str], s: list[str]) -> DataFrame:
    """Pairs by a nested-loop join on the overlap condition: the plain baseline, for small sides."""
    a, b = _sides(probes, counted, r, s)
    return a.join(b, MATCH()).select(*r, *s)


def tiled(probes: DataFrame, counted: DataFrame, r: list[str], s: list[str], splits: list) -> DataFrame:
    """Pairs by an equi-join on range tiles; a pair is reported in the tile of its later start only."""
    a, b = tiles.replicate(probes.filter(F.col(START) < F.col(END)), splits), tiles.replicate(counted, splits)
    a = a.select(*r, "tile", F.col("first").alias("_ra"), F.col(START).alias("_r0"), F.col(END).alias("_r1"))
    b = b.select(*s, F.col("tile").alias("_tile"), F.col("first").alias("_sa"), F.col(START).alias("_s0"), F.col(END).alias("_s1"))
    owner = F.col("tile") == F.greatest("_ra", "_sa")
    return a.join(b, (F.col("tile") == F.col("_tile")) & owner & MATCH()).select(*r, *s)


def sweep(probes: DataFrame, counted: DataFrame, r: list[str], s: list[str], splits: list, active_set: str = "hash", lazy: bool = False, buffer_cap: int = 1024, method: str = "sweep", grouped: str | None = None) -> DataFrame:
    """Pairs by a sweep (or forward scan) over each tile, in numpy; packed keys only.

    An interval enters a tile at its start or, if it is open at the tile's left edge, at that edge; pairs
    whose later start lies in an earlier tile are left to that tile. Pairs leave a tile in blocks; with ``grouped``, a long
    column of the counted side, they are summed up there, and a tile gives each probe that it pairs once, with the sum of that column.
    """
    return swept(tiles.replicate(probes.filter(F.col(START) < F.col(END)), splits), tiles.replicate(counted, splits), r, s, active_set, lazy, buffer_cap, method, grouped)


def swept(probes: DataFrame, counted: DataFrame, r: list[str], s: list[str], active_set: str, lazy: bool, buffer_cap: int, method: str, grouped: str | None) -> DataFrame:
    """``sweep`` over sides that are dealt to their tiles."""
    kinds = {**{f"r_{c}": probes.schema[c].dataType for c in r}, **{f"s_{c}": counted.schema[c].dataType for c in s}}
    none = lambda c: F.lit(None).cast(kinds[c]).alias(c)
    a = probes.select("tile", "home", START, END, F.lit(True).alias("probe"), *[F.col(c).alias(f"r_{c}") for c in r], *[none(f"s_{c}") for c in s])
    b = counted.select("tile", "home", START, END, F.lit(False).alias("probe"), *[none(f"r_{c}") for c in r], *[F.col(c).alias(f"s_{c}") for c in s])
    fields = [T.StructField(c, probes.schema[c].dataType) for c in r] + [T.StructField(c, counted.schema[c].dataType) for c in s]
    names = [f.name for f in fields]

    def sums(found: Iterator[tuple[np.ndarray, np.ndarray]], weight: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        total, held, size = np.zeros(n, np.int64), [], 0

        def flush() -> None:
            nonlocal held, size
            if held:
                x, y = (np.concatenate([h[i] for h in held]) for i in (0, 1))
                np.add(total, np.bincount(x, weight[y], minlength=n).astype(np.int64), out=total)
                held, size = [], 0

        for x, y in found:
            held.append((x, y))
            size += len(x)
            if size >= max(n, kernels.BLOCK):
                flush()
        flush()
        x = np.flatnonzero(total)
        return x, total[x]

    def one(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        left, right = t.filter(t["probe"]).combine_chunks(), t.filter(pc.invert(t["probe"])).combine_chunks()
        del t
        if not len(left) or not len(right):
            return
        sides = []
        for t in (left, right):
            low, high, home = t[START].to_numpy(), t[END].to_numpy(), t["home"].to_numpy()
            edge = min(low[home].min(initial=high.min()), high.min()) - 1
            sides.append((np.where(home, low, min(edge, low.min())), high, home))
        (r0, r1, rh), (s0, s1, sh) = sides
        if method == "forward":
            found = kernels.forward_scan(r0, r1, s0, s1)
        else:
            keys = np.concatenate([s0, r0, r1, s1])
            kinds = np.repeat([kernels.S_START, kernels.R_START, kernels.R_END, kernels.S_END], [len(s0), len(r0), len(r0), len(s0)])
            who = np.concatenate([np.arange(len(s0)), np.arange(len(r0)), np.arange(len(r0)), np.arange(len(s0))])
            order = kernels.canonical(keys, kinds)
            found = kernels.pair_sweep(kinds[order], who[order], active_set, lazy, buffer_cap)
        # where both were open at the edge, an earlier tile has the pair
        found = ((x[own], y[own]) for x, y in found for own in (rh[x] | sh[y],))
        mine, theirs = [left[f"r_{c}"] for c in r], [right[f"s_{c}"] for c in s]
        if grouped:
            x, n = sums(found, right[f"s_{grouped}"].to_numpy(), len(r0))
            for i in range(0, len(x), kernels.BLOCK):
                yield batch([c.take(pa.array(x[i : i + kernels.BLOCK])) for c in mine] + [pa.array(n[i : i + kernels.BLOCK])])
            return
        held, size, lists = [], 0, [c for c in (*mine, *theirs) if pa.types.is_list(c.type)]
        # a pair is as large as its lists are long on the average
        most = max(1, int(kernels.BLOCK * len(lists) / max(1, sum(pc.sum(pc.list_value_length(c)).as_py() / len(c) for c in lists)))) if lists else kernels.BLOCK
        for x, y in found:
            held.append((x, y))
            size += len(x)
            if size >= most:
                yield from blocks(held, mine, theirs, most)
                held, size = [], 0
        yield from blocks(held, mine, theirs, most)

    def blocks(held: list, mine: list, theirs: list, most: int) -> Iterator[pa.RecordBatch]:
        if held:
            x, y = (np.concatenate([h[i] for h in held]) for i in (0, 1))
            for i in range(0, len(x), most):
                yield batch([c.take(pa.array(x[i : i + most])) for c in mine] + [c.take(pa.array(y[i : i + most])) for c in theirs])

    def batch(columns: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in columns], names)

    return a.unionByName(b).groupBy("tile").applyInArrow(one, T.StructType(fields))


def classes(frame: DataFrame, ids: list[str]) -> DataFrame:
    """(START, END, ids): one row for equal intervals, each id column the list of its members' values, in rows of ``MEMBERS`` at most."""
    equal = Window.partitionBy(START, END).orderBy(START)
    cut = frame.select(START, END, *ids, F.floor((F.row_number().over(equal) - 1) / MEMBERS).alias("_part"))
    held = cut.groupBy(START, END, "_part").agg(F.collect_list(F.struct(*ids)).alias("_m"))
    # a list of structs keeps null ids, of which there is a member all the same
    return held.select(START, END, *[F.col("_m").getField(c).alias(c) for c in ids])


def members(pairs: DataFrame, columns: list[str]) -> DataFrame:
    """All pairs of members of pairs of classes."""
    for c in columns:
        pairs = pairs.select(*[F.explode(x).alias(x) if x == c else x for x in pairs.columns])
    return pairs


def joined(probes: DataFrame, counted: DataFrame, a: str, b: str, splits: Callable[[], list], method: str, active_set: str = "hash", lazy: bool = False, buffer_cap: int = 1024) -> DataFrame:
    """(a, b) of all overlapping rows. Pairs are made between classes of equal intervals, and these are then put out member by member."""
    r, s = classes(probes.filter(F.col(START) < F.col(END)), [a]), classes(counted, [b])
    if method == "theta" and nested(r, s):
        found = theta(r, s, [a], [b])
    elif method in ("theta", "tiled"):
        found = tiled(r, s, [a], [b], splits())
    else:
        found = sweep(r, s, [a], [b], splits(), active_set, lazy, buffer_cap, method)
    return members(found, [a, b])


def nested(r: DataFrame, s: DataFrame, limit: int | None = None) -> bool:
    """Whether a nested loop may compare every two rows; if not, each tile is a nested loop of its own."""
    try:
        guard_compared(r.count(), s.count(), limit)
    except GuardError:
        return False
    return True


def tiled_pieces(probes: DataFrame, counted: DataFrame, splits: list, ordered: bool) -> DataFrame:
    """Pairs of pieces of the same tile by an equi-join; ``ordered`` gives a probe's pairs one after the other.

    For that the pieces of the probes are sorted before the join, which takes them one by one and looks the tile's others up: the pairs themselves need no sort.
    """
    match = (F.col("home") | F.col("_home")) & (F.col("_p0") < F.col("_s1")) & (F.col("_s0") < F.col("_p1"))
    b = counted.select(F.col("tile").alias("_tile"), F.col("home").alias("_home"), "_s0", "_s1", "_w")
    a = probes
    if ordered:
        parts = max(int(probes.sparkSession.conf.get("spark.sql.shuffle.partitions")), (len(splits) + 1) // PART_TILES)
        a, b = a.repartition(parts, "tile").sortWithinPartitions("tile", "_p0", "_p1", "home"), b.hint("shuffle_hash")
    return a.join(b, (F.col("tile") == F.col("_tile")) & match).select("tile", "_p0", "_p1", "home", "_w")


def runs(pairs: DataFrame) -> DataFrame:
    """(tile, _p0, _p1, _n) from pairs that come in the order of the probes' pieces: where a run ends, the running sum less what it was at the run before. Packed keys only."""
    keys, kind = ["tile", "_p0", "_p1"], T.StructType([*(pairs.schema[c] for c in ("tile", "_p0", "_p1")), T.StructField("_n", T.LongType())])

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, 0
        out = lambda cols, n: pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip((*cols, n), shape, strict=True)], schema=shape)
        for b in batches:
            if not len(b):
                continue
            cols = [b[c].to_numpy(zero_copy_only=False) for c in keys]
            shape = pa.schema([(c, b.schema.field(c).type) for c in keys] + [("_n", pa.int64())])
            first = tuple(int(c[0]) for c in cols)
            if last not in (None, first):
                yield out([[x] for x in last], [held])
                held = 0
            sums = np.cumsum(b["_w"].to_numpy(zero_copy_only=False)) + held
            at = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0))
            if len(at):
                yield out([c[at] for c in cols], np.diff(sums[at], prepend=0))
            last, held = tuple(int(c[-1]) for c in cols), int(sums[-1] - (sums[at[-1]] if len(at) else 0))
        if last is not None:
            yield out([[x] for x in last], [held])

    return pairs.select(*keys, "_w").mapInArrow(ends, kind)


def naive(probes: DataFrame, counted: DataFrame, splits: Callable[[], list], join: str = "tiled", agg: str = "hash", active_set: str = "hash", lazy: bool = False, buffer_cap: int = 1024, spill: str | None = None, out: str = "n_overlaps", distinct: bool = True) -> DataFrame:
    """Counts by making all pairs of distinct probes (of all, if not ``distinct``) and grouping them by probe.

    Equal intervals of the counted side are one partner of a pair, which counts as often as there are. In tiles, intervals that are
    equal as far as the tile sees them are one class there (unless not ``distinct``): pairs are made between these classes, grouped by the probe's, and a
    probe has the sum of its pieces.
    ``agg="hash"`` sums in hash tables (sweeps begin with it in the tile); ``"sort"`` orders the pairs by probe (a tiled join
    in the order of its probes makes them so) and takes one number of each run. With ``spill`` the pairs are written to that folder and read again.
    """
    if join not in ("theta", "tiled", "sweep", "forward"):
        raise ValueError("join is one of theta, tiled, sweep, forward")
    own = probes.filter(F.col(START) < F.col(END)).select(START, END)
    times = None if distinct else own.groupBy(F.col(START).alias("_t0"), F.col(END).alias("_t1")).agg(F.count("*").alias("_times"))
    own = (own.distinct() if distinct else own).withColumns({"_p0": F.col(START), "_p1": F.col(END)})
    weighed = counted.groupBy(START, END).agg(F.count("*").alias("_w"))
    r, order, spread, ordered = ["_p0", "_p1"], ["_p0", "_p1"], None, False
    within = "_w" if agg == "hash" and spill is None else None
    if agg not in ("hash", "sort"):
        raise ValueError("agg is hash or sort")
    if join == "theta" and nested(own, weighed):
        pairs = theta(own, weighed, r, ["_w"])
    elif distinct:
        cuts = splits()
        spread, r, order = tiles.pieces(own, cuts, "_p0", "_p1"), ["tile", "_p0", "_p1"], ["home"]
        a = spread.select(*r, "home").distinct()
        b = tiles.pieces(counted, cuts, "_s0", "_s1").groupBy("tile", "home", "_s0", "_s1").agg(F.count("*").alias("_w"))
        if join in ("theta", "tiled"):
            ordered = agg == "sort" and spill is None
            pairs = tiled_pieces(a, b, cuts, ordered)
        else:
            as_points = lambda f, x, y: f.withColumns({START: F.col(x), END: F.col(y)})
            pairs = swept(as_points(a, "_p0", "_p1"), as_points(b, "_s0", "_s1"), [*r, "home"], ["_w"], active_set, lazy, buffer_cap, join, within)
    elif join in ("theta", "tiled"):
        pairs = tiled(own, weighed, r, ["_w"], splits())
    else:
        pairs = sweep(own, weighed, r, ["_w"], splits(), active_set, lazy, buffer_cap, join, within)
    if spill is not None:
        pairs.write.mode("overwrite").parquet(spill)
        pairs = probes.sparkSession.read.schema(pairs.schema).parquet(spill)
    if agg == "hash":
        counts = pairs.groupBy(*r).agg(F.sum("_w").alias("_n"))
    elif ordered and not isinstance(probes.schema[START].dataType, T.StructType):
        counts = runs(pairs)
    else:
        run = Window.partitionBy(*r).orderBy(*order)
        whole = run.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        counts = pairs.select(*r, F.row_number().over(run).alias("_i"), F.sum("_w").over(whole).alias("_n")).filter("_i = 1").drop("_i")
    if spread is not None:
        counts = spread.join(counts, r).groupBy(F.col(START).alias("_p0"), F.col(END).alias("_p1")).agg(F.sum("_n").alias("_n"))
    if times is not None:  # equal probes have made the same pairs so many times
        counts = counts.join(times, (F.col("_p0") == F.col("_t0")) & (F.col("_p1") == F.col("_t1"))).select("_p0", "_p1", F.expr("_n div _times").alias("_n"))
    return join_counts(probes, counts.withColumnsRenamed({"_p0": START, "_p1": END}), (), out)
