"""Net-flow counting: what has opened before a probe ends, less what has closed before it starts.

The scalars of a sequential sweep are prefix sums over the ordered keys, so every plan here is a
different way to look two prefix sums up; none keeps a set of open intervals, and none sees a pair.
All take normalised frames (START, END) and return the probes with the column ``out``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.intervals import END, RESERVED, START
from ..plans.endpoints import bucket_of, collapse, constant, explode_points
from ..plans.planner import BROADCAST_LIMIT, KEY_PAIR, TIMELINE_ROW
from ..plans.prefix import bucket_totals, offsets, running


class TooLarge(ValueError):
    """A side that a plan would broadcast is over its limit."""


def value(n: Column, out: str) -> Column:
    """The count of a probe: null keys give null, empty probes and probes without match give zero."""
    return F.when(F.col(START).isNull() | F.col(END).isNull(), F.lit(None)).when(F.col(START) >= F.col(END), F.lit(0)).otherwise(F.coalesce(n, F.lit(0))).alias(out)


def timeline(counted: DataFrame, probes: DataFrame | None, splits: list, by: tuple[str, ...] = (), weight: Column | None = None) -> DataFrame:
    """One row a key: weight opened (``ds``) and closed (``de``) up to it."""
    return running(collapse(counted, probes, by, weight), "k", ["ds", "de"], splits, by)


def look_up(probes: DataFrame, line: DataFrame, by: tuple[str, ...], out: str, small: bool) -> DataFrame:
    hint = F.broadcast if small else lambda f: f
    opened = line.select(*[F.col(c).alias(f"{c}_1") for c in by], F.col("k").alias(f"{RESERVED}k1"), F.col("ds").alias(f"{RESERVED}opened"))
    closed = line.select(*[F.col(c).alias(f"{c}_0") for c in by], F.col("k").alias(f"{RESERVED}k0"), F.col("de").alias(f"{RESERVED}closed"))
    on = lambda i, key: _all([F.col(c).eqNullSafe(F.col(f"{c}_{i}")) for c in by] + [F.col(key) == F.col(f"{RESERVED}k{i}")])
    rows = probes.join(hint(opened), on(1, END), "left").join(hint(closed), on(0, START), "left")
    return rows.select(*kept(probes, out), value(F.col(f"{RESERVED}opened") - F.col(f"{RESERVED}closed"), out))


def kept(probes: DataFrame, out: str) -> list[Column]:
    """The probes' own columns; one of the name of the count gives way."""
    return [F.col(f"`{c}`") for c in probes.columns if not c.startswith(RESERVED) and c != out]


def _all(conds: list[Column]) -> Column:
    whole = conds[0]
    for c in conds[1:]:
        whole = whole & c
    return whole


def lookup(probes: DataFrame, counted: DataFrame, splits: list, by: tuple[str, ...] = (), weight: Column | None = None, out: str = "n_overlaps") -> DataFrame:
    """Collapsed timeline, joined to the probes at their end and at their start."""
    return look_up(probes, timeline(counted, probes, splits, by, weight), by, out, small=False)


def broadcast(probes: DataFrame, counted: DataFrame, splits: list, by: tuple[str, ...] = (), weight: Column | None = None, out: str = "n_overlaps", limit: int = BROADCAST_LIMIT, sure: bool = False) -> DataFrame:
    """Like ``lookup`` with the timeline broadcast. Unless its size is ``sure``, its rows are counted first; over the limit it raises TooLarge."""
    n = 0 if sure else collapse(counted, probes, by, weight).count()
    if n * TIMELINE_ROW > limit:
        raise TooLarge(f"a timeline of {n} rows is over the limit of {limit} bytes")
    return look_up(probes, timeline(counted, probes, splits, by, weight), by, out, small=True)


def search(probes: DataFrame, counted: DataFrame, out: str = "n_overlaps", limit: int = BROADCAST_LIMIT) -> DataFrame:
    """Binary search in two broadcast sorted key arrays; packed keys only."""
    n = counted.count()
    if n * KEY_PAIR > limit:
        raise TooLarge(f"{n} counted intervals are over the limit of {limit} bytes")
    keys = counted.select(START, END).toArrow()
    context = counted.sparkSession.sparkContext
    starts, ends = (context.broadcast(np.sort(keys.column(c).to_numpy())) for c in (START, END))
    keep = [c for c in probes.columns if not c.startswith(RESERVED) and c != out]
    schema = T.StructType([*[probes.schema[c] for c in keep], T.StructField(out, T.LongType())])

    def run(batches):
        for b in batches:
            low, high = b.column(START), b.column(END)
            null = low.is_null().to_numpy(zero_copy_only=False) | high.is_null().to_numpy(zero_copy_only=False)
            x, y = (c.fill_null(0).to_numpy() for c in (low, high))
            n = np.where(x < y, np.searchsorted(starts.value, y) - np.searchsorted(ends.value, x), 0)
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in keep], pa.array(n, mask=null)], [*keep, out])

    return probes.mapInArrow(run, schema)


def search_shards(probes: DataFrame, counted: DataFrame, splits: list, out: str = "n_overlaps") -> DataFrame:
    """Binary search where the counted side is too large to broadcast: each bucket's probe points in the sorted keys of that bucket.

    Points and keys come as distinct ones, so a bucket holds no more of them than its bounds were placed for; what lies before
    a bucket is added to what its search finds.
    """
    keys = collapse(counted).withColumn("bucket", bucket_of(F.col("k"), splits))
    none = F.lit(None).cast("bigint")
    points = probes.select(F.explode(F.array(START, END)).alias("k")).filter(F.col("k").isNotNull()).distinct()
    rows = keys.select("bucket", "k", "ds", "de").unionByName(points.select(bucket_of(F.col("k"), splits).alias("bucket"), "k", none.alias("ds"), none.alias("de")))

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        held = t["ds"].is_valid().to_numpy()
        k, ds, de = (t[c].fill_null(0).to_numpy() for c in ("k", "ds", "de"))
        order = np.argsort(k[held])
        sums = [np.concatenate([[0], np.cumsum(x[held][order])]) for x in (ds, de)]
        sought = k[~held]
        at = np.searchsorted(k[held][order], sought, "right")
        for i in range(0, len(sought), 1 << 16):
            part = at[i : i + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), key[0].as_py(), np.int32)), pa.array(sought[i : i + (1 << 16)]), *[pa.array(x[part]) for x in sums]], ["bucket", "k", "ds", "de"])

    found = rows.groupBy("bucket").applyInArrow(run, "bucket int, k bigint, ds bigint, de bigint")
    # every bucket of the counted side has an offset; of one without counted keys the last before it holds
    totals = keys.sparkSession.range(len(splits) + 1).select(F.col("id").cast("int").alias("bucket")).join(bucket_totals(keys, ["ds", "de"]), "bucket", "left")
    before = F.broadcast(offsets(totals, ["ds", "de"]))
    whole = lambda c: (F.col(c) + F.coalesce(f"_o_{c}", F.lit(0))).cast("bigint").alias(c)
    return look_up(probes, found.join(before, "bucket", "left").select("k", whole("ds"), whole("de")), (), out, small=False)


def scanned_points(probes: DataFrame, counted: DataFrame, by: tuple[str, ...] = (), weight: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """The points of the distinct probes, and these with the counted side's collapsed points: what a sweep puts in order."""
    own = probes.select(*by, START, END).filter(F.col(START) < F.col(END)).distinct()
    marks = explode_points(own, "R", by, carry=(START, END))
    points = collapse(counted, None, by, weight)
    zero = points.schema["ds"].dataType
    none = lambda name: F.lit(None).cast(marks.schema[name].dataType).alias(name)
    both = points.select(*by, "k", "ds", "de", F.lit(None).cast("boolean").alias("is_start"), none(START), none(END)).unionByName(
        marks.select(*by, "k", F.lit(0).cast(zero).alias("ds"), F.lit(0).cast(zero).alias("de"), "is_start", START, END)
    )
    return marks, both


def sweep(probes: DataFrame, counted: DataFrame, splits: list, by: tuple[str, ...] = (), weight: Column | None = None, out: str = "n_overlaps") -> DataFrame:
    """One scan over the points of both sides.

    Each distinct probe (start, end) takes minus what has closed at its start and plus what has opened at
    its end; the two sum up to its count, which joins back to the probes on (start, end). Keys that hold a
    large share of all points (``splits.hot``, a bounded list) go through the scan once; probes there
    read the sums from that one row, so that no bucket is as large as the share.
    """
    hot = [] if by else list(getattr(splits, "hot", ()))
    marks, both = scanned_points(probes, counted, by, weight)
    zero = both.schema["ds"].dataType
    none = lambda name: F.lit(None).cast(marks.schema[name].dataType).alias(name)
    if hot:
        keys = [constant(h, splits.kind) for h in hot]
        at_hot = F.col("k").isin(keys)
        tops = counted.sparkSession.range(1).select(F.explode(F.array(*keys)).alias("k"))
        tops = tops.select("k", F.lit(0).cast(zero).alias("ds"), F.lit(0).cast(zero).alias("de"), F.lit(None).cast("boolean").alias("is_start"), none(START), none(END), F.lit(True).alias("top"))
        both = both.filter(~at_hot | F.col("is_start").isNull()).withColumn("top", F.lit(False)).unionByName(tops)
    line = running(both, "k", ["ds", "de"], splits, by)
    part = F.when(F.col("is_start"), -F.col("de")).otherwise(F.col("ds"))
    rows = line.filter(F.col("is_start").isNotNull()).select(*by, START, END, part.alias("part"))
    if hot:
        # one row a hot key
        sums = F.broadcast(line.filter("top").select("k", "ds", "de"))
        rows = rows.unionByName(marks.filter(at_hot).join(sums, "k").select(START, END, part.alias("part")))
    counts = rows.groupBy(*by, START, END).agg(F.sum("part").alias("_n"))
    return join_counts(probes, counts, by, out)


def join_counts(probes: DataFrame, counts: DataFrame, by: tuple[str, ...], out: str, n: str = "_n") -> DataFrame:
    """Counts by distinct probe (start, end) back to all probes, zero where there is none."""
    named = counts.select(*[F.col(c).alias(f"{c}_j") for c in by], F.col(START).alias(f"{START}_j"), F.col(END).alias(f"{END}_j"), F.col(n).alias(f"{RESERVED}n"))
    on = _all([F.col(c).eqNullSafe(F.col(f"{c}_j")) for c in by] + [F.col(c) == F.col(f"{c}_j") for c in (START, END)])
    return probes.join(named, on, "left").select(*kept(probes, out), value(F.col(f"{RESERVED}n"), out))


def single(probes: DataFrame, counted: DataFrame, by: tuple[str, ...] = (), weight: Column | None = None, out: str = "n_overlaps") -> DataFrame:
    """The sweep as one window over all points: the reference for tests and tiny inputs, one task."""
    return sweep(probes, counted, [], by, weight, out)


def index_of(counted: DataFrame, splits: list, weight: Column | None = None) -> DataFrame:
    """A timeline of the counted side alone, to be stored and used again for any probes (see ``asof``)."""
    return timeline(counted, None, splits, (), weight)


def asof(probes: DataFrame, index: DataFrame, splits: list, out: str = "n_overlaps") -> DataFrame:
    """Counting with a stored timeline of the counted side, for any probes: the sums are read, not worked out anew.

    Index and probe points are dealt into buckets and sorted there; ``presorted.count`` needs neither. Each probe point takes the last index row at or before it: the sums of its bucket's earlier rows or, at a bucket's
    start, what the buckets before it hold.
    """
    own = probes.select(START, END).filter(F.col(START) < F.col(END)).distinct()
    marks = explode_points(own, "R", carry=(START, END))
    kinds = {c: index.schema[c].dataType for c in ("ds", "de")}
    none = lambda frame, c: F.lit(None).cast(frame.schema[c].dataType).alias(c)
    rows = index.select("k", "ds", "de", F.lit(None).cast("boolean").alias("is_start"), none(marks, START), none(marks, END)).unionByName(
        marks.select("k", none(index, "ds"), none(index, "de"), "is_start", START, END)
    )
    cut = rows.withColumn("bucket", bucket_of(F.col("k"), splits))
    tops = index.withColumn("bucket", bucket_of(F.col("k"), splits)).groupBy("bucket").agg(F.max("ds").alias("_s"), F.max("de").alias("_e"))
    numbers = cut.sparkSession.range(len(splits) + 1).select(F.col("id").cast("int").alias("bucket"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    floor = numbers.join(tops, "bucket", "left").select("bucket", F.max("_s").over(before).alias("_s"), F.max("_e").over(before).alias("_e"))
    local = Window.partitionBy("bucket").orderBy("k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = cut.withColumns({c: F.last(c, ignorenulls=True).over(local) for c in kinds}).filter(F.col("is_start").isNotNull())
    line = seen.join(F.broadcast(floor), "bucket", "left")
    at = lambda c, f: F.coalesce(F.col(c), F.col(f), F.lit(0).cast(kinds[c]))
    counts = line.groupBy(START, END).agg(F.sum(F.when(F.col("is_start"), -at("de", "_e")).otherwise(at("ds", "_s"))).alias("_n"))
    return join_counts(probes, counts, (), out)
