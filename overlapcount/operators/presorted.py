"""Counting over inputs that are stored in order: nothing of them is shuffled or sorted again.

A collection is stored as a bucketed table: range buckets of points, starts and ends apart, each cut into pieces
in order. Bucket bounds are shared by the two sides, so a piece of the probes' ends meets the pieces of the counted
starts of its own bucket, and a piece of their starts the counted ends; both are in order, so one pass of
``searchsorted`` merges them. What lies in earlier buckets comes as one number a bucket.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.intervals import END, START, IntervalSpec, normalise
from ..plans.endpoints import Splits, bucket_of, split_points
from ..sources.packages import ship
from .flow import join_counts

#: Points of a piece.
PIECE = 1 << 17
#: Files of a table at most; beyond that several buckets share one.
FILES = 4096


@dataclass(frozen=True)
class Ordered:
    """A stored collection: its table, the bounds of its buckets, and for counted sides the totals before each bucket."""

    table: str
    splits: Splits
    before: tuple[tuple[int, int], ...] = ()


def write_ordered(frame: DataFrame, spec: IntervalSpec, table: str, splits: Splits | None = None, probes: bool = False, on_invalid: str = "error") -> Ordered:
    """Stores a collection in order as the catalog's ``table``; packed keys only.

    ``splits`` are the bounds of the side that was stored first. Of ``probes`` each distinct (start, end) is stored once, at both of its points.
    """
    ship(frame.sparkSession)
    if not spec.packs(frame):
        raise ValueError("ordered tables take packed keys")
    rows = normalise(frame, spec, on_invalid, probe=probes).select(START, END).filter(F.col(START) < F.col(END))
    rows = rows.distinct() if probes else rows
    splits = split_points([rows]) if splits is None else splits
    points = rows.select(F.explode(F.array(*[F.struct(F.col(k).alias("k"), F.col(o).alias("other"), F.lit(s).alias("is_start")) for k, o, s in ((START, END, True), (END, START, False))])).alias("p"))
    points = points.select(bucket_of(F.col("p.k"), splits).cast("int").alias("bucket"), "p.is_start", "p.k", "p.other" if probes else F.lit(None).cast("bigint").alias("other"))

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        run, keys, others = None, [], []

        def piece() -> pa.RecordBatch:
            k, o = np.concatenate(keys), np.concatenate(others)
            keys.clear()
            others.clear()
            blobs = [k.astype("<i8").tobytes(), o.astype("<i8").tobytes() if probes else b""]
            return pa.RecordBatch.from_arrays([pa.array([run[0]], pa.int32()), pa.array([run[1]]), pa.array([len(k)], pa.int64()), *[pa.array([x], pa.binary()) for x in blobs]], ["bucket", "is_start", "n", "keys", "others"])

        for batch in batches:
            bucket, start, k = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("bucket", "is_start", "k"))
            other = batch.column("other").fill_null(0).to_numpy()
            edges = np.flatnonzero(np.concatenate([[True], (bucket[1:] != bucket[:-1]) | (start[1:] != start[:-1])])) if len(k) else []
            for a, b in zip(edges, [*edges[1:], len(k)], strict=True):
                own = (int(bucket[a]), bool(start[a]))
                if keys and (own != run or sum(map(len, keys)) >= PIECE):
                    yield piece()
                run = own
                keys.append(k[a:b])
                others.append(other[a:b])
        if keys:
            yield piece()

    stored = points.repartition(min(FILES, len(splits) + 1), "bucket").sortWithinPartitions("bucket", "is_start", "k").mapInArrow(pieces, "bucket int, is_start boolean, n bigint, keys binary, others binary")
    stored.write.mode("overwrite").bucketBy(min(FILES, len(splits) + 1), "bucket").saveAsTable(table)
    if probes:
        return Ordered(table, splits)
    # one row a bucket
    totals = frame.sparkSession.table(table).groupBy("bucket").agg(*[F.sum(F.when(F.col("is_start") == s, F.col("n")).otherwise(0)).alias(c) for c, s in (("a", True), ("b", False))])
    sums = {r.bucket: (r.a, r.b) for r in totals.collect()}
    before, at = [], (0, 0)
    for b in range(len(splits) + 1):
        before.append(at)
        at = tuple(x + y for x, y in zip(at, sums.get(b, (0, 0)), strict=True))
    return Ordered(table, splits, tuple(before))


def parts(spark: SparkSession, probes: Ordered, counted: Ordered) -> DataFrame:
    """(START, END, part): what each stored point of a probe adds to its count. Neither table is shuffled or sorted."""
    if list(probes.splits) != list(counted.splits):
        raise ValueError("the two sides were stored with different bounds")
    ship(spark)
    r, s = spark.table(probes.table), spark.table(counted.table)
    r = r.select("bucket", "is_start", "keys", "others")
    s = s.select(F.col("bucket").alias("s_bucket"), F.col("is_start").alias("s_side"), F.col("keys").alias("s_keys"))
    # the bucket alone is the join's key, by which both tables lie; ends meet starts by a further condition
    both = r.join(s.hint("shuffle_hash"), (F.col("bucket") == F.col("s_bucket")) & (F.col("is_start") != F.col("s_side")), "left")

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start, keys, others, theirs in zip(*[batch.column(c) for c in ("is_start", "keys", "others", "s_keys")], strict=True):
                start, mine, other = start.as_py(), np.frombuffer(keys.as_py(), "<i8"), np.frombuffer(others.as_py(), "<i8")
                n = np.searchsorted(np.frombuffer(theirs.as_py() or b"", "<i8"), mine, "left")
                low, high = (mine, other) if start else (other, mine)
                yield pa.RecordBatch.from_arrays([pa.array(low), pa.array(high), pa.array(-n if start else n)], [START, END, "part"])

    return both.select("is_start", "keys", "others", "s_keys").mapInArrow(merge, f"{START} bigint, {END} bigint, part bigint")


def count(frame: DataFrame, spec: IntervalSpec, probes: Ordered, counted: Ordered, out: str = "n_overlaps", on_invalid: str = "error") -> DataFrame:
    """The rows of ``frame``, whose intervals ``probes`` holds in order, with their counts over the stored counted side."""
    r = normalise(frame, spec, on_invalid)
    found = parts(frame.sparkSession, probes, counted).groupBy(START, END).agg(F.sum("part").alias("_n"))
    whole = found.withColumn("_n", F.col("_n") + base(END, counted, 0) - base(START, counted, 1))
    return join_counts(r, whole, (), out)


def base(key: str, counted: Ordered, which: int) -> Column:
    """Counted starts (0) or ends (1) in the buckets before that of a key."""
    held = F.expr("split('" + ",".join(str(b[which]) for b in counted.before) + "', ',')")
    return F.element_at(held, bucket_of(F.col(key), counted.splits).cast("int") + 1).cast("bigint")
