"""Running sums over ordered keys in two levels: bucket totals, their offsets, and a scan within each bucket."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .endpoints import bucket_of


def bucket_totals(rows: DataFrame, sums: list[str], by: tuple[str, ...] = ()) -> DataFrame:
    return rows.groupBy(*by, "bucket").agg(*[F.sum(c).alias(f"_t_{c}") for c in sums])


def offsets(totals: DataFrame, sums: list[str], by: tuple[str, ...] = ()) -> DataFrame:
    """What lies before each bucket; the window holds one row a bucket."""
    before = Window.partitionBy(*(by or [F.lit(0)])).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    return totals.select(*by, "bucket", *[F.sum(f"_t_{c}").over(before).alias(f"_o_{c}") for c in sums])


def beside(rows: DataFrame, more: DataFrame, by: tuple[str, ...], on: tuple[str, ...] = ("bucket",)) -> DataFrame:
    """Left join on the columns ``by``, where null equals null, and ``on``."""
    named = more.withColumnsRenamed({c: f"_of_{c}" for c in (*by, *on)})
    match = F.lit(True)
    for c in by:
        match = match & F.col(c).eqNullSafe(F.col(f"_of_{c}"))
    for c in on:
        match = match & (F.col(c) == F.col(f"_of_{c}"))
    return rows.join(named, match, "left").drop(*[f"_of_{c}" for c in (*by, *on)])


def running(rows: DataFrame, key: str, sums: list[str], splits: list, by: tuple[str, ...] = (), bounded: bool = True) -> DataFrame:
    """``rows`` with each column of ``sums`` replaced by its sum over all rows with a key up to its own (ties in any order).

    The totals and the scan read the same exchange below them. Without ``by`` there are as many offsets as
    buckets, so they are broadcast; with it, or if not ``bounded``, the join is left to the optimizer.
    """
    cut = rows.withColumn("bucket", bucket_of(F.col(key), splits))
    before = offsets(bucket_totals(cut, sums, by), sums, by)
    local = Window.partitionBy(*by, "bucket").orderBy(key).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    scanned = cut.withColumns({c: F.sum(c).over(local) for c in sums})
    kinds = {c: rows.schema[c].dataType for c in sums}
    out = beside(scanned, before, by) if by or not bounded else scanned.join(F.broadcast(before), "bucket", "left")
    return out.withColumns({c: F.col(c) + F.coalesce(F.col(f"_o_{c}"), F.lit(0).cast(kinds[c])) for c in sums}).drop("bucket", *[f"_o_{c}" for c in sums])


def following(rows: DataFrame, key: str, splits: list, by: tuple[str, ...] = ()) -> DataFrame:
    """``rows``, of distinct keys, with ``next``: the least key after a row's own, null at the last.

    Within a bucket the next row has it; a bucket's last row takes the first key of the buckets behind, of which there is one row a bucket.
    """
    cut = rows.withColumn("bucket", bucket_of(F.col(key), splits))
    heads = cut.groupBy(*by, "bucket").agg(F.min(key).alias("_head"))
    behind = Window.partitionBy(*(by or [F.lit(0)])).orderBy("bucket").rowsBetween(1, Window.unboundedFollowing)
    heads = heads.select(*by, "bucket", F.min("_head").over(behind).alias("_behind"))
    local = F.lead(key).over(Window.partitionBy(*by, "bucket").orderBy(key))
    out = cut.withColumn("next", local)
    out = beside(out, heads, by) if by else out.join(F.broadcast(heads), "bucket", "left")
    return out.withColumn("next", F.coalesce("next", "_behind")).drop("bucket", "_behind")
