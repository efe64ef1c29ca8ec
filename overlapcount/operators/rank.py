"""Ranking and selection by count."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top_k(counts: DataFrame, k: int, n: str = "n_overlaps", tie: list[str] | None = None, ties: str = "first") -> DataFrame:
    """The k largest counts. ``ties="first"`` breaks ties by the columns ``tie``; ``"rank"`` and ``"dense"`` keep
    all rows of the k first ranks."""
    if ties == "first":
        return counts.orderBy(F.desc(n), *(tie or [])).limit(k)
    if ties == "rank":
        least = counts.select(n).orderBy(F.desc(n)).limit(k).agg(F.min(n).alias("_least"))
    elif ties == "dense":
        least = counts.select(n).distinct().orderBy(F.desc(n)).limit(k).agg(F.min(n).alias("_least"))
    else:
        raise ValueError("ties is one of first, rank, dense")
    return counts.join(F.broadcast(least), F.col(n) >= F.col("_least")).drop("_least")


def top_k_heap(counts: DataFrame, k: int, n: str = "n_overlaps", tie: str | list[str] | None = None) -> DataFrame:
    """The k largest counts by a bounded list in each task, while counts come by, and one over the tasks' lists.

    Ties go by the columns ``tie``, nulls first, as in ``top_k``. A task holds k rows and one batch, ordered in Arrow.
    """
    ties = [tie] if isinstance(tie, str) else list(tie or [])

    def first(rows: pa.Table) -> pa.Table:
        keys = {"n": rows.column(n)}
        for i, c in enumerate(ties):
            keys |= {f"null{i}": pc.is_null(rows.column(c)), f"tie{i}": rows.column(c)}
        order = [(c, "descending" if c == "n" or c.startswith("null") else "ascending") for c in keys]
        return rows.take(pc.sort_indices(pa.table(keys), sort_keys=order, null_placement="at_end")[:k])

    def best(batches):
        held = None
        for b in batches:
            rows = pa.Table.from_batches([b])
            held = first(rows if held is None else pa.concat_tables([held, rows]))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    return top_k(counts.mapInArrow(best, counts.schema), k, n, ties)


def top_k_per_group(counts: DataFrame, k: int, group: list[str], tie: list[str], n: str = "n_overlaps") -> DataFrame:
    place = Window.partitionBy(*group).orderBy(F.desc(n), *tie)
    return counts.withColumn("place", F.row_number().over(place)).filter(F.col("place") <= k)


def select(counts: DataFrame, low: int | None = None, high: int | None = None, n: str = "n_overlaps") -> DataFrame:
    """The rows with a count of at least ``low`` and at most ``high``."""
    for bound, keep in ((low, F.col(n) >= F.lit(low)), (high, F.col(n) <= F.lit(high))):
        counts = counts.filter(keep) if bound is not None else counts
    return counts


def overlap_semi(probes: DataFrame, counted: DataFrame, r_spec, s_spec=None, **options) -> DataFrame:
    """The probes that overlap anything; no pair is made."""
    from ..api import count_overlaps

    return select(count_overlaps(probes, counted, r_spec, s_spec, out="_n", **options), 1, n="_n").drop("_n")


def overlap_anti(probes: DataFrame, counted: DataFrame, r_spec, s_spec=None, **options) -> DataFrame:
    """The probes that overlap nothing."""
    from ..api import count_overlaps

    return select(count_overlaps(probes, counted, r_spec, s_spec, out="_n", **options), high=0, n="_n").drop("_n")
