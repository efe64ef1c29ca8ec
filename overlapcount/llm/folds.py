"""Folds by document id, and bounded samples of labelled rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HASH_SPAN = 1 << 40


def fold(name: str, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(name).cast("string"), F.lit(""))) % parts


def draw(share: Column, name: str = "doc_id") -> Column:
    """Whether a row is drawn, with the given probability, by a hash of its id."""
    return F.pmod(F.xxhash64(name), F.lit(HASH_SPAN)) < share * HASH_SPAN


def labelled_sample(labels: DataFrame, label: str, train: Column, per_class: int) -> tuple[DataFrame, dict[int, int]]:
    """(doc_id, y): about ``per_class`` ids of each class out of those that ``train`` admits; and the classes' counts.

    Null ids and labels are left out; an id with several labels has the largest.
    """
    known = labels.filter(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & train).groupBy("doc_id").agg(F.max(label).alias("y"))
    counts = {int(r.y): r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    share = F.lit(0.0)
    for y, n in counts.items():
        share = F.when(F.col("y") == y, F.lit(min(1.0, per_class / n))).otherwise(share)
    return known.filter(draw(share)), counts
