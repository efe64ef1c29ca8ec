"""Objects made of several intervals each, such as boxes on a space-filling curve."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.intervals import IntervalSpec


def count_points(pieces: DataFrame, points: DataFrame, spec: IntervalSpec, points_spec: IntervalSpec | None = None, out: str = "n_overlaps", **options) -> DataFrame:
    """(id, out): points in each object, whose pieces share no value; both ends of a point are equal.

    A point lies in one piece at most, so the counts of the pieces add up, and no pair is made.
    """
    from ..api import count_overlaps

    counts = count_overlaps(pieces, points, spec, points_spec or IntervalSpec(spec.start, spec.end), out=out, **options)
    return counts.groupBy(spec.id).agg(F.sum(out).alias(out))


def count_objects(pieces: DataFrame, others: DataFrame, spec: IntervalSpec, others_spec: IntervalSpec | None = None, out: str = "n_overlaps", **options) -> DataFrame:
    """(id, out): objects of the other side that each object shares a value with, once however many pieces meet.

    Two objects can meet in several pieces, so counts don't add up: the pairs of pieces are made and reduced to pairs of
    objects (``max_pairs`` refuses too many). Objects of the same pieces are one class: pairs are made between classes, and a
    class counts as many times as it has members. An object without partner has 0.
    """
    from ..api import join_overlaps

    other = others_spec or spec
    mine, theirs = shapes(pieces, spec), shapes(others, other)
    named = lambda s: replace(s, id="_class")
    met = join_overlaps(_pieces(mine), _pieces(theirs), named(spec), named(other), **options).distinct()
    sizes = theirs.groupBy(F.col("_class").alias("_class_s")).agg(F.count("*").alias("_members"))
    counts = met.join(sizes, "_class_s").groupBy(F.col("_class_r").alias("_met")).agg(F.sum("_members").alias(out))
    return mine.join(counts, F.col("_class") == F.col("_met"), "left").select(spec.id, F.coalesce(out, F.lit(0)).alias(out))


def shapes(pieces: DataFrame, spec: IntervalSpec) -> DataFrame:
    """(id, _shape, _class): an object with its different pieces, and the least id of those of the same pieces, in a struct as it may be null."""
    shape = F.sort_array(F.collect_set(F.struct(spec.start, spec.end))).alias("_shape")
    objects = pieces.groupBy(spec.id).agg(shape)
    least = objects.groupBy("_shape").agg(F.min(F.struct(spec.id)).alias("_class"))
    return objects.join(least, "_shape").select(spec.id, "_shape", "_class")


def _pieces(objects: DataFrame) -> DataFrame:
    """The pieces of each class."""
    one = objects.groupBy("_class").agg(F.first("_shape").alias("_shape"))
    return one.select("_class", F.explode("_shape").alias("_p")).select("_class", "_p.*")
