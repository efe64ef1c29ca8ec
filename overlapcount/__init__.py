"""Overlap counting between interval collections, on Spark DataFrames."""

from .api import count_overlaps, join_overlaps, pair_total
from .functions.intervals import IntervalSpec

__all__ = ["IntervalSpec", "count_overlaps", "join_overlaps", "pair_total"]
