"""Choice of the physical plan of net-flow counting from a few figures of the inputs, taken in one pass."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.intervals import END, START
from .endpoints import Splits, bucket_count, cut, percentiles, split_points

#: Bytes that a plan may broadcast or hold in each Python worker; bytes of a timeline row and of two keys.
BROADCAST_LIMIT, TIMELINE_ROW, KEY_PAIR = 32 << 20, 24, 16
COLLAPSES = 4


@dataclass(frozen=True)
class Stats:
    """Rows of both sides, a sketch of the distinct keys, whether keys are longs, and the bounds of the buckets."""

    probes: int
    counted: int
    points: int
    packed: bool
    splits: Splits = field(default_factory=Splits)

    def sure(self, limit: int) -> bool:
        """Whether a timeline is under the limit by far more than the sketch may err."""
        return 2 * self.points * TIMELINE_ROW <= limit


def measure(probes: DataFrame, counted: DataFrame, by: tuple[str, ...] = (), buckets: int | None = None) -> Stats:
    """One job over both sides; where keys are structs, two more for a sample that places the bounds."""
    rows = None
    for side, f in ((True, probes), (False, counted)):
        own = f.select(F.lit(side).alias("probe"), *by, START, END)
        rows = own if rows is None else rows.unionByName(own)
    packed = probes.schema[START].dataType.simpleString() == "bigint"
    figures = [F.count_if("probe").alias("r"), F.count_if(~F.col("probe")).alias("s"), F.approx_count_distinct(F.struct(*by, START)).alias("x"), F.approx_count_distinct(F.struct(*by, END)).alias("y")]
    got = rows.agg(*figures, *([percentiles(START).alias("a"), percentiles(END).alias("b")] if packed else [])).first()
    if packed:
        splits = cut([*(got.a or []), *(got.b or [])], buckets or bucket_count(probes, 2 * (got.r + got.s)), "bigint")
    else:
        splits = split_points([probes, counted], buckets)
    return Stats(got.r, got.s, got.x + got.y, packed, splits)


def choose(stats: Stats, by: tuple[str, ...] = (), limit: int = BROADCAST_LIMIT) -> str:
    """The physical plan: broadcast timeline, broadcast sorted arrays, joined timeline, or endpoint sweep."""
    if stats.points * TIMELINE_ROW <= limit:
        return "broadcast"
    if stats.packed and not by and stats.counted * KEY_PAIR <= limit:
        return "search"
    if 2 * (stats.probes + stats.counted) >= COLLAPSES * stats.points:
        return "lookup"
    return "sweep"
