"""Aggregation of the counted side over fixed intervals or over all instants, and unions and gaps of intervals."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.intervals import END, RESERVED, START, IntervalSpec, normalise
from ..plans.endpoints import bucket_of, keyed, split_points
from ..plans.prefix import following, running
from . import kernels
from .flow import kept
from .flow import timeline as flow_timeline


def over_intervals(intervals: DataFrame, rows: DataFrame, spec: IntervalSpec, rows_spec: IntervalSpec, measure: Column, agg: str = "sum", out: str = "value", **options) -> DataFrame:
    """count, sum, avg, min or max of a measure over the rows that overlap each fixed interval.

    The first three are differences of prefix sums and take the options of ``count_overlaps``. Nothing can be taken back out of
    a min or max, so these go by tiles (``extremes``), with the options of ``prepare`` and ``buckets``. Null measures count for
    neither; without a row, sum is 0, avg, min and max are null.
    """
    from ..api import count_overlaps, prepare

    if agg not in ("count", "sum", "avg", "min", "max"):
        raise ValueError("agg is one of count, sum, avg, min, max")
    if agg in ("min", "max"):
        buckets = options.pop("buckets", None)
        options.pop("strategy", None)
        r, s = prepare(intervals, rows, spec, rows_spec, **options)
        return extremes(r, s, split_points([r, s], buckets), measure, agg, out)
    if agg == "count":
        return count_overlaps(intervals, rows, spec, rows_spec, out=out, **options)
    whole = count_overlaps(intervals, rows, spec, rows_spec, weight=measure, out=out, **options)
    if agg == "sum":
        return whole
    both = count_overlaps(whole, rows, spec, rows_spec, out="_n", **options)
    return both.withColumn(out, F.when(F.col("_n") > 0, F.col(out) / F.col("_n"))).drop("_n")


def extremes(probes: DataFrame, counted: DataFrame, splits: list, measure: Column, agg: str, out: str) -> DataFrame:
    """min or max of a measure over the counted rows that overlap each probe; probes keep their columns, no overlap gives null.

    No pair is made. Where either of the two has both ends outside a tile, the other one's presence there is an overlap: a run of
    such tiles is two blocks of a power of two of them, and a table of one number a block is made in one task, as the
    tiles are constants of the plan. Ends within a tile, cut at its edges and equal ones once, are matched in numpy. Keys that
    don't pack are matched by a join on the tile instead.
    """
    best, v, packed = (F.min if agg == "min" else F.max), f"{RESERVED}v", counted.schema[START].dataType.simpleString() == "bigint"
    placed = lambda f: f.withColumns({"_t0": bucket_of(F.col(START), splits), "_t1": bucket_of(F.col(END), splits)})
    own = placed(probes.select(START, END).filter(F.col(START) < F.col(END)).distinct())
    rows = placed(counted.withColumn(v, measure).filter(F.col(v).isNotNull()).groupBy(START, END).agg(best(v).alias(v)))
    kind = rows.schema[v].dataType.simpleString()

    def at_ends(f: DataFrame) -> DataFrame:
        cut = f.withColumn("tile", F.explode(F.array_distinct(F.array("_t0", "_t1"))))
        inside = lambda key, own_tile: F.when(F.col("tile") == F.col(own_tile), F.col(key))
        return cut.withColumns({"_a": inside(START, "_t0"), "_b": inside(END, "_t1")})

    def blocks(f: DataFrame) -> DataFrame:
        level = F.floor(F.log2(F.col("_t1") - F.col("_t0") - 1)).cast("int")
        between = f.filter(F.col("_t1") - F.col("_t0") > 1).withColumn("level", level)
        return between.withColumn("tile", F.explode(F.array_distinct(F.array(F.col("_t0") + 1, F.col("_t1") - F.expr("shiftleft(1, level)")))))

    ends = at_ends(rows).groupBy("tile", "_a", "_b").agg(best(v).alias(v))
    met = ends.groupBy("tile").agg(best(v).alias(v)).select(F.lit(-1).alias("level"), "tile", v)
    held = met.unionByName(blocks(rows).groupBy("level", "tile").agg(best(v).alias(v)))
    n_tiles = len(splits) + 1

    def table(whole: pa.Table) -> pa.Table:
        """(level, tile, value): level -1 is the best of the rows that hold a tile whole, others the best that meets a block."""
        rank, pick = kernels.ranked(whole[v], agg)
        level, tile = whole["level"].to_numpy(), whole["tile"].to_numpy()
        inner = level >= 0
        holds = kernels.painted(tile[inner], tile[inner] + (1 << level[inner].astype(np.int64)), rank[inner], n_tiles)
        meets = holds.copy()
        np.maximum.at(meets, tile[~inner], rank[~inner])
        levels = [holds, *kernels.doubled(meets)]
        at = np.concatenate([np.full(len(x), i - 1, np.int32) for i, x in enumerate(levels)])
        return pa.table({"level": at, "tile": np.concatenate([np.arange(len(x), dtype=np.int32) for x in levels]), v: pick(np.concatenate(levels))})

    tiles = held.groupBy().applyInArrow(table, f"level int, tile int, {v} {kind}").filter(F.col(v).isNotNull())
    edges = at_ends(own)
    if packed:

        def inside(left: pa.Table, right: pa.Table) -> pa.Table:
            rank, pick = kernels.ranked(right[v], agg)
            low, high = -(2**63), 2**63 - 1
            bound = lambda t: (t["_a"].fill_null(low).to_numpy(), t["_b"].fill_null(high).to_numpy())
            return left.select(["tile", "_a", "_b"]).append_column(v, pick(kernels.best_overlaps(*bound(left), *bound(right), rank)))

        cuts = edges.select("tile", "_a", "_b").distinct()
        best_of = cuts.groupBy("tile").cogroup(ends.groupBy("tile")).applyInArrow(inside, f"tile int, _a bigint, _b bigint, {v} {kind}")
        best_of = best_of.filter(F.col(v).isNotNull()).select(F.col("tile").alias("_tile"), F.col("_a").alias("_c"), F.col("_b").alias("_d"), v)
        near = edges.join(best_of, (F.col("tile") == F.col("_tile")) & F.col("_a").eqNullSafe(F.col("_c")) & F.col("_b").eqNullSafe(F.col("_d")))
    else:
        others = ends.select(F.col("tile").alias("_tile"), F.col("_a").alias("_c"), F.col("_b").alias("_d"), v)
        free = lambda x, y: F.coalesce(F.col(x) < F.col(y), F.lit(True))
        near = edges.join(others, (F.col("tile") == F.col("_tile")) & free("_a", "_d") & free("_c", "_b"))
    through = edges.withColumn("level", F.lit(-1)).select(START, END, "level", "tile").unionByName(blocks(own).select(START, END, "level", "tile")).join(tiles, ["level", "tile"])
    found = near.select(START, END, v).unionByName(through.select(START, END, v))
    found = found.groupBy(F.col(START).alias(f"{RESERVED}k0"), F.col(END).alias(f"{RESERVED}k1")).agg(best(v).alias(v))
    joined = probes.join(found, (F.col(START) == F.col(f"{RESERVED}k0")) & (F.col(END) == F.col(f"{RESERVED}k1")), "left")
    return joined.select(*kept(probes, out), F.col(v).alias(out))


def timeline(frame: DataFrame, spec: IntervalSpec, buckets: int | None = None) -> DataFrame:
    """(k, opened, closed, open) after each distinct point; of closed intervals with packed keys, k // 4 is the ordinal."""
    counted = normalise(frame, spec, probe=False)
    line = flow_timeline(counted, None, split_points([counted], buckets))
    return line.select("k", F.col("ds").alias("opened"), F.col("de").alias("closed"), (F.col("ds") - F.col("de")).alias("open"))


def peak_open(frame: DataFrame, spec: IntervalSpec, buckets: int | None = None) -> DataFrame:
    return timeline(frame, spec, buckets).agg(F.coalesce(F.max("open"), F.lit(0)).alias("peak_open"))


def islands(frame: DataFrame, spec: IntervalSpec, by: tuple[str, ...] = (), buckets: int | None = None) -> DataFrame:
    """(island, k0, k1) beside ``by``: maximal unions of overlapping intervals, as keys, numbered in their order.

    An island starts where something opens and nothing was open before, and ends where nothing is open any more:
    both are seen on the timeline, so no interval meets another.
    """
    counted, names = keyed(normalise(frame, spec, probe=False), by)
    splits = split_points([counted], buckets)
    line = flow_timeline(counted, None, splits, names)
    here = line.withColumn("closes", (F.col("ds") == F.col("de")).cast("bigint"))
    marked = running(here.select(*names, "k", "closes", F.col("closes").alias("island")), "k", ["island"], splits, names)
    # a closing point belongs to the island that it ends
    own = marked.withColumn("island", F.col("island") - F.col("closes"))
    found = own.groupBy(*names, "island").agg(F.min("k").alias("k0"), F.max("k").alias("k1"))
    return found.select(*[F.col(n).alias(c) for n, c in zip(names, by, strict=True)], "island", "k0", "k1")


def gaps(frame: DataFrame, spec: IntervalSpec, by: tuple[str, ...] = (), buckets: int | None = None) -> DataFrame:
    """(k0, k1) beside ``by``: where nothing is open any more, and where something opens next, within and across buckets."""
    counted, names = keyed(normalise(frame, spec, probe=False), by)
    splits = split_points([counted], buckets)
    line = flow_timeline(counted, None, splits, names).select(*names, "k", (F.col("ds") == F.col("de")).alias("closes"))
    after = following(line, "k", splits, names).filter(F.col("closes") & F.col("next").isNotNull())
    return after.select(*[F.col(n).alias(c) for n, c in zip(names, by, strict=True)], F.col("k").alias("k0"), F.col("next").alias("k1"))
