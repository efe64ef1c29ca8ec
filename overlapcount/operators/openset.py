"""Open-set counting: each start of the counted side adds to the counters of all open probes.

Two forms: sweeps over tiles in numpy, and a relational one (open at the probe's start from the timeline,
plus a range join of later starts). Either can add starts in a row as one number (``lazy``). Their cost
grows with half of the pairs; net-flow counting has no such term.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.intervals import END, START
from ..plans.endpoints import bucket_of
from ..plans.prefix import beside
from . import kernels, tiles
from .flow import join_counts, timeline

COUNTERS = ["points", "pairs", "init", "updates", "flushes", "peak_r", "peak_s"]


def carried(counted: DataFrame, splits: list) -> DataFrame:
    """(tile, carried): intervals open at the left edge of each tile."""
    net = tiles.place_points(counted, splits).groupBy("tile").agg(F.sum(F.when(F.col("is_start"), 1).otherwise(-1)).alias("net"))
    all_ = counted.sparkSession.range(len(splits) + 1).select(F.col("id").cast("int").alias("tile"))
    before = Window.orderBy("tile").rowsBetween(Window.unboundedPreceding, -1)
    return all_.join(net, "tile", "left").select("tile", F.coalesce(F.sum("net").over(before), F.lit(0)).alias("carried"))


def tile_counts(probes: DataFrame, counted: DataFrame, splits: list, lazy: bool = False, buffer_cap: int | None = None, distinct: bool = True, members: bool = False) -> DataFrame:
    """(START, END, n, home) for each probe and tile it meets, and a row a tile with the counters of its sweep; packed keys only.

    With ``members`` equal probes go through as one, and so do equal points of the counted side, while the counters count each member.
    """
    own = probes.select(START, END).filter(F.col(START) < F.col(END))
    times = F.lit(1).cast("bigint").alias("carried")
    points = tiles.place_points(counted, splits).withColumn("carried", times)
    if members:
        own = own.groupBy(START, END).agg(F.count("*").alias("carried"))
        points = points.groupBy("tile", "k", "is_start").agg(F.count("*").alias("carried"))
    else:
        own = (own.distinct() if distinct else own).withColumn("carried", times)
    own = tiles.replicate(own, splits)
    none = F.lit(None).cast("bigint")
    edges = carried(counted, splits)
    # ``carried`` is also how many equal probes or points a row stands for
    rows = own.select("tile", F.col(START).alias("a"), F.col(END).alias("b"), F.col("home"), F.lit(0).alias("what"), "carried")
    rows = rows.unionByName(points.select("tile", F.col("k").alias("a"), none.alias("b"), F.col("is_start").alias("home"), F.lit(1).alias("what"), "carried"))
    rows = rows.unionByName(edges.select("tile", none.alias("a"), none.alias("b"), F.lit(None).cast("boolean").alias("home"), F.lit(2).alias("what"), "carried"))

    def one(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        what = t["what"].to_numpy()
        a, b = t["a"].fill_null(0).to_numpy(), t["b"].fill_null(0).to_numpy()
        home = t["home"].fill_null(False).to_numpy()
        r, s = np.flatnonzero(what == 0), np.flatnonzero(what == 1)
        times = t["carried"].fill_null(0).to_numpy()
        base = int(times[what == 2].sum())
        low, high, starts = a[r], b[r], home[r]
        ends = np.searchsorted(bounds, high, "right") == key[0].as_py()
        c = kernels.Counters()
        opened, closed = (np.sort(np.repeat(a[x], times[x])) for x in (s[home[s]], s[~home[s]]))
        counts = kernels.open_set_blocks(opened, closed, low, high, starts, ends, base, lazy, buffer_cap, c, times=times[r])
        columns = [low, high, counts, starts.astype(np.int64)]
        for i in range(0, len(r), 1 << 16):
            yield pa.RecordBatch.from_arrays([*[pa.array(x[i : i + (1 << 16)]) for x in columns], *[pa.nulls(len(r[i : i + (1 << 16)]), pa.int64())] * len(COUNTERS)], schema=schema)
        # one row more carries the counters, so that a task run again counts once
        yield pa.RecordBatch.from_arrays([pa.array([None, None, 0, 0][j : j + 1], pa.int64()) for j in range(4)] + [pa.array([v], pa.int64()) for v in c.row()], schema=schema)

    bounds = np.array(list(splits), np.int64)
    names = [START, END, "n", "home", *COUNTERS]
    schema = pa.schema([(x, pa.int64()) for x in names])
    return rows.groupBy("tile").applyInArrow(one, ", ".join(f"{c} bigint" for c in names))


def sweep(probes: DataFrame, counted: DataFrame, splits: list, lazy: bool = False, buffer_cap: int | None = None, out: str = "n_overlaps", distinct: bool = True) -> DataFrame:
    """Counts by tile sweeps; the parts of a probe are summed by its (start, end)."""
    parts = tile_counts(probes, counted, splits, lazy, buffer_cap, distinct).filter(F.col(START).isNotNull())
    # equal probes that went through each on its own have the same parts
    n = F.sum("n") if distinct else (F.sum("n") / F.sum("home")).cast("bigint")
    return join_counts(probes, parts.groupBy(START, END).agg(n.alias("_n")), (), out)


def counters(probes: DataFrame, counted: DataFrame, splits: list, lazy: bool = False, buffer_cap: int | None = None) -> DataFrame:
    """One row: what the sweeps do with every probe on its own; equal ones go through as one that counts so often. Peaks are the largest of a tile."""
    got = tile_counts(probes, counted, splits, lazy, buffer_cap, members=True)
    return got.agg(*[(F.max if c.startswith("peak") else F.sum)(c).alias(c) for c in COUNTERS])


def relational(probes: DataFrame, counted: DataFrame, splits: list, lazy: bool = False, by: tuple[str, ...] = (), out: str = "n_overlaps") -> DataFrame:
    """Open at the start of each probe, by the timeline, plus the starts that follow before its end, by a tiled range join."""
    own = probes.select(*by, START, END).filter(F.col(START) < F.col(END)).distinct()
    line = timeline(counted, own, splits, by)
    at_start = beside(own, line.select(*by, F.col("k").alias(START), (F.col("ds") - F.col("de")).alias("_open")), by, (START,))
    heads = counted.select(*by, F.col(START).alias("_s")).groupBy(*by, "_s").agg(F.count("*").alias("_w")) if not lazy else start_runs(own, counted, splits, by)
    cut = heads.withColumn("tile", bucket_of(F.col("_s"), splits)).withColumnsRenamed({c: f"_h_{c}" for c in by})
    spread = tiles.replicate(at_start, splits)
    on = (spread["tile"] == cut["tile"]) & (F.col("_s") > F.col(START)) & (F.col("_s") < F.col(END))
    for c in by:
        on = on & F.col(c).eqNullSafe(F.col(f"_h_{c}"))
    later = spread.join(cut, on).groupBy(*by, START, END).agg(F.sum("_w").alias("_later"))
    named = later.withColumnsRenamed({START: "_l0", END: "_l1"} | {c: f"_l_{c}" for c in by})
    match = (F.col(START) == F.col("_l0")) & (F.col(END) == F.col("_l1"))
    for c in by:
        match = match & F.col(c).eqNullSafe(F.col(f"_l_{c}"))
    counts = at_start.join(named, match, "left").select(*by, START, END, (F.coalesce("_open", F.lit(0)) + F.coalesce("_later", F.lit(0))).alias("_n"))
    return join_counts(probes, counts, by, out)


def start_runs(probes: DataFrame, counted: DataFrame, splits: list, by: tuple[str, ...] = ()) -> DataFrame:
    """(_s, _w): starts of the counted side that no probe point parts within a tile, as one row at the first of them."""
    starts = counted.select(*by, F.col(START).alias("k"), F.lit(0).alias("stop")).withColumn("w", F.lit(1))
    stops = probes.select(*by, F.explode(F.array(START, END)).alias("k")).distinct().select(*by, "k", F.lit(1).alias("stop"), F.lit(0).alias("w"))
    points = starts.unionByName(stops).withColumn("tile", bucket_of(F.col("k"), splits))
    order = Window.partitionBy(*by, "tile").orderBy("k", "stop").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    runs = points.withColumn("run", F.sum("stop").over(order)).filter("stop = 0")
    return runs.groupBy(*by, "tile", "run").agg(F.min("k").alias("_s"), F.sum("w").alias("_w")).drop("tile", "run")
