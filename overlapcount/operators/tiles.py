"""Range tiles for the methods that need intervals side by side."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.intervals import END, START
from ..plans.endpoints import bucket_of


def replicate(frame: DataFrame, splits: list) -> DataFrame:
    """One row for each tile that an interval meets; ``first`` is the tile of its start and ``home`` marks it.

    The tile of a pair's later start is the larger ``first`` of the two.
    """
    cut = frame.withColumns({"_t0": bucket_of(F.col(START), splits), "_t1": bucket_of(F.col(END), splits)})
    rows = cut.withColumn("tile", F.explode(F.sequence("_t0", "_t1")))
    return rows.withColumn("home", F.col("tile") == F.col("_t0")).withColumnRenamed("_t0", "first").drop("_t1")


def pieces(frame: DataFrame, splits: list, low: str, high: str) -> DataFrame:
    """START, END, ``tile`` and ``home`` of each tile that an interval meets, and the interval as the tile sees it.

    ``low`` is its start, or minus infinity if it is open at the tile's left edge; ``high`` its end, or plus infinity if that lies in a later tile.
    Two intervals of a tile overlap, one of them starting in it, if and only if these do. In a tile ``low`` says what ``home`` does.
    """
    kind = frame.schema[START].dataType
    if isinstance(kind, T.StructType):
        beyond = lambda side: F.struct(F.lit(side).alias("beyond"), F.lit(None).cast(kind["v"].dataType).alias("v"), F.lit(0).alias("code"))
    else:
        beyond = lambda side: F.lit(-(2**63) if side < 0 else 2**63 - 1)
    rows = replicate(frame.select(START, END, bucket_of(F.col(END), splits).alias("last")), splits)
    seen = F.when(F.col("home"), F.col(START)).otherwise(beyond(-1)), F.when(F.col("tile") == F.col("last"), F.col(END)).otherwise(beyond(1))
    return rows.select(START, END, "tile", "home", seen[0].alias(low), seen[1].alias(high))


def place_points(frame: DataFrame, splits: list) -> DataFrame:
    """(tile, k, is_start): each point in its own tile only."""
    points = F.array(*[F.struct(F.col(k).alias("k"), F.lit(s).alias("is_start")) for k, s in ((START, True), (END, False))])
    return frame.select(F.explode(points).alias("p")).select(bucket_of(F.col("p.k"), splits).alias("tile"), "p.k", "p.is_start")
