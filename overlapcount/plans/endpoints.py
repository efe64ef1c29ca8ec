"""End points as rows: extraction, collapse by key, and range buckets with constant bounds."""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.intervals import END, RESERVED, START

#: Keys looked at to place the bucket bounds where keys are structs; quantiles of starts and of ends where they are longs.
SAMPLED, GRID = 20_000, 1024
#: Points that a bucket should hold; a key with so many of the quantiles is hot.
BUCKET_POINTS, HOT_STEPS = 1 << 21, 8
#: Points that a tile of the pair-making counts should hold, and how many bounds of tiles an interval should cross on the average at most; quantiles that place them.
TILE_POINTS, CROSSED, TILE_GRID = 1 << 12, 3.0, 1 << 12


def keyed(frame: DataFrame, by: tuple[str, ...]) -> tuple[DataFrame, tuple[str, ...]]:
    """The frame with its equality columns again under reserved names, which meet no other column; and these names."""
    names = tuple(f"{RESERVED}b{i}" for i in range(len(by)))
    return frame.withColumns({n: F.col(f"`{c}`") for n, c in zip(names, by, strict=True)}) if by else frame, names


def explode_points(frame: DataFrame, side: str, by: tuple[str, ...] = (), weight: Column | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """Two rows an interval: ``k``, ``side``, ``is_start``, weight ``w``, the ``by`` columns and those to carry."""
    w = F.lit(1).cast("bigint") if weight is None else weight
    points = F.array(*[F.struct(F.col(k).alias("k"), F.lit(s).alias("is_start")) for k, s in ((START, True), (END, False))])
    rows = frame.select(*by, *carry, w.alias("w"), F.explode(points).alias("p"))
    return rows.select(*by, "p.k", F.lit(side).alias("side"), "p.is_start", "w", *carry)


def collapse(counted: DataFrame, probes: DataFrame | None = None, by: tuple[str, ...] = (), weight: Column | None = None) -> DataFrame:
    """One row a key: ``ds`` and ``de``, weight of counted starts and ends there. Probe keys come in with nothing."""
    points = explode_points(counted, "S", by, weight)
    zero = points.schema["w"].dataType
    rows = points.select(*by, "k", F.when(F.col("is_start"), F.col("w")).otherwise(F.lit(0).cast(zero)).alias("ds"), F.when(F.col("is_start"), F.lit(0).cast(zero)).otherwise(F.col("w")).alias("de"))
    if probes is not None:
        own = explode_points(probes, "R", by).filter(F.col("k").isNotNull())
        rows = rows.unionByName(own.select(*by, "k", F.lit(0).cast(zero).alias("ds"), F.lit(0).cast(zero).alias("de")))
    return rows.groupBy(*by, "k").agg(F.sum("ds").alias("ds"), F.sum("de").alias("de"))


class Splits(list):
    """Bucket bounds in ascending order, the type of the keys that they cut, and keys that hold a large share of the points."""

    kind: str | None = None
    hot: tuple = ()


def bucket_count(frame: DataFrame, points: int) -> int:
    """Buckets for so many points: as many as shuffles have partitions, or more if a bucket would hold too much."""
    return max(int(frame.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-points // BUCKET_POINTS))


def percentiles(key: str, steps: int = GRID) -> Column:
    """``steps`` - 1 approximate quantiles of a long column as an aggregate, exact to a tenth of their distance."""
    grid = ", ".join(f"{i / steps}D" for i in range(1, steps))
    return F.expr(f"approx_percentile(`{key}`, array({grid}), {10 * steps})")


def cut(drawn: list, buckets: int, kind: str) -> Splits:
    """Bounds that cut the points evenly, from values drawn evenly over them."""
    got = sorted(drawn)
    out = Splits(sorted({got[len(got) * i // buckets] for i in range(1, buckets)}) if got and buckets > 1 else [])
    out.kind = kind
    if len(got) >= GRID:
        # as large a share of a larger sample as HOT_STEPS are of the quantiles of starts and ends
        steps = max(HOT_STEPS, HOT_STEPS * len(got) // (2 * GRID))
        out.hot = tuple(sorted({got[i] for i in range(len(got) - steps + 1) if got[i] == got[i + steps - 1]}))
    return out


def split_points(frames: list[DataFrame], buckets: int | None = None) -> Splits:
    """Up to ``buckets - 1`` ascending keys that cut the points of the frames evenly; without a number, as many as the points call for.

    They come from quantile sketches (from a bounded sample where keys are structs) and become constants of
    the plan: results don't depend on them, and every part of a plan cuts the same way.
    """
    if buckets is not None and buckets < 2:
        return Splits()
    whole = None
    for f in frames:
        own = f.select(START, END)
        whole = own if whole is None else whole.unionByName(own)
    kind = whole.schema[START].dataType.simpleString()
    if kind == "bigint":
        got = whole.agg(F.count("*").alias("n"), percentiles(START).alias("a"), percentiles(END).alias("b")).first()
        return cut([*(got.a or []), *(got.b or [])], buckets or bucket_count(whole, 2 * got.n), kind)
    keys = whole.select(F.explode(F.array(START, END)).alias("k")).filter(F.col("k").isNotNull())
    n = keys.count()
    drawn = keys if n <= SAMPLED else keys.sample(min(1.0, SAMPLED / n), seed=11)
    return cut([r.k for r in drawn.limit(2 * SAMPLED).collect()], buckets or bucket_count(whole, n), kind)


def tile_points(frames: list[DataFrame], tiles: int) -> Splits:
    """Bounds of ``tiles`` tiles a bucket, of more if these would hold over ``TILE_POINTS``, unless intervals would cross too many bounds.

    How many an interval crosses is the distance of the mean tiles of the ends and of the starts, by their quantiles. Keys are longs.
    """
    whole = None
    for f in frames:
        own = f.select(START, END)
        whole = own if whole is None else whole.unionByName(own)
    got = whole.agg(F.count("*").alias("n"), percentiles(START, TILE_GRID).alias("a"), percentiles(END, TILE_GRID).alias("b")).first()
    least, most = tiles * bucket_count(whole, 2 * got.n), -(-2 * got.n // TILE_POINTS)
    starts, ends = got.a or [], got.b or []
    if most <= least:
        return cut([*starts, *ends], least, "bigint")
    fine = cut([*starts, *ends], most, "bigint")
    mean = lambda keys: sum(bisect_right(fine, k) for k in keys) / max(1, len(keys))
    crossed = mean(ends) - mean(starts)
    return fine if crossed <= CROSSED else cut([*starts, *ends], max(least, int(most * CROSSED / crossed)), "bigint")


def constant(key, kind: str | None = None) -> Column:
    whole = F.struct(*[F.lit(v).alias(n) for n, v in key.asDict().items()]) if isinstance(key, tuple) else F.lit(key)
    return whole.cast(kind) if kind else whole


def bucket_of(key: Column, splits: list) -> Column:
    """How many of the ascending constants are at or under the key.

    A few bounds are a sum of comparisons; many longs a binary search in a constant array; many structs two steps of about
    the square root of their number.
    """
    if not splits:
        return F.lit(0)
    kind = getattr(splits, "kind", None)
    if len(splits) <= 32:
        whole = F.lit(0)
        for s in splits:
            whole = whole + (key >= constant(s, kind)).cast("int")
        return F.coalesce(whole, F.lit(0))
    if all(isinstance(s, int) for s in splits):
        steps = len(splits).bit_length()
        held = F.expr(f"array({', '.join(f'{s}L' for s in splits)})")  # becomes one constant
        # past the last bound the array gives null, which no key reaches
        step = lambda low, width: low + F.when(F.try_element_at(held, low + width) <= key, width).otherwise(0)
        return F.aggregate(F.array(*[F.lit(1 << b) for b in reversed(range(steps))]), F.lit(0), step)
    width = max(1, int(len(splits) ** 0.5))
    groups = [splits[i : i + width] for i in range(0, len(splits), width)]
    under = lambda consts: F.size(F.filter(consts, lambda s: s <= key))
    coarse = under(F.array(*[constant(g[0], kind) for g in groups]))
    fine = F.element_at(F.array(*[F.array(*[constant(s, kind) for s in g]) for g in groups]), F.greatest(coarse, F.lit(1)))
    return F.when(coarse == 0, F.lit(0)).otherwise((coarse - 1) * width + under(fine))


def order_points(points: DataFrame, splits: list, by: tuple[str, ...] = ()) -> DataFrame:
    """The point list in order: range buckets, each sorted, never one global partition."""
    return points.withColumn("bucket", bucket_of(F.col("k"), splits)).repartition(*[F.col(c) for c in by], F.col("bucket")).sortWithinPartitions(*by, "bucket", "k")
