"""The one call for overlap counting."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions.intervals import END, START, IntervalSpec, normalise
from .operators import flow, openset, pairs
from .plans.endpoints import keyed, split_points, tile_points
from .plans.planner import Stats, choose, measure
from .sources.packages import ship

STRATEGIES = ("auto", "flow", "openset", "pairs")
#: Tiles a bucket of the tiled join: it compares all of a tile, so tiles are small.
TILES = 16
PHYSICAL = ("lookup", "sweep", "broadcast", "search", "single")


def prepare(probes: DataFrame, counted: DataFrame, r_spec: IntervalSpec, s_spec: IntervalSpec | None = None, on_invalid: str = "error", open_ended: str = "infinity") -> tuple[DataFrame, DataFrame]:
    """Both sides with keys; raises if their domains differ or a column has a reserved name."""
    ship(probes.sparkSession)
    s_spec = s_spec or r_spec
    if r_spec.domain(probes) != s_spec.domain(counted) or r_spec.packs(probes) != s_spec.packs(counted):
        raise ValueError(f"domains differ: {r_spec.domain(probes)} and {s_spec.domain(counted)}")
    return normalise(probes, r_spec, on_invalid, open_ended), normalise(counted, s_spec, on_invalid, open_ended, probe=False)


def pair_total(probes: DataFrame, counted: DataFrame, r_spec: IntervalSpec, s_spec: IntervalSpec | None = None, **options) -> DataFrame:
    """One row: the number of overlapping pairs, as a wide decimal, without making them."""
    counts = count_overlaps(probes, counted, r_spec, s_spec, strategy="flow", physical="sweep", out="_n", **options)
    return _summed(counts, "_n")


def _summed(counts: DataFrame, n: str) -> DataFrame:
    wide = lambda c: F.coalesce(c.cast("decimal(38,0)"), F.lit(0).cast("decimal(38,0)"))
    return counts.agg(wide(F.sum(F.col(n).cast("decimal(38,0)"))).alias("pairs"))


def _guard(r: DataFrame, s: DataFrame, stats: Stats | None, max_pairs: int | None) -> None:
    """Raises if net-flow counting says that the pairs are more than allowed."""
    if max_pairs is not None:
        counts = flow.sweep(r.select(START, END), s.select(START, END), stats.splits, out="_n")
        pairs.guard(int(_summed(counts, "_n").first().pairs), max_pairs)


def count_overlaps(
    probes: DataFrame, counted: DataFrame, r_spec: IntervalSpec, s_spec: IntervalSpec | None = None, *, strategy: str = "auto", physical: str | None = None,
    by: tuple[str, ...] = (), weight: Column | None = None, keep_zero: bool = True, lazy: bool = False, buffer_cap: int | None = None, buckets: int | None = None,
    on_invalid: str = "error", open_ended: str = "infinity", max_pairs: int | None = None, join: str = "tiled", agg: str = "hash", active_set: str = "hash",
    spill: str | None = None, relational: bool = False, distinct: bool = True, out: str = "n_overlaps",
) -> DataFrame:
    """The probes with ``out``: how many counted intervals each overlaps (with ``weight``: the sum of it over them).

    ``strategy``: flow (prefix sums; its cost has no pair term), openset (half of the pairs as counter updates),
    pairs (makes them all; ``max_pairs`` stops a run predicted to make more), or auto, which is flow
    with a physical plan chosen by a few figures of one pass. ``by`` are equality columns of both sides, of any names but those that
    begin with ``_oc_``. ``lazy`` buffers starts in a row and has no effect on flow. ``distinct=False`` makes openset
    and pairs work on each probe on its own even if several are equal, as the methods are stated; the counts are the same. Sweeps
    in tiles take packed keys; openset goes to its relational form for others. Every probe has a row unless ``keep_zero`` is false.
    """
    if strategy not in STRATEGIES or physical not in (None, *PHYSICAL):
        raise ValueError(f"strategy is one of {STRATEGIES}, physical one of {PHYSICAL}")
    packed = r_spec.packs(probes)
    if strategy == "openset":
        relational = relational or not packed
    elif strategy == "pairs" and join in ("sweep", "forward") and not packed:
        raise ValueError("endpoint sweeps and forward scans take packed keys: integers, dates, timestamps, decimals of up to 18 digits")
    if strategy in ("openset", "pairs") and (weight is not None or (by and not (strategy == "openset" and relational))):
        raise ValueError("weights and equality columns go with flow; equality columns also with the relational open-set plan")
    r, s = prepare(probes, counted, r_spec, s_spec, on_invalid, open_ended)
    (r, names), (s, _) = keyed(r, by), keyed(s, by)
    if physical == "search" and (by or weight is not None or not packed):
        raise ValueError("search takes packed keys, no equality columns and no weight")
    if strategy in ("auto", "flow"):
        physical = physical or ("lookup" if strategy == "flow" else None)
        if physical == "search":
            try:
                done = flow.search(r, s, out)
            except flow.TooLarge:
                done = flow.search_shards(r, s, measure(r, s, (), buckets).splits, out)
        elif physical == "single":
            done = flow.single(r, s, names, weight, out)
        else:
            stats = measure(r, s, names, buckets)
            picked = physical or choose(stats, names)
            picked = "lookup" if weight is not None and picked == "search" else picked
            if picked == "search":
                done = flow.search(r, s, out)
            elif picked == "broadcast":
                done = flow.broadcast(r, s, stats.splits, names, weight, out, sure=stats.sure(flow.BROADCAST_LIMIT))
            else:
                done = getattr(flow, picked)(r, s, stats.splits, names, weight, out)
    else:
        tiles = TILES if strategy == "pairs" and join in ("tiled", "theta") else 1
        pieced = strategy == "pairs" and distinct and packed and not buckets
        stats = None if pieced and max_pairs is None else measure(r, s, names, buckets and buckets * tiles)
        if strategy == "openset":
            done = openset.relational(r, s, stats.splits, lazy, names, out) if relational else openset.sweep(r, s, stats.splits, lazy, buffer_cap, out, distinct)
        else:
            _guard(r, s, stats, max_pairs)
            if pieced:
                place = lambda: tile_points([r, s], tiles)
            else:
                place = lambda: stats.splits if tiles == 1 or buckets else split_points([r, s], tiles * (len(stats.splits) + 1))
            done = pairs.naive(r, s, place, join, agg, active_set, lazy, buffer_cap or 1024, spill, out, distinct)
    return done if keep_zero else done.filter(F.col(out) > 0)


def join_overlaps(probes: DataFrame, counted: DataFrame, r_spec: IntervalSpec, s_spec: IntervalSpec | None = None, *, method: str = "tiled", buckets: int | None = None, active_set: str = "hash", lazy: bool = False, buffer_cap: int = 1024, max_pairs: int | None = None, on_invalid: str = "error", open_ended: str = "infinity") -> DataFrame:
    """(r id, s id) of all overlapping pairs; both specs name an id column. Equal names get _r and _s behind them.

    Pairs are made between classes of equal intervals and put out member by member. ``max_pairs`` refuses a join predicted to give more;
    ``theta`` compares every two classes or, if that is over ``pairs.MAX_COMPARED`` comparisons, every two of a tile.
    """
    s_spec = s_spec or r_spec
    if method not in ("theta", "tiled", "sweep", "forward"):
        raise ValueError("method is one of theta, tiled, sweep, forward")
    if method in ("sweep", "forward") and not r_spec.packs(probes):
        raise ValueError("endpoint sweeps and forward scans take packed keys")
    r, s = prepare(probes, counted, r_spec, s_spec, on_invalid, open_ended)
    a, b = (f"{r_spec.id}_r", f"{s_spec.id}_s") if r_spec.id == s_spec.id else (r_spec.id, s_spec.id)
    r, s = r.select(F.col(r_spec.id).alias(a), START, END), s.select(F.col(s_spec.id).alias(b), START, END)
    stats = measure(r, s, (), buckets)
    _guard(r, s, stats, max_pairs)
    place = lambda: stats.splits if method in ("sweep", "forward") else split_points([r, s], TILES * (len(stats.splits) + 1))
    return pairs.joined(r, s, a, b, place, method, active_set, lazy, buffer_cap)
