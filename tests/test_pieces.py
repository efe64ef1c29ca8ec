"""Counts by pairs where no two intervals are equal: pairs are made between what the tiles see of them."""

import random

import pytest

from overlapcount import IntervalSpec, count_overlaps
from overlapcount.operators import tiles
from overlapcount.functions import normalise
from overlapcount.plans import endpoints

SPEC = IntervalSpec("s", "e", "id")
N = 2000


def brute(rows):
    low, high = (lambda x: float("-inf") if x is None else x), (lambda x: float("inf") if x is None else x)
    return {i: sum(low(a) <= high(d) and low(c) <= high(b) for _, c, d in rows) for i, a, b in rows}


@pytest.fixture(scope="module")
def long_rows():
    """Different intervals, of which each overlaps most others."""
    draw = random.Random(3)
    return [(i, a, a + draw.randrange(40_000, 90_000)) for i, a in enumerate(draw.sample(range(100_000), N))]


def made(spark, rows, folder, **options):
    f = spark.createDataFrame(rows, "id long, s long, e long")
    got = count_overlaps(f, f, SPEC, strategy="pairs", buckets=options.pop("buckets"), spill=str(folder), **options)
    assert {r.id: r.n_overlaps for r in got.collect()} == brute(rows)
    return spark.read.parquet(str(folder)).count()


def test_tiled_makes_no_pair_of_all_that_are_open(spark, tmp_path, long_rows):
    """it made each of the pairs."""
    assert made(spark, long_rows, tmp_path / "p", buckets=8) < sum(brute(long_rows).values()) / 10


def test_sweep_makes_no_pair_of_all_that_are_open(spark, tmp_path, long_rows):
    """its active sets held all that were open, and each start made a pair with each of them."""
    assert made(spark, long_rows, tmp_path / "p", buckets=64, join="sweep") < sum(brute(long_rows).values()) / 10


@pytest.mark.parametrize("options", [{"join": "tiled"}, {"join": "tiled", "agg": "sort"}, {"join": "theta"}])
@pytest.mark.parametrize("bounds", ["[]", "()", "(]"])
def test_pieces_of_keys_of_any_kind(spark, monkeypatch, options, bounds):
    monkeypatch.setattr("overlapcount.operators.pairs.MAX_COMPARED", 3)
    draw = random.Random(4)
    rows = [(i, (a := draw.randrange(40)) if i % 17 else None, a + draw.randrange(1, 30) if i % 13 else None) for i in range(120)]
    reach = lambda x, side: side * 1000 if x is None else x
    under = lambda a, b: a <= b if bounds == "[]" else a < b
    want = {i: sum(under(reach(a, -1), reach(d, 1)) and under(reach(c, -1), reach(b, 1)) for _, c, d in rows) for i, a, b in rows}
    for kind in ("long", "double"):
        f = spark.createDataFrame([(i, *(x if x is None or kind == "long" else float(x) for x in se)) for i, *se in rows], f"id long, s {kind}, e {kind}")
        got = count_overlaps(f, f, IntervalSpec("s", "e", "id", bounds), strategy="pairs", buckets=9, **options)
        assert {r.id: r.n_overlaps for r in got.collect()} == want, kind


def test_bounds_of_tiles_follow_rows_and_lengths(spark, monkeypatch):
    monkeypatch.setattr(endpoints, "TILE_POINTS", 64)
    short, long = (normalise(spark.range(4000).selectExpr("id", "id AS s", f"id + {n} AS e"), SPEC) for n in (3, 900))
    fine, coarse = (endpoints.tile_points([f, f], 1) for f in (short, long))
    assert len(fine) > 200 and 4 <= len(coarse) < 40
    assert tiles.pieces(long, coarse, "low", "high").count() < 6 * 4000


def test_sorted_pairs_come_in_order_and_are_not_sorted(spark, long_rows):
    """all pairs were sorted by probe, and a window held each run."""
    f = spark.createDataFrame(long_rows, "id long, s long, e long")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")  # runs go over batches
    try:
        got = count_overlaps(f, f, SPEC, strategy="pairs", agg="sort", buckets=5)
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert "ShuffledHashJoin" in plan and "Window" not in plan
        assert {r.id: r.n_overlaps for r in got.collect()} == brute(long_rows)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
