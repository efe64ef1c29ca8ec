import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from overlapcount import IntervalSpec, metrics
from overlapcount.operators import GuardError, extents, kernels, temporal

from . import brute

S = IntervalSpec("s", "e", "id")


def drawn(rng, n, wide=60):
    starts = [rng.choice([7, rng.randint(0, wide)]) for _ in range(n)]
    return [(i, s, s + rng.choice([0, 1, 5, 40]), rng.choice([None, rng.randint(-50, 50)])) for i, s in enumerate(starts)]


@pytest.mark.parametrize("kind,bounds,buckets", [("bigint", "[]", 9), ("bigint", "()", 1), ("bigint", "(]", 40), ("double", "[)", 9)])
def test_min_and_max_against_plain_python(spark, kind, bounds, buckets):
    rng = random.Random(bounds)
    rs, ss = drawn(rng, 80), drawn(rng, 150)
    r, s = (spark.createDataFrame(x, "id long, s long, e long, v long").withColumns({c: F.col(c).cast(kind) for c in "se"}) for x in (rs, ss))
    for agg, best in (("min", min), ("max", max)):
        got = temporal.over_intervals(r, s, IntervalSpec("s", "e", "id", bounds), IntervalSpec("s", "e"), F.col("v"), agg, buckets=buckets)
        assert got.columns == ["id", "s", "e", "v", "value"]
        want = {i: best((v for _, a, b, v in ss if v is not None and brute.match((lo, hi), (a, b), bounds)), default=None) for i, lo, hi, _ in rs}
        assert {x.id: x.value for x in got.collect()} == want


def test_extremes_of_texts_empty_sides_and_null_keys(spark):
    r = spark.createDataFrame([(1, 0, 5), (1, 0, 5), (2, 9, 9), (3, None, 2), (4, 5, 1)], "id long, s long, e long")
    s = spark.createDataFrame([(4, 6, "b"), (0, 0, "é"), (9, None, "z"), (20, 30, None)], "s long, e long, v string")
    ask = lambda a, b, agg: sorted((x.id, x.value) for x in temporal.over_intervals(a, b, S, IntervalSpec("s", "e"), F.col("v"), agg, on_invalid="null_result", buckets=3).collect())
    assert ask(r, s, "max") == [(1, "é"), (1, "é"), (2, "z"), (3, "é"), (4, None)]
    assert ask(r, s, "min") == [(1, "b"), (1, "b"), (2, "z"), (3, "é"), (4, None)]
    assert ask(r, s.limit(0), "min") == [(1, None), (1, None), (2, None), (3, None), (4, None)]
    assert ask(r.limit(0), s, "min") == []
    with pytest.raises(ValueError):
        ask(r, s, "median")


def test_ranges_painted_and_asked_against_loops():
    rng = np.random.default_rng(4)
    for n in (1, 2, 7, 40):
        low = rng.integers(0, n, 30)
        high = np.minimum(n, low + rng.integers(0, n + 1, 30))
        rank = rng.permutation(30)
        want = [max((int(v) for a, b, v in zip(low, high, rank, strict=True) if a <= i < b), default=-1) for i in range(n)]
        assert kernels.painted(low, high, rank, n).tolist() == want
    assert kernels.painted(low[:0], low[:0], rank[:0], 3).tolist() == [-1] * 3


def test_an_open_set_of_members_counts_like_its_size():
    rng = random.Random(9)
    for _ in range(20):
        rs, ss = drawn(rng, 25), drawn(rng, 25)
        points = sorted([(4 * a + 1, k, i) for side, (k, _) in ((rs, (1, 2)), (ss, (0, 3))) for i, a, _, _ in side] + [(4 * b + 2, k, i) for side, k in ((rs, 2), (ss, 3)) for i, _, b, _ in side])
        kind, who = (np.array([p[j] for p in points]) for j in (1, 2))
        none = np.zeros(0, np.int64)
        c, members = kernels.Counters(), kernels.PlainSet()
        sizes = kernels.open_set(kind, who, len(rs), none)
        assert kernels.open_set(kind, who, len(rs), none, counters=c, open_s=members).tolist() == sizes.tolist() == brute.counts([x[1:3] for x in rs], [x[1:3] for x in ss])
        assert len(members) == 0 and c.init + c.updates == sizes.sum()
    # two open at the left edge end here without a name
    assert kernels.open_set(np.array([1, 3, 1, 3]), np.array([0, 70, 1, 71]), 2, none, carried=2, open_s=kernels.PlainSet()).tolist() == [2, 1]


def test_objects_of_several_pieces(spark):
    boxes = spark.createDataFrame([(1, 0, 2), (1, 6, 9), (2, 1, 7), (3, 20, 21), (None, 9, 9)], "id long, s long, e long")
    points = spark.createDataFrame([(0,), (2,), (2,), (7,), (9,), (50,)], "p long").select(F.col("p").alias("s"), F.col("p").alias("e"))
    assert {r.id: r.n_overlaps for r in extents.count_points(boxes, points, S).collect()} == {1: 5, 2: 3, 3: 0, None: 1}
    # 1 and 2 meet in two pieces and count once
    met = {r.id: r.n_overlaps for r in extents.count_objects(boxes, boxes, S).collect()}
    assert {k: met[k] for k in (1, 2, 3)} == {1: 3, 2: 2, 3: 1}
    with pytest.raises(GuardError):
        extents.count_objects(boxes, boxes, S, max_pairs=3)


def test_work_of_a_run(spark):
    got = metrics.work(lambda: spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect(), spark)
    assert got["stages"] >= 2 and got["tasks"] >= 2 and got["shuffle_written"] > 0 and got["spilled"] == 0
