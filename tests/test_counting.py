import bisect
import datetime as dt
import itertools
import random

import pytest
from pyspark.sql import functions as F

from overlapcount import IntervalSpec, count_overlaps, join_overlaps, pair_total
from overlapcount.functions import normalise, parse
from overlapcount.operators import GuardError, flow, pairs, temporal
from overlapcount.plans.endpoints import Splits, bucket_of, split_points
from overlapcount.workloads import WORKED

from . import brute

SPEC = IntervalSpec("s", "e", "id")
WAYS = [
    *({"strategy": "flow", "physical": p} for p in ("single", "lookup", "sweep", "broadcast", "search")),
    {"strategy": "auto"}, {"strategy": "openset"}, {"strategy": "openset", "lazy": True}, {"strategy": "openset", "lazy": True, "buffer_cap": 2},
    {"strategy": "openset", "relational": True}, {"strategy": "openset", "relational": True, "lazy": True},
    *({"strategy": "pairs", "join": j} for j in ("theta", "tiled", "sweep", "forward")),
    {"strategy": "pairs", "join": "sweep", "active_set": "gapless", "lazy": True, "buffer_cap": 3}, {"strategy": "pairs", "agg": "sort"},
]


def frame(spark, rows, kind="long"):
    return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(rows)], f"id long, s {kind}, e {kind}")


def got(df, out="n_overlaps"):
    rows = df.orderBy("id").collect()
    return [r[out] for r in rows]


def draw(rng, n, top=12, longest=5):
    out = []
    for _ in range(n):
        a = rng.randint(-top, top)
        out.append((a, a + rng.randint(0, longest)))
    return out


@pytest.mark.parametrize("way", WAYS, ids=lambda w: "-".join(str(v) for v in w.values()))
def test_worked_example_and_random_ties(spark, way):
    r, s = ([(a, b) for _, a, b in WORKED[x]] for x in "RS")
    assert got(count_overlaps(frame(spark, r), frame(spark, s), SPEC, **way)) == [2, 1, 3]
    rng = random.Random(4)
    r, s = draw(rng, 60), draw(rng, 80, longest=9)
    r += r[:3]  # duplicates count each on its own
    assert got(count_overlaps(frame(spark, r), frame(spark, s), SPEC, buckets=7, **way)) == brute.counts(r, s)


@pytest.mark.parametrize("physical", ["lookup", "sweep", "search"])
def test_all_bounds_around_equal_points(spark, physical):
    kinds = ["".join(x) for x in itertools.product("[(", "])")]
    r = [(0, 5), (5, 9), (5, 5), (3, 4)]
    for a, b in itertools.product(kinds, kinds):
        want = brute.counts(r, r, a, b)
        df = count_overlaps(frame(spark, r), frame(spark, r), IntervalSpec("s", "e", "id", a), IntervalSpec("s", "e", "id", b), strategy="flow", physical=physical, buckets=2)
        assert got(df) == want, (a, b)


def test_bucket_count_and_hot_point_change_nothing(spark):
    s = [(7, 7 + i % 4) for i in range(3000)] + [(i, i + 2) for i in range(50)]
    r = [(0, 6), (7, 7), (8, 8), (6, 40), (11, 11)]
    want = brute.counts(r, s)
    for physical in ("lookup", "sweep"):
        for buckets in (1, 2, 7, 64):
            assert got(count_overlaps(frame(spark, r), frame(spark, s), SPEC, strategy="flow", physical=physical, buckets=buckets)) == want


def test_empty_sides(spark):
    r, none = frame(spark, [(1, 3), (9, 9)]), frame(spark, [])
    for way in WAYS:
        assert got(count_overlaps(r, none, SPEC, **way)) == [0, 0]
        assert count_overlaps(none, r, SPEC, **way).count() == 0


def test_nulls_inverted_and_nan(spark):
    r = frame(spark, [(1, None), (None, 2), (7, 3), (4, 5)])
    s = frame(spark, [(0, 1), (5, 6), (2, 2)])
    how = {"strategy": "flow", "physical": "sweep"}
    assert got(count_overlaps(r, s, SPEC, on_invalid="null_result", **how)) == [3, 2, None, 1]
    assert got(count_overlaps(r, s, SPEC, on_invalid="drop", **how)) == [3, 2, 1]
    assert got(count_overlaps(r, s, SPEC, on_invalid="swap", **how)) == [3, 2, 1, 1]
    assert got(count_overlaps(r, s, SPEC, on_invalid="drop", open_ended="reject", **how)) == [1]
    with pytest.raises(Exception, match="invalid interval"):
        count_overlaps(r, s, SPEC, **how).collect()
    nan = frame(spark, [(float("nan"), 1.0), (0.5, 1.5)], "double")
    assert got(count_overlaps(nan, nan, SPEC, on_invalid="drop", **how)) == [1]


@pytest.mark.parametrize("kind", ["int", "double", "date", "timestamp", "timestamp_ntz", "string", "decimal(10,2)", "decimal(30,5)"])
def test_domains(spark, kind):
    rng = random.Random(8)
    r, s = draw(rng, 30), draw(rng, 40)
    day = dt.datetime(2020, 1, 1)
    make = {
        "int": int, "double": float, "date": lambda v: (day + dt.timedelta(days=v)).date(), "timestamp": lambda v: day + dt.timedelta(hours=v),
        "timestamp_ntz": lambda v: day + dt.timedelta(microseconds=v), "string": lambda v: f"{v + 500:05d}",
    }.get(kind, lambda v: __import__("decimal").Decimal(v) / 4)
    turned = lambda rows: [(make(a), make(b)) for a, b in rows]
    for physical in ("sweep", "lookup"):
        df = count_overlaps(frame(spark, turned(r), kind), frame(spark, turned(s), kind), SPEC, strategy="flow", physical=physical, buckets=5)
        assert got(df) == brute.counts(r, s)


def test_wide_keys_take_any_long(spark):
    r = [(-(2**63), 2**63 - 1), (2**62, 2**62)]
    wide = IntervalSpec("s", "e", "id", wide=True)
    assert got(count_overlaps(frame(spark, r), frame(spark, r), wide, strategy="flow")) == [2, 2]
    with pytest.raises(Exception, match="(?i)overflow"):
        count_overlaps(frame(spark, r), frame(spark, r), SPEC, strategy="flow").collect()


def test_invariants_and_metamorphic_rules(spark):
    rng = random.Random(21)
    r, s = draw(rng, 50), draw(rng, 70)
    flow = lambda a, b: got(count_overlaps(frame(spark, a), frame(spark, b), SPEC, strategy="flow", buckets=3))
    n = flow(r, s)
    assert sum(n) == sum(flow(s, r)) == int(pair_total(frame(spark, r), frame(spark, s), SPEC).first().pairs)
    assert n == flow([(-b, -a) for a, b in r], [(-b, -a) for a, b in s])
    assert n == flow([(3 * a + 7, 3 * b + 7) for a, b in r], [(3 * a + 7, 3 * b + 7) for a, b in s])
    assert n == [x + y for x, y in zip(flow(r, s[:30]), flow(r, s[30:]), strict=True)]
    assert min(flow(r, r)) >= 1


def test_equality_columns_and_weights(spark):
    rng = random.Random(5)
    r, s = draw(rng, 60), draw(rng, 60)
    key = lambda i: None if i % 7 == 0 else i % 3
    with_key = lambda rows: spark.createDataFrame([(i, a, b, key(i), 10 * i) for i, (a, b) in enumerate(rows)], "id long, s long, e long, k long, w long")
    rf, sf = with_key(r), with_key(s)
    same = [sum(brute.match(x, y) and key(i) == key(j) for j, y in enumerate(s)) for i, x in enumerate(r)]
    weighed = [sum(10 * j for j, y in enumerate(s) if brute.match(x, y)) for x in r]
    for physical in ("lookup", "sweep"):
        assert got(count_overlaps(rf, sf, SPEC, by=("k",), strategy="flow", physical=physical, buckets=3)) == same
        assert got(count_overlaps(rf, sf, SPEC, weight=F.col("w"), strategy="flow", physical=physical, buckets=3)) == weighed
    assert got(count_overlaps(rf, sf, SPEC, by=("k",), strategy="openset", relational=True, lazy=True, buckets=3)) == same


INTERNAL = ["k", "w", "side", "p", "bucket", "ds", "de", "is_start", "tile", "run", "stop", "first", "home", "closes", "island", "_n", "_s", "_w", "n", "top", "part", "probe"]


def test_equality_columns_of_any_name(spark):
    rng = random.Random(12)
    rows = draw(rng, 24)
    base = spark.createDataFrame([(i, a, b, i % 2, "x") for i, (a, b) in enumerate(rows)], "id long, s long, e long, g long, t string")
    same = [sum(brute.match(x, y) and i % 2 == j % 2 for j, y in enumerate(rows)) for i, x in enumerate(rows)]
    ways = [{"physical": p, "strategy": "flow"} for p in ("lookup", "sweep", "broadcast")] + [{"strategy": "openset", "relational": True, "lazy": True}]
    for i, name in enumerate(INTERNAL):
        f = base.withColumnRenamed("g", name)
        df = count_overlaps(f, f, SPEC, by=(name,), buckets=3, **ways[i % len(ways)])
        assert name in df.columns and got(df) == same, name
    for name in ("k", "island", "closes", "bucket"):
        f = base.withColumnRenamed("g", name)
        own = [r for i, r in enumerate(rows) if i % 2]
        unions = [r for r in temporal.islands(f, SPEC, (name,), buckets=3).collect() if r[name] == 1] if name != "island" else None
        if unions is not None:
            assert sorted((r.k0 // 4, r.k1 // 4) for r in unions) == brute.unions(own)
            between = sorted((r.k0 // 4, r.k1 // 4) for r in temporal.gaps(f, SPEC, (name,), buckets=3).collect() if r[name] == 1)
            ends = brute.unions(own)
            assert between == [(a[1], b[0]) for a, b in itertools.pairwise(ends)]
    with pytest.raises(ValueError, match="reserved"):
        count_overlaps(base.withColumn("_oc_x", F.lit(1)), base, SPEC)


def test_keys_that_do_not_pack_and_guards(spark):
    rows = [(0.5, 2.0), (1.0, 1.5), (3.0, 4.0)]
    f = frame(spark, rows, "double")
    assert got(count_overlaps(f, f, SPEC, strategy="openset")) == brute.counts(rows, rows)
    assert got(count_overlaps(f, f, SPEC, strategy="pairs")) == brute.counts(rows, rows)
    for bad in ({"join": "sweep"}, {"join": "forward"}):
        with pytest.raises(ValueError, match="packed"):
            count_overlaps(f, f, SPEC, strategy="pairs", **bad)
    with pytest.raises(ValueError, match="packed"):
        join_overlaps(f, f, SPEC, method="sweep")
    with pytest.raises(GuardError):
        join_overlaps(f, f, SPEC, max_pairs=4)
    with pytest.raises(GuardError):
        pairs.guard_compared(3, 3, 8)
    assert join_overlaps(f, f, SPEC, max_pairs=5).count() == 5


def test_equal_probes_each_on_its_own(spark):
    rng = random.Random(9)
    r, s = draw(rng, 30) * 3, draw(rng, 60, longest=9)
    for way in ({"strategy": "openset"}, {"strategy": "openset", "lazy": True, "buffer_cap": 4}, {"strategy": "pairs"}, {"strategy": "pairs", "join": "sweep"}):
        assert got(count_overlaps(frame(spark, r), frame(spark, s), SPEC, distinct=False, buckets=4, **way)) == brute.counts(r, s)


def test_hot_keys_split_off_the_scan(spark):
    rng = random.Random(2)
    s = [(rng.randint(0, 4000), 5000) for _ in range(3000)] + draw(rng, 500, top=4000, longest=60)
    r = [(rng.randint(0, 4000), 5000) for _ in range(2000)] + draw(rng, 300, top=4000, longest=60)
    rf, sf = frame(spark, r), frame(spark, s)
    a, b = normalise(rf, SPEC), normalise(sf, SPEC, probe=False)
    splits = split_points([a, b], 16)
    assert 5000 * 4 + 2 in splits.hot and len(splits.hot) < 5
    starts = sorted(x for x, _ in s)
    ends = sorted(y for _, y in s)
    want = [bisect.bisect_right(starts, y) - bisect.bisect_left(ends, x) for x, y in r]
    assert got(flow.sweep(a, b, splits)) == want
    # the hot key takes part in the scan with one row, not with its 2000 probes
    plain = Splits(splits)
    plain.kind = splits.kind
    assert got(flow.sweep(a, b, plain)) == want


def test_many_bounds_by_binary_search(spark):
    cuts = Splits(sorted(random.Random(1).sample(range(-5000, 5000), 777)))
    df = spark.range(-5100, 5100).select("id", bucket_of(F.col("id"), cuts).alias("b"))
    assert all(r.b == bisect.bisect_right(cuts, r.id) for r in df.collect())


@pytest.mark.parametrize("method", ["theta", "tiled", "sweep", "forward"])
def test_joins_give_each_pair_once(spark, method):
    rng = random.Random(6)
    r, s = draw(rng, 40), draw(rng, 50, longest=15)
    pairs = join_overlaps(frame(spark, r), frame(spark, s), SPEC, method=method, buckets=6).collect()
    want = [(i, j) for i, x in enumerate(r) for j, y in enumerate(s) if brute.match(x, y)]
    assert sorted((p.id_r, p.id_s) for p in pairs) == want


def test_guard_spill_and_bad_arguments(spark, tmp_path):
    r = frame(spark, [(0, 9)] * 20)
    with pytest.raises(GuardError):
        count_overlaps(r, r, SPEC, strategy="pairs", max_pairs=399)
    assert got(count_overlaps(r, r, SPEC, strategy="pairs", max_pairs=400, spill=str(tmp_path / "pairs"))) == [20] * 20
    for bad in ({"strategy": "none"}, {"strategy": "flow", "physical": "none"}, {"on_invalid": "none"}, {"strategy": "pairs", "by": ("id",)}):
        with pytest.raises(ValueError):
            count_overlaps(r, r, SPEC, **bad)
    with pytest.raises(ValueError, match="no column"):
        count_overlaps(r, r, IntervalSpec("x", "e"))
    with pytest.raises(ValueError, match="domains differ"):
        count_overlaps(r, frame(spark, [(1.0, 2.0)], "double"), SPEC)
    with pytest.raises(ValueError, match="bounds"):
        IntervalSpec("s", "e", bounds="[}")


def test_clashing_names_pass_through(spark):
    r = spark.createDataFrame([(1, 0, 4, "a", 5)], "id long, s long, e long, k string, n_overlaps long")
    for way in WAYS[:5]:
        row = count_overlaps(r, r, SPEC, **way).first()
        assert (row.k, row.n_overlaps) == ("a", 1)


def test_parse_and_keys(spark):
    df = spark.createDataFrame([("[3,7)",), ("( , 4]",)], "t string")
    rows = df.select(*[c.alias(n) for c, n in zip(parse(F.col("t"), "long"), ("s", "e", "b"), strict=True)]).collect()
    assert [tuple(x) for x in rows] == [(3, 7, "[)"), (None, 4, "(]")]
    keys = normalise(frame(spark, [(1, 2)]), SPEC).first()
    assert (keys["_oc_s"], keys["_oc_e"]) == (5, 10)
