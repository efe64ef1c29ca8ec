import importlib
import random
import shutil
import sys
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from overlapcount import IntervalSpec, metrics, workloads
from overlapcount.api import prepare
from overlapcount.operators import flow, kernels, presorted, rank, temporal
from overlapcount.plans import bucket_of, choose, running
from overlapcount.plans.planner import Stats
from overlapcount.sources import interval_view, write_index
from overlapcount.plans.endpoints import Splits
from overlapcount.streaming import GlobalSweep, keyed_sweep, running_top_k
from overlapcount.streaming.sweeps import drained

from . import brute
from .test_counting import SPEC, draw, frame, got

GOLDEN = {  # view: rows, pairs closed, fewest, most, N, init, updates, peak
    "trips": (1000, 7920, 1, 28, 4000, 4472, 3448, 13),
    "loans": (6000, 4915280, 30, 1324, 24000, 2467839, 2447441, 478),
    "readings": (1000, 1522, 1, 210, 4000, 1261, 261, 3),
    "versions": (1500, 409148, 19, 1009, 6000, 205819, 203329, 154),
}


@pytest.mark.parametrize("view", GOLDEN)
def test_golden_counts_and_counters(spark, sf, view):
    rows, pairs, least, most, *cost = GOLDEN[view]
    got_ = workloads.counted(spark, sf, view, strategy="flow").agg(F.count("*"), F.sum("n_overlaps"), F.min("n_overlaps"), F.max("n_overlaps")).first()
    assert tuple(got_) == (rows, pairs, least, most)
    whole = interval_view(spark, sf, view).select("s", "e")
    assert tuple(metrics.counters(whole, whole, IntervalSpec("s", "e")).first()) == tuple(cost)


def test_swept_counters_equal_closed_form(spark, sf):
    trips = interval_view(spark, sf, "trips").select("s", "e")
    eager = metrics.sweep_counters(trips, trips, IntervalSpec("s", "e")).first()
    assert (eager.points, eager["init"], eager.updates, eager.peak_s) == (4000, 4472, 3448, 13)
    lazy = metrics.sweep_counters(trips, trips, IntervalSpec("s", "e"), lazy=True).first()
    assert (lazy.updates, lazy.flushes, lazy["init"]) == (3400, 988, 4472)


def test_ratio_cells(spark, sf):
    for view, percent, want in (("trips", 25, (251, 1980)), ("loans", 50, (3020, 2464048)), ("readings", 75, (750, 1195)), ("versions", 25, (376, 104142))):
        df = workloads.queries()[f"ratio_{view}_{percent}"](spark, sf)
        assert tuple(df.agg(F.count("*"), F.sum("n_overlaps")).first()) == want


def points(r, s):
    key = np.array([x for iv in (*r, *s) for x in (4 * iv[0] + 1, 4 * iv[1] + 2)])
    kind = np.array([kernels.R_START, kernels.R_END] * len(r) + [kernels.S_START, kernels.S_END] * len(s))
    who = np.array([i for side in (r, s) for i in range(len(side)) for _ in (0, 1)])
    order = kernels.canonical(key, kind)
    return kind[order], who[order]


def test_kernels_agree_and_count_their_cost():
    rng = random.Random(12)
    for _ in range(20):
        r, s = draw(rng, rng.randint(0, 25)), draw(rng, rng.randint(0, 25), longest=9)
        kind, who = points(r, s)
        want = brute.counts(r, s)
        pairs = {(i, j) for i, x in enumerate(r) for j, y in enumerate(s) if brute.match(x, y)}
        for active in ("hash", "gapless"):
            for lazy in (False, True):
                c = kernels.Counters()
                found = [(a, b) for x, y in kernels.pair_sweep(kind, who, active, lazy, 3, c) for a, b in zip(x.tolist(), y.tolist(), strict=True)]
                assert len(found) == len(pairs) == c.pairs and set(found) == pairs
        column = lambda rows, i, code: np.array([4 * x[i] + code for x in rows], np.int64)
        ahead = [(a, b) for x, y in kernels.forward_scan(column(r, 0, 1), column(r, 1, 2), column(s, 0, 1), column(s, 1, 2)) for a, b in zip(x.tolist(), y.tolist(), strict=True)]
        assert len(ahead) == len(pairs) and set(ahead) == pairs
        eager, lazy = kernels.Counters(), kernels.Counters()
        assert kernels.open_set(kind, who, len(r), np.zeros(0, int), counters=eager).tolist() == want
        assert kernels.open_set(kind, who, len(r), np.zeros(0, int), lazy=True, counters=lazy).tolist() == want
        assert eager.init + eager.updates == len(pairs) and lazy.updates <= eager.updates
        c = kernels.Counters()
        found = kernels.flow(kind, who, c)
        assert [found[i] for i in range(len(r))] == want
        assert c.points == 2 * (len(r) + len(s))
    assert kernels.merged(np.array([1, 4]), np.array([2, 9])).tolist() == [1, 2, 4, 9]


def test_gapless_set_stays_dense():
    held = kernels.GaplessSet(2)
    for x in range(40):
        held.add(x)
    for x in (0, 39, 5, 5):
        held.drop(x)
    assert sorted(held.scan().tolist()) == [x for x in range(40) if x not in (0, 39, 5)]


def test_prefix_and_buckets(spark):
    rng = random.Random(1)
    rows = [(rng.randint(0, 30), rng.randint(1, 5)) for _ in range(200)]
    df = spark.createDataFrame(rows, "k long, v long")
    for splits in ([], [7], [3, 7, 7, 20], list(range(30))):
        per_key = df.groupBy("k").agg(F.sum("v").alias("v"))
        want = {k: sum(v for x, v in rows if x <= k) for k, _ in rows}
        assert {r.k: r.v for r in running(per_key, "k", ["v"], sorted(set(splits))).collect()} == want
    cuts = list(range(0, 100, 3))
    at = spark.range(-2, 105).select("id", bucket_of(F.col("id"), cuts).alias("b")).collect()
    assert all(r.b == sum(c <= r.id for c in cuts) for r in at)


def test_planner():
    assert choose(Stats(10, 10, 20, True)) == "broadcast"
    assert choose(Stats(10**9, 10**5, 10**9, True)) == "search"
    assert choose(Stats(10**9, 10**9, 10**8, True)) == "lookup"
    assert choose(Stats(10**9, 10**9, 4 * 10**9, True)) == "sweep"
    assert choose(Stats(10**9, 10**5, 4 * 10**9, False)) == "sweep"


def test_broadcast_plans_check_their_size(spark):
    r, s = prepare(frame(spark, [(0, 1)] * 9), frame(spark, [(i, i) for i in range(50)]), SPEC)
    with pytest.raises(flow.TooLarge):
        flow.broadcast(r, s, [], limit=100)
    with pytest.raises(flow.TooLarge):
        flow.search(r, s, limit=100)


def test_stored_index(spark, tmp_path):
    rng = random.Random(31)
    r, s = draw(rng, 50, top=40), draw(rng, 60, top=20)
    splits = write_index(frame(spark, s), SPEC, str(tmp_path / "index"), 5)
    probes, _ = prepare(frame(spark, r), frame(spark, s), SPEC)
    assert got(flow.asof(probes, spark.read.parquet(str(tmp_path / "index")), splits)) == brute.counts(r, s)


def test_islands_gaps_and_peak(spark):
    s = [(0, 2), (2, 3), (5, 6), (5, 9), (12, 12)]
    found = sorted((r.k0 // 4, r.k1 // 4) for r in temporal.islands(frame(spark, s), SPEC).collect())
    assert found == [(0, 3), (5, 9), (12, 12)]
    assert sorted((r.k0 // 4, r.k1 // 4) for r in temporal.gaps(frame(spark, s), SPEC).collect()) == [(3, 5), (9, 12)]
    assert temporal.peak_open(frame(spark, s), SPEC).first()[0] == 2


def test_ranking(spark):
    df = spark.createDataFrame([(i, n) for i, n in enumerate([5, 9, 9, 1, 7, 9, 5])], "id long, n_overlaps long").repartition(3)
    assert [r.id for r in rank.top_k(df, 2, tie=["id"]).collect()] == [1, 2]
    assert [r.id for r in rank.top_k_heap(df, 4, tie="id").collect()] == [1, 2, 5, 4]
    assert sorted(r.id for r in rank.top_k(df, 2, ties="rank").collect()) == [1, 2, 5]
    assert sorted(r.id for r in rank.top_k(df, 2, ties="dense").collect()) == [1, 2, 4, 5]
    assert sorted(r.id for r in rank.select(df, 5, 7).collect()) == [0, 4, 6]


def test_plans_have_no_single_partition_and_no_nested_loop(spark, sf):
    rows = interval_view(spark, sf, "trips").select("event_id", "s", "e")
    r, s = prepare(rows, rows, SPEC_TRIPS)
    for physical in (flow.lookup, flow.sweep):
        plan = physical(r, s, [10, 20])._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan and "ArrowEvalPython" not in plan
        # the only window over one partition is that of the bucket totals
        assert plan.count("SinglePartition") <= 2  # the same exchange twice, reused when run
    assert "TakeOrderedAndProject" in workloads.busiest_trips(spark, sf)._jdf.queryExecution().executedPlan().toString()
    scan = r._jdf.queryExecution().executedPlan().toString()
    assert "props" not in scan.split("ReadSchema")[1]


SPEC_TRIPS = IntervalSpec("s", "e", "event_id")


def test_global_stream_with_late_rows_and_a_repeated_batch(spark, tmp_path):
    rng = random.Random(41)
    r, s = draw(rng, 40, top=50), draw(rng, 60, top=50)
    rows = sorted([("R", i, 4 * a + 1, 4 * b + 2) for i, (a, b) in enumerate(r)] + [("S", i, 4 * a + 1, 4 * b + 2) for i, (a, b) in enumerate(s)], key=lambda x: x[2])
    state = GlobalSweep(spark, str(tmp_path / "state"), 3, 2)
    schema = "side string, id long, k0 long, k1 long"
    for batch in range(4):
        part = spark.createDataFrame(rows[25 * batch : 25 * batch + 25], schema)
        state.take(part, batch)
        if batch == 2:
            state.take(part, batch)  # a batch that runs again
    state.take(spark.createDataFrame([("S", 999, -4000, 4000)], schema), 4)
    state.take(spark.createDataFrame([], schema), 5, final=True)
    assert {x.id: x.n_overlaps for x in state.result().collect()} == dict(enumerate(brute.counts(r, s)))
    assert [x.id for x in state.late().collect()] == [999]


KEYED = "key long, sec long, k0 long, k1 long, side string, id long"


def keyed_rows(key, side, ivs):
    # one second a step; keys are of microseconds
    return [(key, 1_000_000 + a, 4_000_000 * (1_000_000 + a) + 1, 4_000_000 * (1_000_000 + b) + 2, side, i) for i, (a, b) in enumerate(ivs)]


def keyed_result(spark, folder, files):
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, KEYED).coalesce(1).write.mode("append").parquet(folder)
        time.sleep(1.1)  # files are read in the order of their times
    stream = spark.readStream.schema(KEYED).option("maxFilesPerTrigger", 1).parquet(folder)
    timed = stream.withColumn("t", F.timestamp_seconds("sec")).withWatermark("t", "1 minute")
    return {(x.key, x.id): x.n_overlaps for x in drained(keyed_sweep(timed, "key"), name="keyed").collect()}


END = [(3, 9_000_000, 4 * 9_000_000_000_000 + 1, 4 * 9_000_000_000_001 + 2, "S", 0)]


def test_keyed_stream(spark, tmp_path):
    rng = random.Random(51)
    rows, want = [], {}
    for key in (1, 2):
        r, s = draw(rng, 15, top=30), draw(rng, 20, top=30)
        rows += keyed_rows(key, "R", r) + keyed_rows(key, "S", s)
        want |= {(key, i): n for i, n in enumerate(brute.counts(r, s))}
    rng.shuffle(rows)
    assert keyed_result(spark, str(tmp_path / "in"), [rows, END]) == want


def test_keyed_stream_drops_a_late_interval_whole(spark, tmp_path):
    first = keyed_rows(1, "S", [(0, 500), (2000, 2001)])
    # by then the key has gone on to the watermark at 1940 s: the late one stays out, although it ends far behind that
    late = keyed_rows(1, "S", [(10, 3000)])
    after = keyed_rows(1, "R", [(2100, 2200), (2900, 3100)]) + keyed_rows(1, "S", [(2150, 2160), (3050, 3060)])
    got_ = keyed_result(spark, str(tmp_path / "in"), [first, keyed_rows(1, "S", [(2010, 2011)]), late, after, END])
    assert got_ == {(1, 0): 1, (1, 1): 1}


def test_running_top_k(spark, tmp_path):
    rng = random.Random(6)
    rows = [(i, rng.randint(0, 9)) for i in range(90)]
    for i in range(3):
        spark.createDataFrame(rows[30 * i : 30 * i + 30], "id long, n long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("id long, n long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    best = running_top_k(stream, 7, "n", ["id"], str(tmp_path / "top")).collect()
    assert [(r.id, r.n) for r in best] == sorted(rows, key=lambda x: (-x[1], x[0]))[:7]


def test_ordered_tables_are_neither_shuffled_nor_sorted(spark, monkeypatch):
    monkeypatch.setattr(presorted, "PIECE", 16)
    rng = random.Random(77)
    r, s = draw(rng, 150, top=300, longest=90), draw(rng, 400, top=300, longest=60) + [(5, 5)] * 40
    rf, sf_ = frame(spark, r), frame(spark, s)
    whole = presorted.write_ordered(sf_, SPEC, "ordered_s")
    probes = presorted.write_ordered(rf, SPEC, "ordered_r", whole.splits, probes=True)
    assert got(presorted.count(rf, SPEC, probes, whole)) == brute.counts(r, s)
    plan = presorted.parts(spark, probes, whole)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Sort " not in plan and "Bucketed: true" in plan
    # the count shuffles its own small rows only
    assert presorted.count(rf, SPEC, probes, whole)._jdf.queryExecution().executedPlan().toString().count("Bucketed: true") == 2
    with pytest.raises(ValueError, match="bounds"):
        other = presorted.write_ordered(rf, SPEC, "ordered_x", Splits([1, 2]), probes=True)
        presorted.parts(spark, other, whole)


def test_top_k_heap_by_any_ties(spark):
    rows = [(n, s, d) for n, s, d in zip([5] * 20 + [None, 4], list("tsrqponmlkjihgfedcba") + ["z", None], [i % 3 + 0.5 for i in range(22)], strict=True)]
    df = spark.createDataFrame(rows, "n_overlaps long, s string, d double").repartition(4)
    for tie in (["s"], ["d", "s"]):
        for k in (3, 25):
            assert rank.top_k_heap(df, k, tie=tie).collect() == rank.top_k(df, k, tie=tie).collect()
    assert [r.s for r in rank.top_k_heap(df, 3, tie="s").collect()] == ["a", "b", "c"]


def test_library_stands_without_the_corpus_part(tmp_path):
    import os

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{root}/overlapcount", tmp_path / "overlapcount", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    import subprocess

    code = "import __spark_entry__ as e; q = e.queries(); assert 'ratio_trips_25' in q and not any(x.startswith('op1_') for x in q)"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={**os.environ, "PYTHONPATH": ""}).returncode == 0
    importlib.invalidate_caches()


def test_workers_get_the_package_from_a_driver_elsewhere(tmp_path, sf):
    """The driver has the package by sys.path alone and runs in another folder: the workers get it through Spark."""
    import os
    import subprocess

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = f"""
import sys
import time
sys.path.insert(0, {root!r})
import __spark_entry__ as e
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
assert e.queries()["method_openset"](spark, {sf!r}).count() > 0
"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-2000:]
