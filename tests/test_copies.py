"""Tables with many copies of an interval, and pairs beyond what was refused or held at once."""

import datetime as dt

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from overlapcount import IntervalSpec, count_overlaps, join_overlaps, oracles, workloads
from overlapcount.functions import normalise
from overlapcount.operators import extents, flow, kernels, pairs
from overlapcount.plans.endpoints import split_points

SPEC = IntervalSpec("s", "e", "id")
COPIES = 12_000


@pytest.fixture(scope="module")
def copied(spark, tmp_path_factory):
    """Events at one instant: more pairs than PAIR_GUARD."""
    d = str(tmp_path_factory.mktemp("copied"))
    rows = spark.range(COPIES).select((F.col("id") * 2000 + 1).alias("event_id"), F.lit(dt.datetime(2024, 1, 1)).cast("timestamp_ntz").alias("ts"), F.lit(7).cast("bigint").alias("user_id"), F.lit("view").alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props"))
    rows.write.parquet(f"{d}/events.parquet")
    return d


@pytest.mark.parametrize("name", ["method_pairs_tiled", "method_pairs_lazy", "method_pairs_sortagg", "method_pairs_spill", "ratio_trips_100_naive"])
def test_pairs_of_copies_are_counted_not_refused(spark, copied, name):
    assert COPIES**2 > workloads.PAIR_GUARD
    rows = workloads.queries()[name](spark, copied).groupBy("n_overlaps").count().collect()
    assert [tuple(r) for r in rows] == [(COPIES, COPIES)]


def test_blocks_of_pairs_are_bounded():
    n = 2000
    low, high = np.arange(n), np.arange(n) + 2 * n
    found = list(kernels.forward_scan(low, high, low, high))
    assert max(len(x) for x, _ in found) <= kernels.BLOCK and sum(len(x) for x, _ in found) == n * n
    wide = list(kernels.forward_scan(np.array([0]), np.array([9]), np.ones(kernels.BLOCK + 5, np.int64), np.full(kernels.BLOCK + 5, 3)))
    assert [len(x) for x, _ in wide] == [kernels.BLOCK, 5] and {int(x) for part, _ in wide for x in part} == {0}
    kind = np.repeat([kernels.S_START, kernels.R_START, kernels.R_END, kernels.S_END], n)
    swept = list(kernels.pair_sweep(kind, np.tile(np.arange(n), 4), "gapless", True, 1024))
    assert max(len(x) for x, _ in swept) <= kernels.BLOCK and len({(a, b) for x, y in swept for a, b in zip(x.tolist(), y.tolist(), strict=True)}) == n * n


@pytest.mark.parametrize("method", ["theta", "tiled", "sweep", "forward"])
def test_joins_of_copies_and_comparisons_over_the_limit(spark, monkeypatch, method):
    monkeypatch.setattr(pairs, "MAX_COMPARED", 3)  # theta goes on in tiles
    monkeypatch.setattr(pairs, "MEMBERS", 2)
    rows = [(i if i else None, 0, 5) for i in range(5)] + [(9, 4, 8), (10, 6, 9), (11, 6, 9)]
    f = spark.createDataFrame(rows, "id long, s long, e long")
    got = join_overlaps(f, f, SPEC, method=method, buckets=3, lazy=True).collect()
    want = [(a, c) for a, s, e in rows for c, t, u in rows if s <= u and t <= e]
    key = lambda p: (p[0] or 0, p[1] or 0)
    assert sorted((tuple(p) for p in got), key=key) == sorted(want, key=key)
    if method == "theta":
        counts = count_overlaps(f, f, SPEC, strategy="pairs", join="theta")
        assert {r.id: r.n_overlaps for r in counts.collect()} == {a: sum(x == a for x, _ in want) for a, *_ in rows}


def test_objects_of_the_same_pieces_are_one_class(spark):
    rows = [(i, a, b) for i in range(400) for a, b in ((0, 2), (6, 9))] + [(1000, 1, 7), (1001, 20, 21)]
    boxes = spark.createDataFrame(rows, "id long, s long, e long")
    # the pairs of all pieces are over this, those of the pieces of three classes are not
    got = {r.id: r.n_overlaps for r in extents.count_objects(boxes, boxes, SPEC, max_pairs=1000).collect()}
    assert got == {**{i: 401 for i in range(400)}, 1000: 401, 1001: 1}


def test_boxes_are_not_refused(spark, tmp_path):
    spark.range(6000).select(F.col("id").alias("vec_id"), F.array(F.lit(0.01), F.lit(0.01)).alias("embedding")).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = workloads.curve_extents_touching(spark, str(tmp_path)).groupBy("n_overlaps").count().collect()
    assert [tuple(r) for r in got] == [(6000, 6000)]


def test_hot_keys_that_do_not_pack(spark):
    rows = [(i, 1.5, 2.0 + i % 3) for i in range(700)] + [(1000 + i, float(i), i + 0.5) for i in range(400)] + [(2000, None, 1.0)]
    f = spark.createDataFrame(rows, "id long, s double, e double")
    splits = split_points([normalise(f, SPEC)], 4)
    assert 0 < len(splits.hot) < 20
    low = lambda x: float("-inf") if x is None else x
    want = {i: sum(low(a) <= d and low(c) <= b for _, c, d in rows) for i, a, b in rows}
    assert {r.id: r.n_overlaps for r in count_overlaps(f, f, SPEC, strategy="flow", physical="sweep", buckets=4).collect()} == want


def test_a_sum_beyond_a_bigint_stays_whole(spark, tmp_path):
    days = F.when(F.col("id") % 2 == 0, "1700-01-01").otherwise("9000-01-01").cast("timestamp_ntz")
    spark.range(200).select(F.col("id").alias("o_orderkey"), F.floor(F.col("id") / 2).alias("o_custkey"), days.alias("o_orderdate")).write.parquet(f"{tmp_path}/orders.parquet")
    one = (dt.datetime(9000, 1, 1) - dt.datetime(1700, 1, 1)) // dt.timedelta(microseconds=1)
    row = workloads.queries()["profile_versions"](spark, str(tmp_path)).first()
    assert int(row.total) == 100 * one > 2**63 and row.longest == one


def test_swept_counters_of_members(spark, copied):
    got = tuple(workloads.queries()["counters_swept_trips"](spark, copied).first())
    assert got == (4 * COPIES, COPIES**2, 0, COPIES)
    low, high = np.array([0, 3, 3, 8]), np.array([9, 4, 4, 9])
    starts, ends = np.array([False, True, True, True]), np.array([True, True, True, False])
    opened, closed = np.array([1, 1, 2, 5, 5, 5]), np.array([7])
    for lazy in (False, True):
        each, as_one = kernels.Counters(), kernels.Counters()
        plain = kernels.open_set_blocks(opened, closed, low, high, starts, ends, 2, lazy, None, each)
        member = kernels.open_set_blocks(opened, closed, low[[0, 1, 3]], high[[0, 1, 3]], starts[[0, 1, 3]], ends[[0, 1, 3]], 2, lazy, None, as_one, times=np.array([1, 2, 1]))
        assert plain[[0, 1, 3]].tolist() == member.tolist() and each == as_one
    # additions in runs of equal starts are counted each
    assert (each.updates, each.flushes) == (2, 2)


def test_search_goes_on_in_shards(spark, monkeypatch):
    def refuse(*_):
        raise flow.TooLarge("for the test")

    monkeypatch.setattr(flow, "search", refuse)
    rows = [(i, (i * 37) % 50, (i * 37) % 50 + i % 4) for i in range(80)] + [(90, None, 3), (91, 60, None)]
    f = spark.createDataFrame(rows, "id long, s long, e long")
    end = lambda x: 1000 if x is None else x
    want = {i: sum((a or 0) <= end(d) and (c or 0) <= end(b) for _, c, d in rows) for i, a, b in rows}
    for buckets in (1, 9):
        assert {r.id: r.n_overlaps for r in count_overlaps(f, f, SPEC, strategy="flow", physical="search", buckets=buckets).collect()} == want


def test_the_example_reads_tables(spark, sf):
    got = workloads.worked_example(spark, sf)
    assert {p.rsplit("/", 1)[1] for f in got.inputFiles() for p in [f.split(".parquet")[0]]} == {"customer", "supplier"}
    con = duckdb.connect()
    for t in ("customer", "supplier"):
        con.sql(f"CREATE VIEW {t} AS FROM read_parquet('{sf}/{t}.parquet')")
    assert sorted(tuple(r) for r in got.collect()) == sorted(con.sql(oracles.oracle_sql()["worked_example"]).fetchall())
