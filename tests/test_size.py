"""Pair-making queries whose pairs are more than was once allowed, row by row against SQL by ranks."""

import datetime as dt

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from overlapcount import IntervalSpec, count_overlaps, oracles, workloads
from overlapcount.operators import pairs

COPIES, OTHERS = 24_000, 2_000
QUERIES = {
    "method_pairs_gapless": ("trips", 1.0),
    "method_pairs_lazy": ("trips", 1.0),
    "method_pairs_sortagg": ("readings", 1.0),
    "method_pairs_spill": ("readings", 1.0),
    "method_pairs_sweep": ("trips", 1.0),
    "ratio_readings_75_naive": ("readings", 0.75),
    "ratio_trips_100_naive": ("trips", 1.0),
    "ratio_trips_25_naive": ("trips", 0.25),
    "ratio_trips_50_naive": ("trips", 0.5),
}


@pytest.fixture(scope="module")
def crowded(tmp_path_factory):
    """Copies of one event among others of a day: over PAIR_GUARD pairs even for a quarter of the probes."""
    d, draw, n = tmp_path_factory.mktemp("crowded"), np.random.default_rng(5), COPIES + OTHERS
    at = np.where(np.arange(n) < COPIES, 43_200_000_000, draw.integers(0, 86_400_000_000, n))
    ts = pa.array(at + int(dt.datetime(2024, 1, 1, tzinfo=dt.UTC).timestamp()) * 1_000_000, pa.timestamp("us"))
    value = np.where(np.arange(n) < COPIES, 7.5, draw.exponential(40, n).round(2))
    kind = pa.array(np.array(["view", "error"])[draw.integers(0, 2, n)].tolist())
    pq.write_table(pa.table({"event_id": draw.permutation(n), "ts": ts, "user_id": draw.integers(0, 50, n), "event_type": kind, "value": value, "props": ["{}"] * n}), d / "events.parquet")
    return str(d)


@pytest.mark.parametrize("name", QUERIES)
def test_crowded_counts_are_those_of_sql(spark, crowded, name):
    view, ratio = QUERIES[name]
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS FROM read_parquet('{crowded}/events.parquet')")
    want = con.sql(oracles.ranked(view, oracles.sample(ratio, "event_id"))).fetchall()
    assert sum(n for _, n in want) > workloads.PAIR_GUARD
    assert sorted(map(tuple, workloads.queries()[name](spark, crowded).collect())) == sorted(want)


def test_equal_probes_share_their_sum_to_the_last_unit(spark, monkeypatch):
    """Three equal probes make a sum that a double can't hold."""
    heavy, tiled = 2**53 + 1, pairs.tiled
    monkeypatch.setattr(pairs, "tiled", lambda *a: tiled(*a).withColumn("_w", F.lit(heavy)))
    f = spark.createDataFrame([(i, 0, 5) for i in range(3)], "id long, s long, e long")
    got = count_overlaps(f, f, IntervalSpec("s", "e", "id"), strategy="pairs", distinct=False)
    assert [r.n_overlaps for r in got.collect()] == [heavy] * 3
