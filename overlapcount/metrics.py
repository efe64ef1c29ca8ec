"""Cost and data measures: profiles, closed-form cost counters, and phase times."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .api import count_overlaps, prepare
from .functions.intervals import END, START, IntervalSpec, duration
from .operators import flow, openset, presorted
from .plans.endpoints import collapse, explode_points, order_points, split_points
from .plans.prefix import running


def profile(frame: DataFrame, spec: IntervalSpec, exact: bool = True) -> DataFrame:
    """One row: cardinality, domain length, shortest, longest and total duration in ordinals, distinct points."""
    r, _ = prepare(frame, frame, spec)
    points = r.select(F.explode(F.array((START), (END))).alias("k")).select(F.floor(F.col("k") / 4).alias("v"))
    count = F.count_distinct if exact else F.approx_count_distinct
    spread = points.agg((F.max("v") - F.min("v")).alias("domain"), count("v").cast("bigint").alias("distinct_points"))
    d = duration(frame, spec)
    sizes = frame.agg(F.count("*").alias("cardinality"), F.min(d).alias("shortest"), F.max(d).alias("longest"), F.sum(d.cast("decimal(38,0)")).alias("total"))
    return sizes.crossJoin(spread)  # one row each


def whole_number(frame: DataFrame, name: str) -> DataFrame:
    """The rows of a small frame with a wide decimal column as a bigint; as the decimal that it is if one of its values is beyond that."""
    fits = frame.filter(F.abs(name) > F.lit(2**63 - 1).cast("decimal(38,0)")).isEmpty()
    return frame.withColumn(name, F.col(name).cast("bigint")) if fits else frame


def counters(probes: DataFrame, counted: DataFrame, spec: IntervalSpec, buckets: int | None = None) -> DataFrame:
    """One row in closed form: ``points`` N, ``init`` (open at probe starts), ``updates`` (open-set additions), ``peak_open``.

    init + updates is the number of pairs.
    """
    r, s = prepare(probes, counted, spec)
    splits = split_points([r, s], buckets)
    line = running(collapse(s, r), "k", ["ds", "de"], splits)
    own = r.filter(F.col(START) < F.col(END)).select(START, END)
    at = line.select("k", "ds", "de")
    got = own.join(at.select(F.col("k").alias(START), F.col("ds").alias("s0"), F.col("de").alias("e0")), START).join(at.select(F.col("k").alias(END), F.col("ds").alias("s1")), END)
    wide = lambda c: F.coalesce(F.sum(c.cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).cast("bigint")
    sums = got.agg((2 * F.count("*")).alias("r_points"), wide(F.col("s0") - F.col("e0")).alias("init"), wide(F.col("s1") - F.col("s0")).alias("updates"))
    peak = line.agg(F.coalesce(F.max(F.col("ds") - F.col("de")), F.lit(0)).alias("peak_open"), F.coalesce(2 * F.max("ds"), F.lit(0)).alias("s_points"))
    return sums.crossJoin(peak).select((F.col("r_points") + F.col("s_points")).alias("points"), "init", "updates", "peak_open")


def seconds(frame_of: Callable[[], DataFrame], runs: int = 3, warm: bool = True) -> float:
    """Median wall clock of a plan run into nothing, after one run to warm up unless it is told not to."""
    took = []
    for i in range(runs + warm):
        began = time.perf_counter()
        frame_of().write.format("noop").mode("overwrite").save()
        if i or not warm:
            took.append(time.perf_counter() - began)
    return statistics.median(took)


def work(run: Callable[[], object], spark: SparkSession) -> dict[str, int]:
    """Stages and tasks that a call ran, and the bytes they shuffled and spilled, by the session's own status store."""
    jvm = spark.sparkContext._jvm
    store = spark.sparkContext._jsc.sc().statusStore()

    def stages() -> dict[tuple[int, int], object]:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        got = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), None)
        return {(x.stageId(), x.attemptId()): x for x in (got.apply(i) for i in range(got.size()))}

    before = stages()
    run()
    new = [x for key, x in stages().items() if key not in before and x.numCompleteTasks()]
    sums = {"shuffle_written": "shuffleWriteBytes", "shuffle_read": "shuffleReadBytes", "spilled": "diskBytesSpilled", "tasks": "numCompleteTasks"}
    return {"stages": len(new)} | {name: sum(getattr(x, f)() for x in new) for name, f in sums.items()}


def phase_times(probes: DataFrame, counted: DataFrame, spec: IntervalSpec, strategy: str, buckets: int | None = None, runs: int = 1, **options) -> dict[str, float]:
    """Seconds of the whole, of making and ordering the points that this plan orders (sorting), and of the rest (joining, at least 0)."""
    r, s = prepare(probes, counted, spec)
    splits = split_points([r, s], buckets)

    def sort() -> DataFrame:
        if strategy == "flow" and options.get("physical") == "sweep":
            return order_points(flow.scanned_points(r, s)[1], splits)
        if strategy == "flow":
            return order_points(collapse(s, r), splits)
        own = r if not options.get("distinct", True) else r.select(START, END).distinct()
        return order_points(explode_points(s, "S").unionByName(explode_points(own, "R")), splits)

    whole = seconds(lambda: count_overlaps(probes, counted, spec, strategy=strategy, buckets=buckets, **options), runs)
    sorting = seconds(sort, runs)
    return {"total": whole, "sorting": sorting, "joining": max(0.0, whole - sorting)}


def ordered_times(probes: DataFrame, counted: DataFrame, spec: IntervalSpec, name: str) -> dict[str, float]:
    """Seconds of one run in two parts that follow each other: both sides put in order and stored, then counted from there."""
    began = time.perf_counter()
    whole = presorted.write_ordered(counted, spec, f"{name}_s")
    own = presorted.write_ordered(probes, spec, f"{name}_r", whole.splits, probes=True)
    ready = time.perf_counter()
    presorted.count(probes, spec, own, whole).write.format("noop").mode("overwrite").save()
    ended = time.perf_counter()
    return {"total": ended - began, "sorting": ready - began, "joining": ended - ready}


def sweep_counters(probes: DataFrame, counted: DataFrame, spec: IntervalSpec, buckets: int | None = 1, lazy: bool = False, buffer_cap: int | None = None) -> DataFrame:
    """What the open-set sweeps did, counted while they ran."""
    r, s = prepare(probes, counted, spec)
    return openset.counters(r, s, split_points([r, s], buckets), lazy, buffer_cap)


__all__ = ["counters", "ordered_times", "phase_times", "profile", "seconds", "sweep_counters", "work"]
