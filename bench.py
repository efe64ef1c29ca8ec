"""Headline timings: one JSON line. BENCH_SF_DIR is the folder of tables, BENCH_CPUS the number of local threads."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from overlapcount import IntervalSpec, metrics, workloads  # noqa: E402
from overlapcount.operators import GuardError  # noqa: E402
from overlapcount.sources import interval_view  # noqa: E402

VIEWS = ("trips", "readings", "loans", "versions")
HEADLINE = [
    *(f"ratio_{v}_{p}" for v in VIEWS for p in (100,)),
    "method_flow_lookup", "method_flow_sweep", "method_flow_search", "topk_stints_k10", "window_matches", "monthly_open_value"
]


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("overlapcount-bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", tempfile.mkdtemp()).config("spark.sql.warehouse.dir", tempfile.mkdtemp())
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    known, took = workloads.queries(), {}
    for name in HEADLINE:
        for warm in (True, False):
            if warm and name != HEADLINE[0]:
                continue
            began = time.perf_counter()
            known[name](spark, d).write.format("noop").mode("overwrite").save()
            took[name] = round(time.perf_counter() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
    # the reported shape: totals by method on the same points, and one run over ordered tables split into ordering and counting
    shape = {}
    for v in VIEWS:
        rows = interval_view(spark, d, v).select("s", "e")
        spec = IntervalSpec("s", "e")
        run = lambda warm=True, rows=rows, spec=spec, **how: metrics.seconds(lambda: workloads.count_overlaps(rows, rows, spec, **how), 1, warm)
        own = {"flow": run(), "openset": run(False, strategy="openset", distinct=False), "openset_lazy": run(strategy="openset", lazy=True, distinct=False)}
        try:
            own["naive"] = run(strategy="pairs", join="forward", distinct=False, max_pairs=workloads.PAIR_GUARD)
            if v == "readings":
                own["naive_spilled"] = run(strategy="pairs", join="forward", distinct=False, max_pairs=workloads.PAIR_GUARD, spill=tempfile.mkdtemp() + "/pairs")
        except GuardError as refused:
            own["naive"] = str(refused)
        # stages, tasks and bytes that two of the plans move
        for name, how in {"flow": {}, "openset_lazy": {"strategy": "openset", "lazy": True, "distinct": False}}.items():
            moved = metrics.work(lambda how=how, rows=rows, spec=spec: workloads.count_overlaps(rows, rows, spec, **how).write.format("noop").mode("overwrite").save(), spark)
            own |= {f"{name}_{k}": x for k, x in moved.items()}
        own |= {f"ordered_{k}": x for k, x in metrics.ordered_times(rows, rows, spec, f"bench_{v}").items()}
        shape[v] = {k: round(x, 3) if isinstance(x, float) else x for k, x in own.items()}
        print(v, shape[v], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": d.rpartition("sf")[2], "shape": shape}))


if __name__ == "__main__":
    main()
