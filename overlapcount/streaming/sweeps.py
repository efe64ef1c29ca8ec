"""Overlap counting over streams of intervals.

Global route: each micro-batch takes the points that the watermark has passed, runs the two-level prefix over
them and adds what earlier batches carried: two numbers, and one stored number an open probe. Points that the watermark hasn't
passed wait. A batch's state is written under its id, so a batch that runs again gives the same rows.

Keyed route: one state a key with the same two numbers, drained by event-time timers.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.intervals import EPOCH
from ..plans.prefix import running
from ..sources.folders import fresh_folder, remove
from ..sources.packages import ship

POINTS = "k bigint, side string, is_start boolean, id bigint"
INTERVALS = "side string, id bigint, k0 bigint, k1 bigint"


def event_stream(spark: SparkSession, folder: str, glob: str = "events.parquet", files_per_batch: int = 1) -> DataFrame:
    """The events as a file stream with ``t``, a timestamp that watermarks take (the tables' own type doesn't)."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    rows = spark.readStream.schema(schema).option("pathGlobFilter", glob).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return rows.withColumn("t", F.timestamp_micros(F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, ts)")))


class GlobalSweep:
    """The state of one un-keyed stream in a folder: waiting points, open probes, and the two carried numbers."""

    def __init__(self, spark: SparkSession, folder: str, delay: int, buckets: int | None = None):
        self.spark, self.folder, self.delay, self.buckets = spark, folder, delay, buckets

    def path(self, batch: int, name: str) -> str:
        return f"{self.folder}/state/{batch}/{name}"

    def load(self, batch: int) -> tuple[DataFrame, DataFrame, tuple]:
        if batch < 0:
            return self.spark.createDataFrame([], POINTS), self.spark.createDataFrame([], "id bigint, part bigint"), (-(2**62), 0, 0)
        read = self.spark.read.schema
        carry = read("watermark bigint, opened bigint, closed bigint").parquet(self.path(batch, "carry")).first()
        return read(POINTS).parquet(self.path(batch, "waiting")), read("id bigint, part bigint").parquet(self.path(batch, "probes")), tuple(carry)

    def take(self, intervals: DataFrame, batch: int, final: bool = False) -> None:
        """One micro-batch of (side, id, k0, k1), keys packed; ids of probes are distinct. Late intervals, with
        a start before the last watermark, go to ``late`` as a whole."""
        waiting, probes, (mark, opened, closed) = self.load(batch - 1)
        intervals = intervals.persist()
        # the carried numbers and the mark below are constants of this batch's plan
        late = intervals.filter(F.col("k0") < mark)
        late.write.mode("overwrite").parquet(f"{self.folder}/late/batch={batch}")
        fresh = intervals.filter(F.col("k0") >= mark)
        points = F.array(F.struct(F.col("k0").alias("k"), F.lit(True).alias("is_start")), F.struct(F.col("k1").alias("k"), F.lit(False).alias("is_start")))
        new = fresh.select("side", "id", F.explode(points).alias("p")).select("p.k", "side", "p.is_start", "id")
        seen = intervals.agg(F.max("k0")).first()[0]
        ahead = 2**62 if final else max(mark, mark if seen is None else seen - 4 * self.delay)
        all_ = waiting.unionByName(new)
        all_.filter(F.col("k") >= ahead).write.mode("overwrite").parquet(self.path(batch, "waiting"))
        ready = all_.filter(F.col("k") < ahead)
        buckets = self.buckets or int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        cuts = ready.approxQuantile("k", [i / buckets for i in range(1, buckets)], 0.1 / buckets) if buckets > 1 else []
        is_s = F.col("side") == "S"
        marked = ready.withColumns({"ds": (is_s & F.col("is_start")).cast("bigint"), "de": (is_s & ~F.col("is_start")).cast("bigint")})
        line = running(marked, "k", ["ds", "de"], sorted({int(c) for c in cuts}))
        mine = line.filter("side = 'R'").select("id", (~F.col("is_start")).alias("ended"), F.when(F.col("is_start"), -(F.col("de") + closed)).otherwise(F.col("ds") + opened).alias("part"))
        sums = mine.unionByName(probes.select("id", F.lit(False).alias("ended"), "part")).groupBy("id").agg(F.max("ended").alias("ended"), F.sum("part").alias("part"))
        sums.filter("ended").select("id", F.col("part").alias("n_overlaps")).write.mode("overwrite").parquet(f"{self.folder}/out/batch={batch}")
        sums.filter("NOT ended").select("id", "part").write.mode("overwrite").parquet(self.path(batch, "probes"))
        more = ready.filter(is_s).agg(F.coalesce(F.sum(F.col("is_start").cast("bigint")), F.lit(0)), F.coalesce(F.sum((~F.col("is_start")).cast("bigint")), F.lit(0))).first()
        carry = self.spark.createDataFrame([(ahead, opened + more[0], closed + more[1])], "watermark bigint, opened bigint, closed bigint")
        carry.coalesce(1).write.mode("overwrite").parquet(self.path(batch, "carry"))
        intervals.unpersist()
        if batch > 1:  # the batch before may be needed again, older ones are not
            remove(self.spark, f"{self.folder}/state/{batch - 2}")

    def result(self) -> DataFrame:
        return self.spark.read.schema("id bigint, n_overlaps bigint, batch int").parquet(f"{self.folder}/out").select("id", "n_overlaps")

    def late(self) -> DataFrame:
        return self.spark.read.schema("side string, id bigint, k0 bigint, k1 bigint, batch int").parquet(f"{self.folder}/late").drop("batch")


def count_overlaps_stream(intervals: DataFrame, delay: int, folder: str | None = None, buckets: int | None = None) -> DataFrame:
    """Counts of all probes of a finite stream of (side, id, k0, k1), run until what is there now is read.

    ``delay`` is how late a start may come, in ordinals. Checkpoint and state live in ``folder`` (in the shared folder if not given).
    """
    spark = intervals.sparkSession
    folder = folder or fresh_folder(spark, "stream")
    state = GlobalSweep(spark, folder, delay, buckets)
    last = [-1]

    def take(frame: DataFrame, batch: int) -> None:
        state.take(frame, batch)
        last[0] = batch

    run = intervals.writeStream.foreachBatch(take).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    if last[0] < 0:  # a restart without new files: go on after the last batch
        last[0] = max((p["batchId"] for p in run.recentProgress), default=-1)
    state.take(spark.createDataFrame([], "side string, id bigint, k0 bigint, k1 bigint"), last[0] + 1, final=True)
    return state.result()


def keyed_sweep(intervals: DataFrame, key: str) -> DataFrame:
    """(key, id, n_overlaps) of streamed intervals (key, t, k0, k1, side, id), one state a key.

    ``t``, the start, carries the watermark; k0 and k1 are packed keys of microseconds. An interval that starts before the
    watermark is late and stays out as a whole, its end too, so the two running numbers of a key never disagree. Points wait until the
    watermark passes them, then go through the numbers in order.
    """
    ship(intervals.sparkSession)
    kind = dict(intervals.dtypes)[key]
    state = "k array<bigint>, start array<boolean>, side array<string>, id array<bigint>, open bigint, opened bigint, held array<bigint>, stored array<bigint>, mark bigint"
    micros = 4000  # packed keys a millisecond

    def step(own: tuple, frames: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        old = held.get if held.exists else ([], [], [], [], 0, 0, [], [], -(2**62))
        rows = list(zip(*old[:4], strict=True))
        open_, opened, stored, mark = old[4], old[5], dict(zip(old[6], old[7], strict=True)), old[8]
        for f in frames:
            for k0, k1, side, id_ in zip(f["k0"].tolist(), f["k1"].tolist(), f["side"].tolist(), f["id"].tolist(), strict=True):
                if k0 // micros >= mark:
                    rows += [(k0, True, side, id_), (k1, False, side, id_)]
        mark = max(mark, held.getCurrentWatermarkMs())
        rows.sort(key=lambda r: r[0])
        out, rest = [], []
        for r in rows:
            k, start, side, id_ = r
            if k // micros >= mark:
                rest.append(r)
            elif side == "S":
                open_, opened = open_ + (1 if start else -1), opened + int(start)
            elif start:
                stored[id_] = open_ - opened
            elif id_ in stored:
                out.append((own[0], id_, stored.pop(id_) + opened))
        held.update((*([r[i] for r in rest] for i in range(4)), open_, opened, list(stored), list(stored.values()), mark))
        if rest:
            held.setTimeoutTimestamp(max(rest[0][0] // micros, mark) + 1)
        yield pd.DataFrame(out, columns=[key, "id", "n_overlaps"])

    return intervals.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, id bigint, n_overlaps bigint", state, "append", GroupStateTimeout.EventTimeTimeout)


def sessions(events: DataFrame, key: str, gap: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """(key, s, e, n): bursts of a key's events that are never ``gap`` apart, from the first event to ``gap`` after the last, in microseconds."""
    found = events.withWatermark("t", delay).groupBy(F.session_window("t", gap).alias("w"), key).agg(F.count("*").alias("n"))
    return found.select(key, F.unix_micros("w.start").alias("s"), F.unix_micros("w.end").alias("e"), "n")


def sliding_starts(events: DataFrame, width: str = "2 hours", slide: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """(window_start, n): events in each of the overlapping windows."""
    windows = events.withWatermark("t", delay).groupBy(F.window("t", width, slide).alias("w")).agg(F.count("*").alias("n"))
    return windows.select(F.unix_micros("w.start").alias("window_start"), "n")


def deduplicated(events: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """The first event of each key; the state forgets a key once the watermark has passed it by ``delay``."""
    return events.withWatermark("t", delay).dropDuplicatesWithinWatermark(keys)


def running_top_k(counts: DataFrame, k: int, n: str, tie: list[str], folder: str | None = None) -> DataFrame:
    """The k largest counts of a finite stream. A batch's own k largest meet the k held so far; nothing else is kept.

    What is held is written under the batch's id, so a batch that runs again gives the same rows.
    """
    spark = counts.sparkSession
    folder, last = folder or fresh_folder(spark, "top"), [-1]
    held = lambda batch: spark.read.schema(counts.schema).parquet(f"{folder}/top/{batch}")

    def put(frame: DataFrame, batch: int) -> None:
        best = frame.orderBy(F.desc(n), *tie).limit(k)
        best = best if batch == 0 else best.unionByName(held(batch - 1)).orderBy(F.desc(n), *tie).limit(k)
        best.write.mode("overwrite").parquet(f"{folder}/top/{batch}")
        if batch > 1:
            remove(spark, f"{folder}/top/{batch - 2}")
        last[0] = batch

    run = counts.writeStream.foreachBatch(put).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    if last[0] < 0:  # a restart without new files
        last[0] = max((p["batchId"] for p in run.recentProgress), default=0)
    return held(last[0]).orderBy(F.desc(n), *tie).limit(k)


def naive_matches(probes: DataFrame, counted: DataFrame, minutes: int, delay: str = "1 hour") -> DataFrame:
    """(event_id, other_id) of a stream-stream join of two event streams within some minutes: the baseline that makes the pairs."""
    # a stream-stream join needs an equality: tiles of the window's width, the counted side in each tile that it reaches
    tile = lambda c, shift: F.floor((F.unix_micros(c) + shift * minutes * 60_000_000) / (2 * minutes * 60_000_000))
    r = probes.select("event_id", F.col("t").alias("rt"), tile("t", 0).alias("tile")).withWatermark("rt", delay)
    reach = F.explode(F.array_distinct(F.array(tile("t", -1), tile("t", 1)))).alias("tile")
    s = counted.select(F.col("event_id").alias("other_id"), F.col("t").alias("st"), reach).withWatermark("st", delay)
    near = F.expr(f"st BETWEEN rt - INTERVAL {minutes} MINUTES AND rt + INTERVAL {minutes} MINUTES")
    return r.join(s, (r["tile"] == s["tile"]) & near).select("event_id", "other_id")


def tumbling_starts(events: DataFrame, width: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """(hour, event_type, n): events started in each window, as a histogram of the counted side."""
    windows = events.withWatermark("t", delay).groupBy(F.window("t", width).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return windows.select(F.unix_micros("w.start").alias("window_start"), "event_type", "n")


def drained(stream: DataFrame, keys: list[str] | None = None, mode: str = "append", name: str = "sink") -> DataFrame:
    """What a finite stream gives, through Parquet; in update mode the last row of each key, in complete mode the last batch."""
    spark = stream.sparkSession
    folder = fresh_folder(spark, name)

    def put(frame: DataFrame, batch: int) -> None:
        frame.write.mode("overwrite").parquet(f"{folder}/out/batch={batch}")

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(T.StructType([*stream.schema, T.StructField("batch", T.IntegerType())])).parquet(f"{folder}/out")
    if mode == "complete":
        return rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch").drop("batch")
    if keys is None:
        return rows.drop("batch")
    rest = [c for c in stream.columns if c not in keys]
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("_last"))
    return last.select(*keys, *[F.col(f"_last.{c}").alias(c) for c in rest])
