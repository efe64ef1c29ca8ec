"""Readers of the tables, the interval collections derived from them, and writers of ordered inputs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.intervals import IntervalSpec, normalise
from ..operators.flow import index_of
from ..plans.endpoints import order_points, explode_points, split_points
from ..plans.prefix import running

DAY = 86_400_000_000
LINE_KEY = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "ship_day"]


def load(spark: SparkSession, sf_dir: str, name: str, form: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table of the folder: parquet by default, csv or json with a given schema."""
    reader = spark.read.options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.format(form).load(f"{sf_dir}/{name}.{form}")


def trips(spark: SparkSession, d: str) -> DataFrame:
    """Minute grain, short, many ties."""
    at = F.date_trunc("minute", F.col("ts")).cast("timestamp_ntz")
    rows = load(spark, d, "events").select("event_id", "user_id", "event_type", at.alias("s"), (21 + F.floor(2.5 * F.col("value"))).alias("m"))
    return rows.select("event_id", "user_id", "event_type", "s", F.expr("timestampadd(MINUTE, m, s)").alias("e"))


def readings(spark: SparkSession, d: str) -> DataFrame:
    """Very short intervals, few overlaps, a rare huge one."""
    micros = F.when(F.col("event_id") % 1000 == 0, 6 * DAY).otherwise(F.round(3 * F.col("value") * 1_000_000).cast("bigint"))
    rows = load(spark, d, "events").select("event_id", F.col("ts").alias("s"), micros.alias("m"))
    return rows.select("event_id", "s", F.expr("timestampadd(MICROSECOND, m, s)").alias("e"))


def loans(spark: SparkSession, d: str) -> DataFrame:
    """Day grain, long, few distinct points."""
    day = F.unix_date(F.col("l_shipdate").cast("date")).cast("bigint")
    keys = [F.col(c) for c in LINE_KEY[:4]]
    mixed = ((F.col("l_orderkey") * 31 + F.col("l_partkey")) * 31 + F.col("l_suppkey")) * 31 + F.col("l_linenumber")
    return load(spark, d, "lineitem").select(*keys, day.alias("ship_day"), mixed.alias("mixed"), day.alias("s"), (day + 7 * F.col("l_quantity").cast("bigint")).alias("e"), "l_quantity")


def versions(spark: SparkSession, d: str) -> DataFrame:
    """An order lives until its customer's next one, the last until the end of the table."""
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    last = orders.agg(F.max("o_orderdate").alias("_last"))
    after = F.lead("o_orderdate").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    rows = orders.withColumn("_next", after).crossJoin(F.broadcast(last))  # one row
    return rows.select("o_orderkey", "o_custkey", F.col("o_orderdate").alias("s"), F.coalesce("_next", "_last").alias("e"))


def bands(spark: SparkSession, d: str) -> DataFrame:
    """Uncertain values: discounted price to price with tax, in cents."""
    money = lambda c, p: F.col(c).cast(f"decimal({p},2)")
    price = money("l_extendedprice", 12)
    cents = lambda v: F.round(v * 100, 0).cast("bigint")
    rows = load(spark, d, "lineitem")
    day = F.unix_date(F.col("l_shipdate").cast("date")).cast("bigint")
    return rows.select(*LINE_KEY[:4], day.alias("ship_day"), "l_returnflag", cents(price * (1 - money("l_discount", 4))).alias("s"), cents(price * (1 + money("l_tax", 4))).alias("e"))


def tenures(spark: SparkSession, d: str) -> DataFrame:
    """First to last order of each customer."""
    spans = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.min("o_orderdate").alias("s"), F.max("o_orderdate").alias("e"))
    return load(spark, d, "customer").select("c_custkey", "c_mktsegment", "c_nationkey").join(spans, "c_custkey")


def stints(spark: SparkSession, d: str) -> DataFrame:
    """First to third order of each customer who has three."""
    place = F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    orders = load(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderdate", place.alias("i")).filter("i <= 3")
    spans = orders.groupBy("c_custkey").agg(F.min("o_orderdate").alias("s"), F.max("o_orderdate").alias("e"))
    return load(spark, d, "customer").select("c_custkey", "c_mktsegment", "c_nationkey").join(spans, "c_custkey")


def spans(spark: SparkSession, d: str) -> DataFrame:
    """Documents end to end by characters."""
    docs = load(spark, d, "documents").select("doc_id", F.coalesce("n_chars", F.lit(0)).cast("bigint").alias("n"))
    got = docs.select("doc_id").filter(F.col("doc_id").isNotNull())
    cuts = got.approxQuantile("doc_id", [0.25, 0.5, 0.75], 0.05)
    sums = running(docs.withColumn("e", F.col("n")), "doc_id", ["e"], sorted({int(c) for c in cuts}))
    return sums.select("doc_id", (F.col("e") - F.col("n")).alias("s"), "e")


def leads(spark: SparkSession, d: str) -> DataFrame:
    """Order date to ship date; about half are inverted."""
    day = F.unix_date(F.col("l_shipdate").cast("date")).cast("bigint")
    items = load(spark, d, "lineitem").select(*LINE_KEY[:4], day.alias("ship_day"))
    orders = load(spark, d, "orders").select("o_orderkey", F.unix_date(F.col("o_orderdate").cast("date")).cast("bigint").alias("s"))
    return items.join(orders, items.l_orderkey == orders.o_orderkey).select(*LINE_KEY, "s", F.col("ship_day").alias("e"))


def turn_ranges(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "conversations").groupBy("conv_id").agg(F.min("turn").alias("s"), F.max("turn").alias("e"))


def price_tolerance(spark: SparkSession, d: str) -> DataFrame:
    price, size = F.col("p_retailprice").cast("decimal(12,2)"), F.col("p_size").cast("decimal(12,2)")
    return load(spark, d, "part").select("p_partkey", (price - size).cast("decimal(14,2)").alias("s"), (price + size).cast("decimal(14,2)").alias("e"))


def curve_code(x: Column, y: Column) -> Column:
    """The place of a cell on the curve."""
    code = F.lit(0).cast("bigint")
    for b in range(8):
        for shift, c in ((0, x), (1, y)):
            code = code + F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1)), 2 * b + shift)
    return code


def curve_points(spark: SparkSession, d: str) -> DataFrame:
    """Vectors on a space-filling curve: bits of two dimensions in turn."""
    cell = lambda i: F.greatest(F.lit(0), F.least(F.lit(255), F.floor((F.col("embedding")[i].cast("double") + 4) * 32))).cast("bigint")
    rows = load(spark, d, "embeddings").select("vec_id", cell(0).alias("x"), cell(1).alias("y"))
    code = curve_code(F.col("x"), F.col("y"))
    return rows.select("vec_id", code.alias("s"), code.alias("e"))


def curve_cells(spark: SparkSession, d: str) -> DataFrame:
    """Coarse cells that hold vectors: each is an interval of the curve, 64 codes long."""
    cells = curve_points(spark, d).select(F.floor(F.col("s") / 64).alias("cell")).distinct()
    return cells.select("cell", (F.col("cell") * 64).alias("s"), (F.col("cell") * 64 + 63).alias("e"))


#: Cells a side of the box around a vector.
BOX = 4


def curve_extents(spark: SparkSession, d: str) -> DataFrame:
    """A box of cells from each vector's own on: the intervals of the curve that make it up, ``BOX`` squared at most."""
    axis = lambda i: F.greatest(F.lit(0), F.least(F.lit(255), F.floor((F.col("embedding")[i].cast("double") + 4) * 32))).cast("bigint")
    side = lambda c: F.sequence(F.col(c), F.least(F.lit(255), F.col(c) + BOX - 1))
    cells = F.flatten(F.transform(side("x"), lambda x: F.transform(side("y"), lambda y: curve_code(x, y))))
    # a piece starts or ends where the next code is not in the box
    codes = load(spark, d, "embeddings").select("vec_id", axis(0).alias("x"), axis(1).alias("y")).select("vec_id", F.array_sort(cells).alias("c"))
    edge = lambda step: F.filter("c", lambda k: ~F.array_contains("c", k + step))
    return codes.select("vec_id", F.explode(F.arrays_zip(edge(-1).alias("s"), edge(1).alias("e"))).alias("p")).select("vec_id", "p.s", "p.e")


def length_bands(spark: SparkSession, d: str) -> DataFrame:
    """Zero to the length of each benchmark text."""
    return load(spark, d, "benchmark").select("item_id", F.lit(0).cast("bigint").alias("s"), F.length("text").cast("bigint").alias("e"))


VIEWS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], list[str]]] = {
    "trips": (trips, ["event_id"]), "readings": (readings, ["event_id"]), "loans": (loans, LINE_KEY), "versions": (versions, ["o_orderkey"]),
    "bands": (bands, LINE_KEY), "tenures": (tenures, ["c_custkey"]), "stints": (stints, ["c_custkey"]), "spans": (spans, ["doc_id"]),
    "leads": (leads, LINE_KEY), "turn_ranges": (turn_ranges, ["conv_id"]), "price_tolerance": (price_tolerance, ["p_partkey"]),
    "curve_points": (curve_points, ["vec_id"]), "curve_cells": (curve_cells, ["cell"]), "curve_extents": (curve_extents, ["vec_id"]), "length_bands": (length_bands, ["item_id"]),
}


def interval_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """An interval collection with its id columns, ``s`` and ``e``."""
    return VIEWS[name][0](spark, sf_dir)


def sampled(frame: DataFrame, ratio: float, key: str) -> DataFrame:
    """A uniform share of the rows, by a multiplicative hash of a long key."""
    return frame.filter(((F.col(key) % 2**31) * 2654435761) % 2**32 < int(ratio * 2**32))


def write_presorted(frame: DataFrame, spec: IntervalSpec, path: str, buckets: int | None = None) -> list:
    """The point list of a collection as Parquet in range buckets, each sorted; returns the bounds of the buckets."""
    counted = normalise(frame, spec, probe=False)
    splits = split_points([counted], buckets)
    order_points(explode_points(counted, "S"), splits).write.mode("overwrite").partitionBy("bucket").parquet(path)
    return splits


def write_index(frame: DataFrame, spec: IntervalSpec, path: str, buckets: int | None = None) -> list:
    """The collection's timeline as Parquet, in order, for ``flow.asof``; returns the bounds of its buckets."""
    counted = normalise(frame, spec, probe=False)
    splits = split_points([counted], buckets)
    index_of(counted, splits).repartitionByRange(len(splits) + 1, "k").sortWithinPartitions("k").write.mode("overwrite").parquet(path)
    return splits
