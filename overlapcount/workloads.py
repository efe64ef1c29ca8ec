"""The experiment workloads and operator queries over the tables of one folder."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import metrics
from .api import count_overlaps, join_overlaps, pair_total, prepare
from .functions.intervals import EPOCH, IntervalSpec, clip, contains, meets
from .functions.udfs import peak_open
from .operators import extents, flow, presorted, rank, temporal
from .operators.pairs import PAIR_BYTES
from .plans.prefix import running
from .sources.folders import fresh_folder
from .sources.tables import VIEWS, interval_view, load, sampled, write_index
from .sql import flow_query, register
from .streaming import sweeps

Query = Callable[[SparkSession, str], DataFrame]
N = "n_overlaps"
#: Pairs beyond which bench.py leaves the pair-making methods out; no query refuses its pairs.
PAIR_GUARD = 100_000_000
#: Pairs beyond which the pair-making methods are refused in the guard workload.
REFUSED = 10_000_000
REGISTRY: dict[str, Query] = {}


def query(f: Query) -> Query:
    REGISTRY[f.__name__] = f
    return f


def spec(name: str, bounds: str = "[]") -> IntervalSpec:
    ids = VIEWS[name][1]
    return IntervalSpec("s", "e", ids[0] if len(ids) == 1 else None, bounds)


def counted(spark: SparkSession, d: str, name: str, ratio: float = 1.0, bounds: str = "[]", **options) -> DataFrame:
    """Ids and counts of a collection (or a sample of it) against all of itself."""
    whole = interval_view(spark, d, name)
    ids = VIEWS[name][1]
    part = whole if ratio == 1.0 else sampled(whole, ratio, "mixed" if name == "loans" else ids[0])
    return count_overlaps(part.select(*ids, "s", "e"), whole.select("s", "e"), spec(name, bounds), IntervalSpec("s", "e", None, bounds), **options).select(*ids, N)


#: Ratio workload: method by which each collection is counted is the engine's choice.
RATIOS = {25: 0.25, 50: 0.5, 75: 0.75, 100: 1.0}
for _name in ("trips", "readings", "loans", "versions"):
    for _percent, _ratio in RATIOS.items():
        REGISTRY[f"ratio_{_name}_{_percent}"] = lambda spark, d, n=_name, r=_ratio: counted(spark, d, n, r)
        #: The same by the methods whose cost grows with the pairs, each probe on its own.
        REGISTRY[f"ratio_{_name}_{_percent}_openset"] = lambda spark, d, n=_name, r=_ratio: counted(spark, d, n, r, strategy="openset", lazy=True, distinct=False)
        if _name in ("trips", "readings"):
            REGISTRY[f"ratio_{_name}_{_percent}_naive"] = lambda spark, d, n=_name, r=_ratio: counted(spark, d, n, r, strategy="pairs", join="forward", distinct=False)


def _refusal(view: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        """Whether the guard refuses to make the pairs of a collection with itself, and how many they would be."""
        rows = interval_view(spark, d, view).select("s", "e")
        pairs_ = F.col("pairs").cast("bigint")
        return pair_total(rows, rows, spec(view)).select(F.lit(view).alias("view"), pairs_.alias("pairs"), (pairs_ * PAIR_BYTES).alias("bytes"), (pairs_ > REFUSED).alias("refused"))

    return run


for _name in ("trips", "readings", "loans", "versions"):
    REGISTRY[f"guard_{_name}"] = _refusal(_name)
#: Every method and variant on the same collection.
METHODS: dict[str, tuple[str, dict]] = {
    **{f"flow_{p}": ("trips", {"strategy": "flow", "physical": p}) for p in ("single", "lookup", "sweep", "broadcast", "search")},
    "flow_lazy": ("trips", {"strategy": "flow", "lazy": True}),
    "auto": ("trips", {"strategy": "auto"}),
    "openset": ("trips", {"strategy": "openset"}),
    "openset_lazy": ("trips", {"strategy": "openset", "lazy": True}),
    "openset_lazy_capped": ("trips", {"strategy": "openset", "lazy": True, "buffer_cap": 16}),
    "openset_relational": ("trips", {"strategy": "openset", "relational": True}),
    "openset_relational_lazy": ("trips", {"strategy": "openset", "relational": True, "lazy": True}),
    "pairs_theta": ("readings", {"strategy": "pairs", "join": "theta"}),
    "pairs_tiled": ("trips", {"strategy": "pairs"}),
    "pairs_sweep": ("trips", {"strategy": "pairs", "join": "sweep"}),
    "pairs_gapless": ("trips", {"strategy": "pairs", "join": "sweep", "active_set": "gapless"}),
    "pairs_lazy": ("trips", {"strategy": "pairs", "join": "sweep", "active_set": "gapless", "lazy": True}),
    "pairs_forward": ("trips", {"strategy": "pairs", "join": "forward"}),
    "pairs_sortagg": ("readings", {"strategy": "pairs", "agg": "sort"}),
}
for _name, (_view, _options) in METHODS.items():
    REGISTRY[f"method_{_name}"] = lambda spark, d, v=_view, o=_options: counted(spark, d, v, **o)


@query
def method_pairs_spill(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "readings", strategy="pairs", spill=fresh_folder(spark, "pairs"))


@query
def method_flow_udtf(spark: SparkSession, d: str) -> DataFrame:
    """The literal sweep as a table function, one partition a user: trips of the same user."""
    register(spark)
    trips = interval_view(spark, d, "trips")
    micros = lambda c: F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, {c})")
    ends = F.explode(F.array(*[F.struct(micros(c).alias("v"), F.lit(code).alias("code")) for c, code in (("s", 1), ("e", 2))]))
    sides = F.explode(F.array(F.lit("R"), F.lit("S"))).alias("side")
    points = trips.select(F.col("user_id").cast("string").alias("key"), F.col("event_id").alias("id"), ends.alias("p"))
    rows = points.select("key", "id", "p", sides)
    # equal keys: counted starts, probe starts, probe ends, counted ends
    turn = F.when(F.col("p.code") == 1, (F.col("side") == "R").cast("int")).otherwise((F.col("side") == "S").cast("int") + 2)
    rows.select("key", "id", "side", "p.v", "p.code", turn.alias("turn")).createOrReplaceTempView("overlapcount_points")
    return spark.sql("SELECT id AS event_id, n_overlaps FROM sweep_counts(TABLE(SELECT * FROM overlapcount_points) PARTITION BY key ORDER BY (v, turn))")


def pair_query(view: str, method: str, **options) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = interval_view(spark, d, view).select("event_id", "s", "e")
        return join_overlaps(rows, rows, spec(view), method=method, **options)

    return run


for _method in ("theta", "tiled", "sweep", "forward"):
    REGISTRY[f"pairs_{_method}_readings"] = pair_query("readings", _method)
REGISTRY["pairs_lazy_gapless_readings"] = pair_query("readings", "sweep", active_set="gapless", lazy=True)


@query
def same_user_overlaps(spark: SparkSession, d: str) -> DataFrame:
    trips = interval_view(spark, d, "trips")
    return count_overlaps(trips, trips.select("user_id", "s", "e"), spec("trips"), by=("user_id",), strategy="flow", physical="sweep").select("event_id", N)


@query
def same_user_openset(spark: SparkSession, d: str) -> DataFrame:
    trips = interval_view(spark, d, "trips")
    return count_overlaps(trips, trips.select("user_id", "s", "e"), spec("trips"), by=("user_id",), strategy="openset", relational=True).select("event_id", N)


def _types(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    trips = interval_view(spark, d, "trips")
    of = lambda kind: trips.filter(F.col("event_type") == kind).select("event_id", "s", "e")
    return of("purchase"), of("error")


@query
def overlap_semi_trips(spark: SparkSession, d: str) -> DataFrame:
    return rank.overlap_semi(*_types(spark, d), spec("trips"), strategy="flow").select("event_id")


@query
def overlap_anti_trips(spark: SparkSession, d: str) -> DataFrame:
    return rank.overlap_anti(*_types(spark, d), spec("trips"), strategy="flow").select("event_id")


@query
def symmetric_counts(spark: SparkSession, d: str) -> DataFrame:
    """Both directions: the sums over either side are the number of pairs."""
    a, b = _types(spark, d)
    total = lambda x, y, side: count_overlaps(x, y, spec("trips"), strategy="flow").agg(F.lit(side).alias("side"), F.sum(N).cast("bigint").alias("pairs"))
    return total(a, b, "purchase").unionByName(total(b, a, "error"))


@query
def asof_open_count(spark: SparkSession, d: str) -> DataFrame:
    """Trips open at each error's instant: the last timeline step at or before it, by a stored index."""
    trips = interval_view(spark, d, "trips")
    errors = load(spark, d, "events").filter("event_type = 'error'").select("event_id", F.col("ts").alias("s"), F.col("ts").alias("e"))
    path = fresh_folder(spark, "index")
    splits = write_index(trips.select("s", "e"), spec("trips"), path)
    index = spark.read.schema("k bigint, ds bigint, de bigint").parquet(path)
    probes, _ = prepare(errors, trips, spec("trips"))
    return flow.asof(probes, index, splits).select("event_id", N)


def _presorted(view: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        """Both sides stored in order first; the count itself shuffles and sorts neither."""
        rows, ids = interval_view(spark, d, view), VIEWS[view][1]
        rows = rows.select(*ids, "s", "e")
        name = f"overlapcount_{view}_{uuid.uuid4().hex}"
        whole = presorted.write_ordered(rows, spec(view), f"{name}_s")
        probes = presorted.write_ordered(rows, spec(view), f"{name}_r", whole.splits, probes=True)
        return presorted.count(rows, spec(view), probes, whole).select(*ids, N)

    return run


for _name in ("trips", "readings", "loans", "versions"):
    REGISTRY[f"presorted_{_name}"] = _presorted(_name)


@query
def index_trips(spark: SparkSession, d: str) -> DataFrame:
    """Counting against a stored timeline of the counted side."""
    trips = interval_view(spark, d, "trips").select("event_id", "s", "e")
    path = fresh_folder(spark, "index")
    splits = write_index(trips, spec("trips"), path)
    probes, _ = prepare(trips, trips, spec("trips"))
    return flow.asof(probes, spark.read.schema("k bigint, ds bigint, de bigint").parquet(path), splits).select("event_id", N)


# --- bounds ---------------------------------------------------------------------------------------------


@query
def spans_closed(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "spans")


@query
def spans_half_open(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "spans", bounds="[)")


@query
def mixed_bounds_versions(spark: SparkSession, d: str) -> DataFrame:
    rows = interval_view(spark, d, "versions")
    return count_overlaps(rows.select("o_orderkey", "s", "e"), rows.select("s", "e"), IntervalSpec("s", "e", None, "(]"), IntervalSpec("s", "e", None, "[)"), strategy="flow").select("o_orderkey", N)


@query
def inverted_leads_dropped(spark: SparkSession, d: str) -> DataFrame:
    rows = interval_view(spark, d, "leads")
    return count_overlaps(rows, rows.select("s", "e"), spec("leads"), strategy="flow", on_invalid="drop").select(*VIEWS["leads"][1], N)


@query
def open_ended_versions(spark: SparkSession, d: str) -> DataFrame:
    """A customer's last order has no end."""
    after = F.lead("o_orderdate").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    rows = load(spark, d, "orders").select("o_orderkey", F.col("o_orderdate").alias("s"), after.alias("e"))
    return count_overlaps(rows, rows.select("s", "e"), spec("versions"), strategy="flow").select("o_orderkey", N)


# --- ranking --------------------------------------------------------------------------------------------


def segments(spark: SparkSession, d: str, view: str, **options) -> DataFrame:
    rows = interval_view(spark, d, view)
    of = lambda s: rows.filter(F.col("c_mktsegment") == s)
    return count_overlaps(of("AUTOMOBILE"), of("BUILDING").select("s", "e"), spec(view), **options)


@query
def topk_stints_k1(spark: SparkSession, d: str) -> DataFrame:
    return rank.top_k(segments(spark, d, "stints"), 1, N, ["c_custkey"]).select("c_custkey", N)


@query
def topk_stints_k10(spark: SparkSession, d: str) -> DataFrame:
    return rank.top_k(segments(spark, d, "stints"), 10, N, ["c_custkey"]).select("c_custkey", N)


@query
def topk_heap_stints_k10(spark: SparkSession, d: str) -> DataFrame:
    return rank.top_k_heap(segments(spark, d, "stints").select("c_custkey", N), 10, N, "c_custkey")


@query
def topk_tenures_ties(spark: SparkSession, d: str) -> DataFrame:
    return rank.top_k(segments(spark, d, "tenures"), 10, N, ties="rank").select("c_custkey", N)


@query
def topk_tenures_dense(spark: SparkSession, d: str) -> DataFrame:
    return rank.top_k(segments(spark, d, "tenures"), 3, N, ties="dense").select("c_custkey", N)


@query
def topk_per_nation(spark: SparkSession, d: str) -> DataFrame:
    rows = interval_view(spark, d, "tenures")
    counts = count_overlaps(rows, rows.select("c_nationkey", "s", "e"), spec("tenures"), by=("c_nationkey",), strategy="flow")
    return rank.top_k_per_group(counts, 3, ["c_nationkey"], ["c_custkey"]).select("c_nationkey", "c_custkey", N, "place")


@query
def tenure_by_nation(spark: SparkSession, d: str) -> DataFrame:
    """Counts within a nation, summed, with its name."""
    rows = interval_view(spark, d, "tenures")
    counts = count_overlaps(rows, rows.select("c_nationkey", "s", "e"), spec("tenures"), by=("c_nationkey",), strategy="flow")
    sums = counts.groupBy("c_nationkey").agg(F.sum(N).alias("pairs"), F.max(N).alias("largest"))
    # a dimension of 25 rows by its definition
    return sums.join(F.broadcast(load(spark, d, "nation").select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", "pairs", "largest")


@query
def select_busy_trips(spark: SparkSession, d: str) -> DataFrame:
    return rank.select(counted(spark, d, "trips"), 50, 100)


@query
def rank_counts(spark: SparkSession, d: str) -> DataFrame:
    """Ranking window functions over counts by event type."""
    trips = interval_view(spark, d, "trips")
    counts = count_overlaps(trips, trips.select("s", "e"), spec("trips"))
    w = Window.partitionBy("event_type").orderBy(F.desc(N), "event_id")
    ties = Window.partitionBy("event_type").orderBy(F.desc(N))
    return counts.select("event_id", F.row_number().over(w).cast("bigint").alias("place"), F.rank().over(ties).cast("bigint").alias("rank"), F.dense_rank().over(ties).cast("bigint").alias("dense"), F.ntile(4).over(w).cast("bigint").alias("quarter"), F.lag(N).over(w).alias("before"), F.lead(N).over(w).alias("after"))


@query
def count_histogram(spark: SparkSession, d: str) -> DataFrame:
    counts = counted(spark, d, "trips").select(F.floor(F.col(N) / 25).alias("bin"))
    return counts.groupBy("bin").agg(F.count("*").alias("n"))


@query
def count_quantiles(spark: SparkSession, d: str) -> DataFrame:
    at = lambda p: F.expr(f"percentile_disc({p}) WITHIN GROUP (ORDER BY {N})").cast("bigint")
    return counted(spark, d, "trips").agg(at(0.25).alias("q1"), at(0.5).alias("median"), at(0.75).alias("q3"), F.min(N).alias("least"), F.max(N).alias("most"))


# --- aggregation over fixed intervals -------------------------------------------------------------------


def months(spark: SparkSession) -> DataFrame:
    """Calendar months of the orders' years, as closed day ranges."""
    starts = F.explode(F.sequence(F.lit("1995-01-01").cast("date"), F.lit("2002-12-01").cast("date"), F.expr("interval 1 month"))).alias("m")
    rows = spark.range(1).select(starts)
    return rows.select(F.unix_date("m").cast("bigint").alias("s"), F.unix_date(F.last_day("m")).cast("bigint").alias("e"))


@query
def monthly_open_loans(spark: SparkSession, d: str) -> DataFrame:
    loans = interval_view(spark, d, "loans").select("s", "e")
    return count_overlaps(months(spark), loans, IntervalSpec("s", "e"), strategy="flow").select(F.col("s").alias("month"), N)


def _value(agg: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        loans = interval_view(spark, d, "loans").select("s", "e", F.col("l_quantity").cast("decimal(18,2)").alias("quantity"))
        return temporal.over_intervals(months(spark), loans, IntervalSpec("s", "e"), IntervalSpec("s", "e"), F.col("quantity"), agg, strategy="flow")

    return run


@query
def monthly_open_value(spark: SparkSession, d: str) -> DataFrame:
    return _value("sum")(spark, d).select(F.col("s").alias("month"), (F.col("value") * 100).cast("bigint").alias("hundredths"))


@query
def monthly_mean_value(spark: SparkSession, d: str) -> DataFrame:
    return _value("avg")(spark, d).select(F.col("s").alias("month"), F.floor(F.col("value") * 1000).cast("bigint").alias("thousandths"))


def _extreme(agg: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        """Of the loans open in each month: not a difference of prefix sums."""
        return _value(agg)(spark, d).select(F.col("s").alias("month"), (F.col("value") * 100).cast("bigint").alias("hundredths"))

    return run


for _agg in ("min", "max"):
    REGISTRY[f"monthly_{_agg}_value"] = _extreme(_agg)


@query
def highest_overlapping_price(spark: SparkSession, d: str) -> DataFrame:
    """Of each order's version: the most expensive order whose version overlaps it."""
    rows = interval_view(spark, d, "versions")
    cents = F.round(F.col("o_totalprice").cast("decimal(18,2)") * 100).cast("bigint")
    priced = rows.join(load(spark, d, "orders").select("o_orderkey", cents.alias("cents")), "o_orderkey").select("s", "e", "cents")
    return temporal.over_intervals(rows, priced, spec("versions"), spec("versions"), F.col("cents"), "max", "cents").select("o_orderkey", "cents")


@query
def timeline_loans(spark: SparkSession, d: str) -> DataFrame:
    line = temporal.timeline(interval_view(spark, d, "loans"), spec("loans"))
    return line.select(F.floor(F.col("k") / 4).alias("day"), (F.col("k") % 4).cast("bigint").alias("code"), "opened", "closed", "open")


@query
def peak_open_by_view(spark: SparkSession, d: str) -> DataFrame:
    peaks = [temporal.peak_open(interval_view(spark, d, v), spec(v)).select(F.lit(v).alias("view"), "peak_open") for v in ("trips", "readings", "loans", "versions")]
    return peaks[0].unionByName(peaks[1]).unionByName(peaks[2]).unionByName(peaks[3])


@query
def peak_open_by_type(spark: SparkSession, d: str) -> DataFrame:
    """The same by a vectorised aggregate, a group at a time."""
    micros = lambda c: F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, {c})")
    trips = interval_view(spark, d, "trips").select("event_type", micros("s").alias("a"), micros("e").alias("b"))
    return trips.groupBy("event_type").agg(peak_open("a", "b").alias("peak_open"))


@query
def total_pairs(spark: SparkSession, d: str) -> DataFrame:
    got = None
    for v in ("trips", "readings", "loans", "versions", "bands", "tenures", "spans"):
        rows = interval_view(spark, d, v).select("s", "e")
        one = pair_total(rows, rows, spec(v)).select(F.lit(v).alias("view"), F.col("pairs").cast("bigint").alias("pairs"))
        got = one if got is None else got.unionByName(one)
    return got


def _by_type_and_day(spark: SparkSession, d: str) -> DataFrame:
    trips = interval_view(spark, d, "trips")
    counts = count_overlaps(trips, trips.select("s", "e"), spec("trips"))
    return counts.select("event_type", F.day("s").cast("bigint").alias("day"), N)


@query
def counts_by_segment(spark: SparkSession, d: str) -> DataFrame:
    rows = interval_view(spark, d, "tenures")
    counts = count_overlaps(rows, rows.select("s", "e"), spec("tenures"))
    return counts.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum(N).alias("pairs"), F.count_distinct(N).alias("different"))


@query
def cube_counts(spark: SparkSession, d: str) -> DataFrame:
    return _by_type_and_day(spark, d).cube("event_type", "day").agg(F.sum(N).alias("pairs"), F.grouping_id().cast("bigint").alias("gid"))


@query
def rollup_counts(spark: SparkSession, d: str) -> DataFrame:
    return _by_type_and_day(spark, d).rollup("event_type", "day").agg(F.sum(N).alias("pairs"), F.max(N).alias("largest"))


@query
def grouping_sets_counts(spark: SparkSession, d: str) -> DataFrame:
    _by_type_and_day(spark, d).createOrReplaceTempView("overlapcount_by_type_and_day")
    return spark.sql("SELECT event_type, day, sum(n_overlaps) AS pairs FROM overlapcount_by_type_and_day GROUP BY GROUPING SETS ((event_type), (day))")


@query
def pivot_event_type(spark: SparkSession, d: str) -> DataFrame:
    kinds = ["click", "error", "purchase", "signup", "view"]
    return _by_type_and_day(spark, d).groupBy("day").pivot("event_type", kinds).agg(F.sum(N))


@query
def distinct_points(spark: SparkSession, d: str) -> DataFrame:
    got = None
    for v in ("trips", "readings", "loans", "versions"):
        one = metrics.profile(interval_view(spark, d, v), spec(v)).select(F.lit(v).alias("view"), "distinct_points")
        got = one if got is None else got.unionByName(one)
    return got


# --- applications ---------------------------------------------------------------------------------------


@query
def window_matches(spark: SparkSession, d: str) -> DataFrame:
    """Views within half an hour of each purchase."""
    events = load(spark, d, "events").select("event_id", "ts", "event_type")
    wide = lambda m: F.expr(f"timestampadd(MINUTE, {m}, ts)")
    r = events.filter("event_type = 'purchase'").select("event_id", wide(-30).alias("s"), wide(30).alias("e"))
    s = events.filter("event_type = 'view'").select(F.col("ts").alias("s"), F.col("ts").alias("e"))
    return count_overlaps(r, s, spec("trips")).select("event_id", N)


@query
def price_bands(spark: SparkSession, d: str) -> DataFrame:
    rows = interval_view(spark, d, "bands")
    r, s = (rows.filter(F.col("l_returnflag") == f) for f in "RN")
    return count_overlaps(r, s.select("s", "e"), spec("bands")).select(*VIEWS["bands"][1], N)


@query
def curve_cells(spark: SparkSession, d: str) -> DataFrame:
    """Vectors in each coarse cell, by their codes on the curve."""
    return count_overlaps(interval_view(spark, d, "curve_cells"), interval_view(spark, d, "curve_points"), spec("curve_cells")).select("cell", N)


@query
def curve_extents(spark: SparkSession, d: str) -> DataFrame:
    """Vectors in each vector's box, which is several intervals of the curve."""
    pieces = interval_view(spark, d, "curve_extents")
    return extents.count_points(pieces, interval_view(spark, d, "curve_points"), IntervalSpec("s", "e", "vec_id")).select("vec_id", N)


@query
def curve_extents_touching(spark: SparkSession, d: str) -> DataFrame:
    """Boxes that each box touches, once each, in however many pieces of the curve they meet."""
    pieces = interval_view(spark, d, "curve_extents")
    return extents.count_objects(pieces, pieces, IntervalSpec("s", "e", "vec_id")).select("vec_id", N)


@query
def price_tolerance(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "price_tolerance")


@query
def turn_ranges(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "turn_ranges")


@query
def length_bands(spark: SparkSession, d: str) -> DataFrame:
    return counted(spark, d, "length_bands", bounds="[)")


@query
def page_lengths(spark: SparkSession, d: str) -> DataFrame:
    """Pages as intervals of markup length, over doubles: keys that are not packed."""
    size = F.length("html").cast("double")
    rows = load(spark, d, "pages").select("page_id", (size * 0.9).alias("s"), (size * 1.1).alias("e"))
    return count_overlaps(rows, rows.select("s", "e"), IntervalSpec("s", "e"), strategy="flow", physical="sweep").select("page_id", N)


@query
def good_document_spans(spark: SparkSession, d: str) -> DataFrame:
    """Documents labelled good that touch each document."""
    rows = interval_view(spark, d, "spans")
    good = load(spark, d, "labels").filter("quality = 1").select("doc_id")
    return count_overlaps(rows, rows.join(good, "doc_id", "left_semi").select("s", "e"), spec("spans")).select("doc_id", N)


@query
def weighted_by_props(spark: SparkSession, d: str) -> DataFrame:
    """Trips weighted by a number in their JSON properties."""
    trips = interval_view(spark, d, "trips").select("event_id", "s", "e")
    k = F.coalesce(F.get_json_object("props", "$.k").cast("bigint"), F.lit(0)).alias("k")
    heavy = trips.join(load(spark, d, "events").select("event_id", k), "event_id").select("s", "e", "k")
    return count_overlaps(trips, heavy, spec("trips"), weight=F.col("k"), strategy="flow", physical="sweep", out="weight").select("event_id", "weight")


# --- measures -------------------------------------------------------------------------------------------

for _name in ("trips", "readings", "versions", "loans"):

    def _counters(spark: SparkSession, d: str, v: str = _name) -> DataFrame:
        rows = interval_view(spark, d, v).select("s", "e")
        return metrics.counters(rows, rows, spec(v))

    def _profile(spark: SparkSession, d: str, v: str = _name) -> DataFrame:
        got = metrics.whole_number(metrics.profile(interval_view(spark, d, v), spec(v)), "total")
        return got.select("cardinality", "domain", "shortest", "longest", "total", "distinct_points")

    def _buffered(spark: SparkSession, d: str, v: str = _name) -> DataFrame:
        """Starts in a row are added at once: how often, how many additions are left, and the most probes and intervals open."""
        rows = interval_view(spark, d, v).select("s", "e")
        return metrics.sweep_counters(rows, rows, spec(v), buckets=None, lazy=True).select("points", "init", "flushes", "peak_r", "peak_s")

    REGISTRY[f"counters_openset_{_name}"] = _counters
    REGISTRY[f"counters_lazy_{_name}"] = _buffered
    REGISTRY[f"profile_{_name}"] = _profile


@query
def counters_swept_trips(spark: SparkSession, d: str) -> DataFrame:
    """The same counters as the sweep itself counts them, tile by tile."""
    rows = interval_view(spark, d, "trips").select("s", "e")
    return metrics.sweep_counters(rows, rows, spec("trips"), buckets=None).select("points", "init", "updates", F.col("peak_s").alias("peak_open"))


# --- operators around the methods -----------------------------------------------------------------------

EPOCH_DAY = lambda c: F.unix_date(F.col(c).cast("date")).cast("bigint")


@query
def derive_trips(spark: SparkSession, d: str) -> DataFrame:
    micros = lambda c: F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, {c})")
    return interval_view(spark, d, "trips").select("event_id", micros("s").alias("s_us"), micros("e").alias("e_us"))


@query
def derive_versions(spark: SparkSession, d: str) -> DataFrame:
    return interval_view(spark, d, "versions").select("o_orderkey", EPOCH_DAY("s").alias("s_day"), EPOCH_DAY("e").alias("e_day"))


@query
def merge_islands(spark: SparkSession, d: str) -> DataFrame:
    """Times in which any reading is open."""
    rows = interval_view(spark, d, "readings").select("s", "e")
    found = temporal.islands(rows, spec("readings"))
    return found.select(F.floor(F.col("k0") / 4).alias("s_us"), F.floor(F.col("k1") / 4).alias("e_us"))


@query
def gaps_between_islands(spark: SparkSession, d: str) -> DataFrame:
    found = temporal.gaps(interval_view(spark, d, "readings").select("s", "e"), spec("readings"))
    return found.select(F.floor(F.col("k0") / 4).alias("s_us"), F.floor(F.col("k1") / 4).alias("e_us"))


@query
def clip_q1(spark: SparkSession, d: str) -> DataFrame:
    """Loans clipped to the first quarter of 1998."""
    loans = interval_view(spark, d, "loans")
    low, high = clip((F.col("s"), F.col("e")), (F.lit(10227), F.lit(10316)))
    return loans.select(*VIEWS["loans"][1], low.cast("bigint").alias("from_day"), high.cast("bigint").alias("to_day")).filter("from_day <= to_day")


@query
def open_at_instant(spark: SparkSession, d: str) -> DataFrame:
    at = F.lit("1998-06-15").cast("timestamp_ntz")
    return interval_view(spark, d, "versions").filter((F.col("s") <= at) & (at <= F.col("e"))).select("o_orderkey", "o_custkey")


@query
def relations_matrix(spark: SparkSession, d: str) -> DataFrame:
    """How often an order's version precedes, meets, holds or overlaps its customer's next one."""
    w = Window.partitionBy("o_custkey").orderBy("s", "o_orderkey")
    rows = interval_view(spark, d, "versions").select("*", F.lead("s").over(w).alias("ns"), F.lead("e").over(w).alias("ne")).filter("ns IS NOT NULL")
    a, b = (F.col("s"), F.col("e")), (F.col("ns"), F.col("ne"))
    kind = F.when(a[1] < b[0], "before").when(contains(a, b), "contains").when(meets(a, b), "meets").otherwise("overlaps")
    return rows.groupBy(kind.alias("relation")).agg(F.count("*").alias("n"))


@query
def set_ops_points(spark: SparkSession, d: str) -> DataFrame:
    """Distinct days that start loans, end loans, do both, do one only."""
    loans = interval_view(spark, d, "loans")
    a, b = loans.select(F.col("s").alias("day")), loans.select(F.col("e").alias("day"))
    size = lambda f, name: f.agg(F.lit(name).alias("what"), F.count("*").alias("n"))
    return size(a.union(b).distinct(), "union").unionByName(size(a.intersect(b), "intersect")).unionByName(size(a.distinct().exceptAll(b.distinct()), "except")).unionByName(size(a.union(b), "all"))


@query
def sample_ratio(spark: SparkSession, d: str) -> DataFrame:
    return sampled(interval_view(spark, d, "trips"), 0.5, "event_id").select("event_id")


@query
def sql_flow_trips(spark: SparkSession, d: str) -> DataFrame:
    interval_view(spark, d, "trips").select("event_id", "s", "e").createOrReplaceTempView("overlapcount_trips")
    return spark.sql(flow_query("overlapcount_trips", "overlapcount_trips", "event_id"))


@query
def running_characters(spark: SparkSession, d: str) -> DataFrame:
    """Running sums over ordered keys without one global window."""
    docs = load(spark, d, "documents").select("doc_id", F.coalesce("n_chars", F.lit(0)).alias("chars"))
    cuts = sorted({int(c) for c in docs.approxQuantile("doc_id", [0.2, 0.4, 0.6, 0.8], 0.02)})
    return running(docs, "doc_id", ["chars"], cuts)


#: A small example by hand, of which the tests know the counts.
WORKED = {"R": [(1, 1, 6), (2, 22, 27), (3, 10, 20)], "S": [(1, 0, 4), (2, 5, 18), (3, 12, 15), (4, 14, 25)]}


@query
def worked_example(spark: SparkSession, d: str) -> DataFrame:
    """The job of the example by hand on two tables: ranges around customers' balances against wider ones around suppliers'."""
    around = lambda name, key, balance, width: load(spark, d, name).select(F.col(key).alias("id"), F.floor(balance).cast("bigint").alias("s"), (F.floor(balance) + width).cast("bigint").alias("e"))
    return count_overlaps(around("customer", "c_custkey", "c_acctbal", 5), around("supplier", "s_suppkey", "s_acctbal", 12), IntervalSpec("s", "e", "id"), strategy="flow").select("id", N)


@query
def planner_choice(spark: SparkSession, d: str) -> DataFrame:
    """What the planner picks where nothing may be broadcast, and that the result is the same."""
    from .plans.planner import choose, measure

    trips = interval_view(spark, d, "trips").select("event_id", "s", "e")
    r, s = prepare(trips, trips, spec("trips"))
    stats = measure(r, s)
    return getattr(flow, choose(stats, limit=0))(r, s, stats.splits).select("event_id", N)


# --- streams ----------------------------------------------------------------------------------------------


@query
def stream_trips(spark: SparkSession, d: str) -> DataFrame:
    """Trips as a stream, counted batch by batch with what earlier batches carry."""
    events = sweeps.event_stream(spark, d)
    start = F.floor(F.unix_micros("t") / 60_000_000) * 60_000_000
    end = start + (21 + F.floor(2.5 * F.col("value"))) * 60_000_000
    rows = events.select(F.explode(F.array(F.lit("R"), F.lit("S"))).alias("side"), F.col("event_id").alias("id"), (start * 4 + 1).cast("bigint").alias("k0"), (end * 4 + 2).cast("bigint").alias("k1"))
    return sweeps.count_overlaps_stream(rows, 3_600_000_000).select(F.col("id").alias("event_id"), N)


@query
def stream_window_matches(spark: SparkSession, d: str) -> DataFrame:
    """Purchases with views within half an hour, by the stream-stream join that makes the pairs."""
    events = lambda kind: sweeps.event_stream(spark, d).filter(F.col("event_type") == kind)
    pairs = sweeps.drained(sweeps.naive_matches(events("purchase"), events("view"), 30), name="matches")
    return pairs.groupBy("event_id").agg(F.count("*").alias(N))


@query
def stream_tumbling_starts(spark: SparkSession, d: str) -> DataFrame:
    return sweeps.drained(sweeps.tumbling_starts(sweeps.event_stream(spark, d)), ["window_start", "event_type"], "update", "windows")


@query
def stream_keyed(spark: SparkSession, d: str) -> DataFrame:
    """Trips of the same user, one state a user; a last far interval lets the watermark pass all others."""
    kind = "event_id bigint, user_id bigint, t timestamp, value double"
    folder = fresh_folder(spark, "sentinel")
    spark.range(1).select(F.lit(-1).cast("bigint").alias("event_id"), F.lit(-1).cast("bigint").alias("user_id"), F.timestamp_seconds(F.lit(4_000_000_000)).alias("t"), F.lit(0.0).alias("value")).write.parquet(folder)
    events = sweeps.event_stream(spark, d).select("event_id", "user_id", "t", "value").unionByName(spark.readStream.schema(kind).parquet(folder))
    start = F.floor(F.unix_micros("t") / 60_000_000) * 60_000_000
    end = start + (21 + F.floor(2.5 * F.col("value"))) * 60_000_000
    keys = [(start * 4 + 1).cast("bigint").alias("k0"), (end * 4 + 2).cast("bigint").alias("k1")]
    timed = events.select("user_id", F.col("event_id").alias("id"), F.timestamp_micros(start.cast("bigint")).alias("t"), *keys, F.explode(F.array(F.lit("R"), F.lit("S"))).alias("side"))
    found = sweeps.drained(sweeps.keyed_sweep(timed.withWatermark("t", "1 hour"), "user_id"), name="keyed")
    return found.filter("user_id >= 0").select(F.col("id").alias("event_id"), N)


@query
def stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Bursts of each user's events, from a stream, and how many bursts of all users each overlaps."""
    found = sweeps.drained(sweeps.sessions(sweeps.event_stream(spark, d), "user_id", "6 hours"), mode="complete", name="sessions")
    return count_overlaps(found, found.select("s", "e"), IntervalSpec("s", "e", None, "[)"), strategy="flow").select("user_id", F.col("s").alias("s_us"), F.col("e").alias("e_us"), "n", N)


@query
def stream_sliding_starts(spark: SparkSession, d: str) -> DataFrame:
    return sweeps.drained(sweeps.sliding_starts(sweeps.event_stream(spark, d)), ["window_start"], "update", "sliding")


@query
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Events that arrive twice, once each."""
    twice = sweeps.event_stream(spark, d).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    once = sweeps.drained(sweeps.deduplicated(twice, ["event_id"]).select("event_id", "event_type"), name="dedup")
    return once.groupBy("event_type").agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


@query
def stream_top_windows(spark: SparkSession, d: str) -> DataFrame:
    """The ten purchases with most views within half an hour, kept while counts stream in."""
    folder = fresh_folder(spark, "counts")
    window_matches(spark, d).write.parquet(folder)
    counts = spark.readStream.schema(f"event_id bigint, {N} bigint").option("maxFilesPerTrigger", 2).parquet(folder)
    return sweeps.running_top_k(counts, 10, N, ["event_id"])


def busiest_trips(spark: SparkSession, d: str) -> DataFrame:
    """The flagship: ten trips that overlap most others."""
    return rank.top_k(counted(spark, d, "trips"), 10, N, ["event_id"])


REGISTRY["busiest_trips"] = busiest_trips


def queries() -> dict[str, Query]:
    return dict(REGISTRY)
