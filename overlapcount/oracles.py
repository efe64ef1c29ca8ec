"""DuckDB SQL for the queries of ``workloads``, from theta joins and plain aggregates, not from the engine's own derivation."""

from __future__ import annotations

LINE_KEY = "l_orderkey, l_partkey, l_suppkey, l_linenumber, ship_day"
DAY = 86_400_000_000
_DATE = "CAST(CAST(l_shipdate AS DATE) - DATE '1970-01-01' AS BIGINT)"
_PRICE = "CAST(l_extendedprice AS DECIMAL(12,2))"
_TENURE = "SELECT c.c_custkey, c.c_mktsegment, c.c_nationkey, min(o.o_orderdate) AS s, max(o.o_orderdate) AS e FROM customer c JOIN {orders} o ON o.o_custkey = c.c_custkey GROUP BY ALL"
_CELL = "CAST(greatest(0, least(255, floor((CAST(embedding[{i}] AS DOUBLE) + 4) * 32))) AS BIGINT)"
_MORTON = " + ".join(f"((({c} >> {b}) & 1) << {2 * b + shift})" for b in range(8) for shift, c in ((0, "x"), (1, "y")))

VIEWS = {
    "trips": "SELECT event_id, user_id, event_type, date_trunc('minute', ts) AS s, date_trunc('minute', ts) + to_minutes(CAST(21 + floor(2.5 * value) AS BIGINT)) AS e FROM events",
    "readings": f"SELECT event_id, ts AS s, ts + to_microseconds(CASE WHEN event_id % 1000 = 0 THEN {6 * DAY} ELSE CAST(round(3 * value * 1000000) AS BIGINT) END) AS e FROM events",
    "loans": f"SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, {_DATE} AS ship_day, l_quantity, ((l_orderkey * 31 + l_partkey) * 31 + l_suppkey) * 31 + l_linenumber AS mixed, {_DATE} AS s, {_DATE} + 7 * CAST(l_quantity AS BIGINT) AS e FROM lineitem",
    "versions": "SELECT o_orderkey, o_custkey, o_orderdate AS s, coalesce(lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), max(o_orderdate) OVER ()) AS e FROM orders",
    "bands": f"SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, {_DATE} AS ship_day, l_returnflag, CAST(round({_PRICE} * (1 - CAST(l_discount AS DECIMAL(4,2))) * 100, 0) AS BIGINT) AS s, CAST(round({_PRICE} * (1 + CAST(l_tax AS DECIMAL(4,2))) * 100, 0) AS BIGINT) AS e FROM lineitem",
    "tenures": _TENURE.format(orders="orders"),
    "stints": _TENURE.format(orders="(SELECT * FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) <= 3)"),
    "spans": "SELECT doc_id, CAST(sum(coalesce(n_chars, 0)) OVER (ORDER BY doc_id) AS BIGINT) - coalesce(n_chars, 0) AS s, CAST(sum(coalesce(n_chars, 0)) OVER (ORDER BY doc_id) AS BIGINT) AS e FROM documents",
    "leads": f"SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, {_DATE} AS ship_day, CAST(CAST(o_orderdate AS DATE) - DATE '1970-01-01' AS BIGINT) AS s, {_DATE} AS e FROM lineitem JOIN orders ON o_orderkey = l_orderkey",
    "turn_ranges": "SELECT conv_id, min(turn) AS s, max(turn) AS e FROM conversations GROUP BY conv_id",
    "price_tolerance": "SELECT p_partkey, CAST(p_retailprice AS DECIMAL(12,2)) - p_size AS s, CAST(p_retailprice AS DECIMAL(12,2)) + p_size AS e FROM part",
    "curve_points": f"SELECT vec_id, {_MORTON} AS s, {_MORTON} AS e FROM (SELECT vec_id, {_CELL.format(i=1)} AS x, {_CELL.format(i=2)} AS y FROM embeddings)",
    "length_bands": "SELECT item_id, 0 AS s, length(text) AS e FROM benchmark",
}
VIEWS["curve_cells"] = f"SELECT DISTINCT s // 64 AS cell, s // 64 * 64 AS s, s // 64 * 64 + 63 AS e FROM ({VIEWS['curve_points']})"
IDS = {"loans": LINE_KEY, "bands": LINE_KEY, "leads": LINE_KEY, "versions": "o_orderkey", "tenures": "c_custkey", "stints": "c_custkey", "spans": "doc_id", "turn_ranges": "conv_id", "price_tolerance": "p_partkey", "curve_cells": "cell", "length_bands": "item_id"}
CLOSED = "s.s <= r.e AND r.s <= s.e"


def theta(view: str, r_where: str = "", s_where: str = "", on: str = CLOSED, extra: str = "", ids: str | None = None, r_from: str | None = None, s_from: str | None = None) -> str:
    """Counts by a left join on the overlap condition."""
    keys = ids or IDS.get(view, "event_id")
    named = ", ".join(f"r.{k.strip()}" for k in keys.split(","))
    r, s = r_from or f"SELECT * FROM ({VIEWS[view]}) {r_where}", s_from or f"SELECT * FROM ({VIEWS[view]}) {s_where}"
    return f"SELECT {named}, count(s.s) AS n_overlaps FROM ({r}) r LEFT JOIN ({s}) s ON {on} {extra} GROUP BY {named}"


def ranked(view: str, where: str = "", s_where: str = "") -> str:
    """Counts by cumulative ranks in the sorted starts and in the sorted ends (for collections of too many pairs to make)."""
    keys = IDS.get(view, "event_id")
    return f"""
WITH r AS (SELECT * FROM ({VIEWS[view]}) {where}), v AS (SELECT * FROM ({VIEWS[view]}) {s_where}),
st AS (SELECT s AS k, sum(count(*)) OVER (ORDER BY s) AS c FROM v GROUP BY s),
en AS (SELECT e AS k, sum(count(*)) OVER (ORDER BY e) AS c FROM v GROUP BY e)
SELECT {keys}, CAST(coalesce(st.c, 0) - coalesce(en.c, 0) AS BIGINT) AS n_overlaps
FROM r ASOF LEFT JOIN st ON r.e >= st.k ASOF LEFT JOIN en ON r.s > en.k"""


def sample(ratio: float, key: str) -> str:
    return "" if ratio == 1 else f"WHERE (({key} % 2147483648) * 2654435761) % 4294967296 < {int(ratio * 2**32)}"


def over(inner: str, select: str, tail: str = "") -> str:
    return f"SELECT {select} FROM ({inner}) {tail}"


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for percent in (25, 50, 75, 100):
        for v, key in (("trips", "event_id"), ("readings", "event_id"), ("versions", "o_orderkey")):
            out[f"ratio_{v}_{percent}"] = out[f"ratio_{v}_{percent}_openset"] = theta(v, sample(percent / 100, key))
            if v != "versions":
                out[f"ratio_{v}_{percent}_naive"] = out[f"ratio_{v}_{percent}"]
        out[f"ratio_loans_{percent}"] = out[f"ratio_loans_{percent}_openset"] = ranked("loans", sample(percent / 100, "mixed"))
    for v in ("trips", "readings", "loans", "versions"):
        out[f"guard_{v}"] = f"SELECT '{v}' AS view, pairs, pairs * 16 AS bytes, pairs > 10000000 AS refused FROM (SELECT CAST(sum(n_overlaps) AS BIGINT) AS pairs FROM ({ranked(v)}))"
        out[f"presorted_{v}"] = ranked(v) if v == "loans" else theta(v)
    for name in ("flow_single", "flow_lookup", "flow_sweep", "flow_broadcast", "flow_search", "flow_lazy", "auto", "openset", "openset_lazy", "openset_lazy_capped", "openset_relational", "openset_relational_lazy", "pairs_tiled", "pairs_sweep", "pairs_gapless", "pairs_lazy", "pairs_forward"):
        out[f"method_{name}"] = theta("trips")
    for name in ("pairs_theta", "pairs_sortagg", "pairs_spill"):
        out[f"method_{name}"] = theta("readings")
    same_user = theta("trips", extra="AND r.user_id IS NOT DISTINCT FROM s.user_id")
    out |= {"stream_keyed": same_user, "method_flow_udtf": same_user, "same_user_overlaps": same_user, "same_user_openset": same_user}
    both = f"SELECT r.event_id AS event_id_r, s.event_id AS event_id_s FROM ({VIEWS['readings']}) r JOIN ({VIEWS['readings']}) s ON {CLOSED}"
    out |= {f"pairs_{m}_readings": both for m in ("theta", "tiled", "sweep", "forward", "lazy_gapless")}
    kinds = theta("trips", "WHERE event_type = 'purchase'", "WHERE event_type = 'error'")
    exists = f"SELECT event_id FROM ({VIEWS['trips']}) r WHERE event_type = 'purchase' AND {{}}EXISTS (SELECT 1 FROM ({VIEWS['trips']}) s WHERE event_type = 'error' AND {CLOSED})"
    out["overlap_semi_trips"], out["overlap_anti_trips"] = exists.format(""), exists.format("NOT ")
    pairs = f"SELECT '{{}}' AS side, CAST(sum(n_overlaps) AS BIGINT) AS pairs FROM ({kinds})"
    out["symmetric_counts"] = f"{pairs.format('purchase')} UNION ALL {pairs.format('error')}"
    out["asof_open_count"] = theta("trips", ids="event_id", r_from="SELECT event_id, ts AS s, ts AS e FROM events WHERE event_type = 'error'")
    for name in ("index_trips", "sql_flow_trips", "planner_choice", "stream_trips"):
        out[name] = theta("trips")
    # bounds
    out["spans_closed"] = theta("spans")
    out["spans_half_open"] = theta("spans", s_where="WHERE s < e", on="s.s < r.e AND r.s < s.e")
    out["mixed_bounds_versions"] = theta("versions", s_where="WHERE s < e", on="r.s < r.e AND s.s <= r.e AND r.s < s.e")
    valid = f"SELECT * FROM ({VIEWS['leads']}) WHERE s <= e"
    out["inverted_leads_dropped"] = ranked("leads", "WHERE s <= e", "WHERE s <= e")
    del valid
    lead = "SELECT o_orderkey, o_orderdate AS s, lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS e FROM orders"
    out["open_ended_versions"] = theta("versions", on="s.s <= coalesce(r.e, TIMESTAMP '9999-01-01') AND r.s <= coalesce(s.e, TIMESTAMP '9999-01-01')", r_from=lead, s_from=lead)
    # ranking
    of = lambda v: theta(v, "WHERE c_mktsegment = 'AUTOMOBILE'", "WHERE c_mktsegment = 'BUILDING'")
    top = lambda v, k: over(of(v), "*", f"ORDER BY n_overlaps DESC, c_custkey LIMIT {k}")
    out |= {"topk_stints_k1": top("stints", 1), "topk_stints_k10": top("stints", 10), "topk_heap_stints_k10": top("stints", 10)}
    out["topk_tenures_ties"] = over(of("tenures"), "*", "QUALIFY rank() OVER (ORDER BY n_overlaps DESC) <= 10")
    out["topk_tenures_dense"] = over(of("tenures"), "*", "QUALIFY dense_rank() OVER (ORDER BY n_overlaps DESC) <= 3")
    nation = theta("tenures", extra="AND r.c_nationkey = s.c_nationkey", ids="c_nationkey, c_custkey")
    out["topk_per_nation"] = over(f"SELECT *, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY n_overlaps DESC, c_custkey) AS INTEGER) AS place FROM ({nation})", "*", "WHERE place <= 3")
    out["tenure_by_nation"] = f"SELECT n_name, CAST(sum(n_overlaps) AS BIGINT) AS pairs, max(n_overlaps) AS largest FROM ({nation}) JOIN nation ON n_nationkey = c_nationkey GROUP BY n_name"
    trips = theta("trips")
    out["select_busy_trips"] = over(trips, "*", "WHERE n_overlaps BETWEEN 50 AND 100")
    typed = theta("trips", ids="event_id, event_type")
    w, ties = "(PARTITION BY event_type ORDER BY n_overlaps DESC, event_id)", "(PARTITION BY event_type ORDER BY n_overlaps DESC)"
    out["rank_counts"] = over(typed, f"event_id, row_number() OVER {w} AS place, rank() OVER {ties} AS rank, dense_rank() OVER {ties} AS dense, ntile(4) OVER {w} AS quarter, lag(n_overlaps) OVER {w} AS before, lead(n_overlaps) OVER {w} AS after")
    out["count_histogram"] = over(trips, "n_overlaps // 25 AS bin, count(*) AS n", "GROUP BY bin")
    at = lambda p: f"quantile_disc(n_overlaps, {p})"
    out["count_quantiles"] = over(trips, f"{at(0.25)} AS q1, {at(0.5)} AS median, {at(0.75)} AS q3, min(n_overlaps) AS least, max(n_overlaps) AS most")
    # aggregation
    months = "SELECT CAST(CAST(m AS DATE) - DATE '1970-01-01' AS BIGINT) AS s, CAST(last_day(m) - DATE '1970-01-01' AS BIGINT) AS e FROM generate_series(TIMESTAMP '1995-01-01', TIMESTAMP '2002-12-01', INTERVAL 1 MONTH) t(m)"
    out["monthly_open_loans"] = f"SELECT r.s AS month, count(s.s) AS n_overlaps FROM ({months}) r LEFT JOIN ({VIEWS['loans']}) s ON {CLOSED} GROUP BY r.s"
    value = f"SELECT r.s AS month, sum(CAST(l_quantity AS DECIMAL(18,2))) AS v, count(s.s) AS n FROM ({months}) r LEFT JOIN ({VIEWS['loans']}) s ON {CLOSED} GROUP BY r.s"
    out["monthly_open_value"] = over(value, "month, CAST(coalesce(v, 0) * 100 AS BIGINT) AS hundredths")
    out["monthly_mean_value"] = over(value, "month, CASE WHEN n > 0 THEN CAST(v * 1000 AS BIGINT) // n END AS thousandths")
    for agg in ("min", "max"):
        extreme = f"SELECT r.s AS month, {agg}(CAST(l_quantity AS DECIMAL(18,2))) AS v FROM ({months}) r LEFT JOIN ({VIEWS['loans']}) s ON {CLOSED} GROUP BY r.s"
        out[f"monthly_{agg}_value"] = over(extreme, "month, CAST(v * 100 AS BIGINT) AS hundredths")
    priced = f"SELECT v.s, v.e, CAST(round(CAST(o_totalprice AS DECIMAL(18,2)) * 100) AS BIGINT) AS cents FROM ({VIEWS['versions']}) v JOIN orders USING (o_orderkey)"
    out["highest_overlapping_price"] = f"SELECT r.o_orderkey, max(s.cents) AS cents FROM ({VIEWS['versions']}) r LEFT JOIN ({priced}) s ON {CLOSED} GROUP BY r.o_orderkey"
    ends = f"SELECT s AS day, 1 AS code, 1 AS a, 0 AS b FROM ({VIEWS['loans']}) UNION ALL SELECT e, 2, 0, 1 FROM ({VIEWS['loans']})"
    line = f"SELECT day, CAST(code AS BIGINT) AS code, CAST(sum(sum(a)) OVER w AS BIGINT) AS opened, CAST(sum(sum(b)) OVER w AS BIGINT) AS closed FROM ({ends}) GROUP BY day, code WINDOW w AS (ORDER BY day, code)"
    out["timeline_loans"] = over(line, "*, opened - closed AS open")

    def peak(v: str, by: str = "") -> str:
        keep = f"{by}, " if by else ""
        points = f"SELECT {keep}s AS v, 0 AS c, 1 AS d FROM ({VIEWS[v]}) UNION ALL SELECT {keep}e, 1, -1 FROM ({VIEWS[v]})"
        steps = f"SELECT {keep}sum(d) OVER ({'PARTITION BY ' + by if by else ''} ORDER BY v, c RANGE UNBOUNDED PRECEDING) AS o FROM ({points})"
        return f"SELECT {keep}CAST(max(o) AS BIGINT) AS peak_open FROM ({steps}) {'GROUP BY ' + by if by else ''}"

    out["peak_open_by_view"] = " UNION ALL ".join(f"SELECT '{v}' AS view, peak_open FROM ({peak(v)})" for v in ("trips", "readings", "loans", "versions"))
    out["peak_open_by_type"] = peak("trips", "event_type")
    total = lambda v: f"SELECT '{v}' AS view, CAST(sum(n_overlaps) AS BIGINT) AS pairs FROM ({ranked(v)})"
    out["total_pairs"] = " UNION ALL ".join(total(v) for v in ("trips", "readings", "loans", "versions", "bands", "tenures", "spans"))
    out["counts_by_segment"] = over(theta("tenures", ids="c_custkey, c_mktsegment"), "c_mktsegment, count(*) AS n, CAST(sum(n_overlaps) AS BIGINT) AS pairs, count(DISTINCT n_overlaps) AS different", "GROUP BY c_mktsegment")
    dated = over(theta("trips", ids="event_id, event_type, s"), "event_type, CAST(day(s) AS BIGINT) AS day, n_overlaps")
    summed = "CAST(sum(n_overlaps) AS BIGINT) AS pairs"
    out["cube_counts"] = over(dated, f"event_type, day, {summed}, CAST(grouping(event_type, day) AS BIGINT) AS gid", "GROUP BY CUBE (event_type, day)")
    out["rollup_counts"] = over(dated, f"event_type, day, {summed}, max(n_overlaps) AS largest", "GROUP BY ROLLUP (event_type, day)")
    out["grouping_sets_counts"] = over(dated, f"event_type, day, {summed}", "GROUP BY GROUPING SETS ((event_type), (day))")
    kinds_ = ("click", "error", "purchase", "signup", "view")
    cells = ", ".join(f'CAST(sum(n_overlaps) FILTER (WHERE event_type = \'{k}\') AS BIGINT) AS "{k}"' for k in kinds_)
    out["pivot_event_type"] = over(dated, f"day, {cells}", "GROUP BY day")
    points = lambda v: f"SELECT '{v}' AS view, count(*) AS distinct_points FROM (SELECT s FROM ({VIEWS[v]}) UNION SELECT e FROM ({VIEWS[v]}))"
    out["distinct_points"] = " UNION ALL ".join(points(v) for v in ("trips", "readings", "loans", "versions"))
    # applications
    half = "INTERVAL 30 MINUTE"
    near = theta("trips", r_from=f"SELECT event_id, ts - {half} AS s, ts + {half} AS e FROM events WHERE event_type = 'purchase'", s_from="SELECT ts AS s, ts AS e FROM events WHERE event_type = 'view'")
    out["window_matches"] = near
    out["stream_window_matches"] = over(near, "*", "WHERE n_overlaps > 0")
    out["price_bands"] = ranked("bands", "WHERE l_returnflag = 'R'", "WHERE l_returnflag = 'N'")
    out["curve_cells"] = theta("curve_cells", s_from=VIEWS["curve_points"])
    cells = f"SELECT vec_id, {_CELL.format(i=1)} AS x, {_CELL.format(i=2)} AS y FROM embeddings"
    # boxes and cells compared in the plane, not on the curve
    out["curve_extents"] = f"SELECT r.vec_id, count(*) AS n_overlaps FROM ({cells}) r JOIN ({cells}) s ON s.x BETWEEN r.x AND r.x + 3 AND s.y BETWEEN r.y AND r.y + 3 GROUP BY r.vec_id"
    out["curve_extents_touching"] = f"SELECT r.vec_id, count(*) AS n_overlaps FROM ({cells}) r JOIN ({cells}) s ON abs(s.x - r.x) <= 3 AND abs(s.y - r.y) <= 3 GROUP BY r.vec_id"
    out["price_tolerance"], out["turn_ranges"] = theta("price_tolerance"), theta("turn_ranges")
    out["length_bands"] = theta("length_bands", on="s.s < r.e AND r.s < s.e")
    page = "SELECT page_id, CAST(length(html) AS DOUBLE) * 0.9 AS s, CAST(length(html) AS DOUBLE) * 1.1 AS e FROM pages"
    out["page_lengths"] = theta("pages", ids="page_id", r_from=page, s_from=page)
    out["good_document_spans"] = theta("spans", s_where="WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
    k = "coalesce(CAST(json_extract_string(props, '$.k') AS BIGINT), 0)"
    out["weighted_by_props"] = f"SELECT r.event_id, CAST(coalesce(sum(k), 0) AS BIGINT) AS weight FROM ({VIEWS['trips']}) r LEFT JOIN (SELECT t.*, {k} AS k FROM ({VIEWS['trips']}) t JOIN events USING (event_id)) s ON {CLOSED} GROUP BY r.event_id"
    # measures
    def counters(v: str) -> str:
        return f"""
WITH v AS ({VIEWS[v]}),
st AS (SELECT s AS k, sum(count(*)) OVER (ORDER BY s) AS c FROM v GROUP BY s),
en AS (SELECT e AS k, sum(count(*)) OVER (ORDER BY e) AS c FROM v GROUP BY e)
SELECT 4 * count(*) AS points, CAST(sum(coalesce(a.c, 0) - coalesce(b.c, 0)) AS BIGINT) AS init, CAST(sum(coalesce(z.c, 0) - coalesce(a.c, 0)) AS BIGINT) AS updates,
       (SELECT peak_open FROM ({peak(v)})) AS peak_open
FROM v r ASOF LEFT JOIN st a ON r.s >= a.k ASOF LEFT JOIN st z ON r.e >= z.k ASOF LEFT JOIN en b ON r.s > b.k"""

    def profile(v: str) -> str:
        n = (lambda c: c) if v == "loans" else (lambda c: f"epoch_us({c})")
        p = f"SELECT {n('s')} AS s, {n('e')} AS e FROM ({VIEWS[v]})"
        return f"SELECT count(*) AS cardinality, greatest(max(s), max(e)) - least(min(s), min(e)) AS domain, min(e - s) AS shortest, max(e - s) AS longest, CAST(sum(e - s) AS BIGINT) AS total, (SELECT distinct_points FROM ({points(v)})) AS distinct_points FROM ({p})"

    for v in ("trips", "readings", "versions", "loans"):
        out[f"counters_openset_{v}"], out[f"profile_{v}"] = counters(v), profile(v)
    out["counters_swept_trips"] = counters("trips")
    for v in ("trips", "readings", "versions", "loans"):
        # with equal sides, a probe's start parts any two different starts of the counted side
        out[f"counters_lazy_{v}"] = over(counters(v), f"points, init, (SELECT count(DISTINCT s) FROM ({VIEWS[v]})) AS flushes, peak_open AS peak_r, peak_open AS peak_s")
    # operators
    out["derive_trips"] = over(VIEWS["trips"], "event_id, epoch_us(s) AS s_us, epoch_us(e) AS e_us")
    day = lambda c: f"CAST(CAST({c} AS DATE) - DATE '1970-01-01' AS BIGINT)"
    out["derive_versions"] = over(VIEWS["versions"], f"o_orderkey, {day('s')} AS s_day, {day('e')} AS e_day")
    island = f"SELECT min(s) AS s, max(e) AS e FROM (SELECT *, sum(CAST(fresh AS INTEGER)) OVER (ORDER BY s, e) AS i FROM (SELECT *, s > coalesce(max(e) OVER (ORDER BY s, e ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), s - INTERVAL 1 DAY) AS fresh FROM ({VIEWS['readings']}))) GROUP BY i"
    out["merge_islands"] = over(island, "epoch_us(s) AS s_us, epoch_us(e) AS e_us")
    out["gaps_between_islands"] = over(f"SELECT e AS s, lead(s) OVER (ORDER BY s) AS e FROM ({island})", "epoch_us(s) AS s_us, epoch_us(e) AS e_us", "WHERE e IS NOT NULL")
    out["clip_q1"] = over(VIEWS["loans"], f"{LINE_KEY}, greatest(s, 10227) AS from_day, least(e, 10316) AS to_day", "WHERE s <= 10316 AND e >= 10227")
    out["open_at_instant"] = over(VIEWS["versions"], "o_orderkey, o_custkey", "WHERE TIMESTAMP '1998-06-15' BETWEEN s AND e")
    nexts = f"SELECT *, lead(s) OVER w AS ns, lead(e) OVER w AS ne FROM ({VIEWS['versions']}) WINDOW w AS (PARTITION BY o_custkey ORDER BY s, o_orderkey)"
    out["relations_matrix"] = over(nexts, "CASE WHEN e < ns THEN 'before' WHEN s <= ns AND ne <= e THEN 'contains' WHEN e = ns THEN 'meets' ELSE 'overlaps' END AS relation, count(*) AS n", "WHERE ns IS NOT NULL GROUP BY relation")
    a, b = f"SELECT s FROM ({VIEWS['loans']})", f"SELECT e FROM ({VIEWS['loans']})"
    size = lambda what, q: f"SELECT '{what}' AS what, count(*) AS n FROM ({q})"
    out["set_ops_points"] = " UNION ALL ".join(size(x, f"({a}) {op} ({b})") for x, op in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("all", "UNION ALL")))
    out["sample_ratio"] = f"SELECT event_id FROM events {sample(0.5, 'event_id')}"
    out["running_characters"] = "SELECT doc_id, CAST(sum(coalesce(n_chars, 0)) OVER (ORDER BY doc_id) AS BIGINT) AS chars FROM documents"
    ranges = lambda t, key, balance, width: f"SELECT {key} AS id, CAST(floor({balance}) AS BIGINT) AS s, CAST(floor({balance}) AS BIGINT) + {width} AS e FROM {t}"
    out["worked_example"] = theta("customer", ids="id", r_from=ranges("customer", "c_custkey", "c_acctbal", 5), s_from=ranges("supplier", "s_suppkey", "s_acctbal", 12))
    out["stream_tumbling_starts"] = "SELECT epoch_us(date_trunc('hour', ts)) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL"
    out["stream_sliding_starts"] = "SELECT epoch_us(date_trunc('hour', ts) - to_hours(back)) AS window_start, count(*) AS n FROM events, (VALUES (0), (1)) b(back) GROUP BY ALL"
    out["stream_dedup"] = "SELECT event_type, count(*) AS n, count(*) AS ids FROM events GROUP BY event_type"
    out["stream_top_windows"] = over(near, "*", "ORDER BY n_overlaps DESC, event_id LIMIT 10")
    bursts = """SELECT user_id, epoch_us(min(ts)) AS s, epoch_us(max(ts)) + 21600000000 AS e, count(*) AS n FROM (
  SELECT *, sum(CAST(fresh AS INTEGER)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS burst FROM (
    SELECT *, ts > coalesce(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR, TIMESTAMP '1900-01-01') AS fresh FROM events)) GROUP BY user_id, burst"""
    out["stream_sessions"] = f"SELECT r.user_id, r.s AS s_us, r.e AS e_us, r.n, count(*) AS n_overlaps FROM ({bursts}) r JOIN ({bursts}) t ON t.s < r.e AND r.s < t.e GROUP BY ALL"
    out["busiest_trips"] = over(trips, "*", "ORDER BY n_overlaps DESC, event_id LIMIT 10")
    return out
