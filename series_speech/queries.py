"""Registry of the library's queries, with SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from datetime import datetime, timedelta

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads as w
from .functions import numbers, sql_surface
from .functions.patterns import LIBRARY
from .generic import GENERIC, GENERIC_SQL
from .model import Config, Instance, Preferences, Vocalization, micros
from .operators import atoms, baselines, batch, bootstrap, design, measures, pla, planner, probes, renderings, skyline
from .operators.fit import Fitter
from .operators.loop import vocalize
from .plans import grid as times
from .sources import formats
from .sources.scratch import scratch_path
from .sources.series import SeriesQuery
from .speech_sql import cuts_sql, front_sql, moments_sql, pieces_sql, speech_sql
from .streaming import live

Query = Callable[[SparkSession, str], DataFrame]
D = datetime
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

LB, UB = w.YEAR_1997
EV_LB, EV_UB = w.EVENTS_MONTH
COUNT = Preferences(name="the count")
PRICE = Preferences(name="the price", unit="thousand")
SMALL = Config(lattice=w.SMALL_LATTICE)
THOUSANDS = Config(lattice=tuple(float(v) for v in (*range(0, 100, 10), *range(100, 501, 100))))
VALUES = Config(lattice=tuple(float(v) for v in (*range(10), *range(10, 101, 10))))


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _stamp(t: datetime) -> str:
    return f"TIMESTAMP '{t:%Y-%m-%d %H:%M:%S.%f}'"


# Grid, numbers, words

for _name, _table, _time, _lb, _ub, _unit in (
    ("grid_months_1997", "orders", "o_orderdate", LB, UB, "month"), ("grid_quarters_all", "orders", "o_orderdate", D(1995, 1, 1), D(2001, 8, 2), "quarter"),
    ("grid_days_events", "events", "ts", EV_LB, EV_UB, "day"),
):
    _step = f"INTERVAL {times.INTERVALS[_unit]}"
    register(_name, f"SELECT unnest(generate_series(a, b + {_step}, {_step})) AS t FROM (SELECT date_trunc('{_unit}', min({_time}))::TIMESTAMP AS a, date_trunc('{_unit}', max({_time}))::TIMESTAMP AS b FROM {_table} WHERE {_time} >= {_stamp(_lb)} AND {_time} < {_stamp(_ub)})")(
        lambda s, d, table=_table, time=_time, lb=_lb, ub=_ub, unit=_unit: times.grid_of(SeriesQuery(w.table(s, d, table), time, F.lit(0.0), lb, ub).points(), unit)
    )


def _round_sql(x: str, digits: int) -> str:
    k = f"(floor(log10(abs({x}))) - {digits - 1})"
    return f"CASE WHEN {x} = 0 THEN {x} WHEN {k} >= 0 THEN floor(abs({x}) / pow(10, abs({k})) + 0.5) * pow(10, abs({k})) * sign({x}) ELSE floor(abs({x}) * pow(10, abs({k})) + 0.5) / pow(10, abs({k})) * sign({x}) END"


@register("round_one_digit", f"SELECT o_orderkey, {_round_sql('o_totalprice', 1)} AS value FROM orders")
def round_one_digit(s, d):
    return w.table(s, d, "orders").select("o_orderkey", numbers.round_sig_col(F.col("o_totalprice"), 1).alias("value"))


@register("round_two_digits", f"SELECT event_id, {_round_sql('value', 2)} AS value FROM events")
def round_two_digits(s, d):
    return w.table(s, d, "events").select("event_id", numbers.round_sig_col(F.col("value"), 2).alias("value"))


@register("lattice_values", """WITH b AS (SELECT floor(log10(min(o_totalprice)))::INTEGER AS lo, floor(log10(max(o_totalprice)))::INTEGER AS hi FROM orders WHERE o_totalprice > 0)
SELECT CASE WHEN k >= 0 THEN m * pow(10, k) ELSE m / pow(10, -k) END AS value FROM (SELECT unnest(generate_series(lo, hi)) AS k FROM b), range(1, 10) a(m)""")
def lattice_values(s, d):
    k = F.floor(F.log10("o_totalprice"))
    ends = w.table(s, d, "orders").where("o_totalprice > 0").agg(F.min(k).alias("lo"), F.max(k).alias("hi")).first()
    return numbers.lattice_df(s, 1, *(ends if ends["lo"] is not None else (0, -1)))


_SAID = [float(m * 10**k) for k in range(3, 6) for m in range(1, 10)]
_SAID_SQL = ", ".join(f"({v}::DOUBLE, '{numbers.words(v)}')" for v in _SAID)


@register("spoken_lengths", f"WITH said(v, words) AS (VALUES {_SAID_SQL}) SELECT words, length(words)::INTEGER AS chars, count(*)::BIGINT AS n FROM (SELECT {_round_sql('o_totalprice', 1)} AS v FROM orders) JOIN said USING (v) GROUP BY words")
def spoken_lengths(s, d):
    value = numbers.round_sig_col(F.col("o_totalprice"), 1)
    said = w.table(s, d, "orders").select(numbers.words_col(value, _SAID).alias("words")).where(F.col("words").isNotNull())
    return said.groupBy("words").agg(F.count(F.lit(1)).alias("n")).select("words", F.length("words").alias("chars"), "n")


# Moments and fits

GRID_1997 = times.time_grid(LB, UB)[0]
CUTS_1997 = atoms.cuts(GRID_1997)
GRID_EVENTS, UNIT_EVENTS = times.time_grid(EV_LB, EV_UB)
CUTS_EVENTS = atoms.cuts(GRID_EVENTS)
ORDERS_DAILY = "SELECT o_orderdate AS t, count(*)::DOUBLE AS y FROM orders GROUP BY o_orderdate"
SHIP_DAILY = "SELECT l_shipdate AS t, count(*)::DOUBLE AS y FROM lineitem GROUP BY l_shipdate"
TICKS = "SELECT ts AS t, value AS y FROM events"
PRICES = "SELECT o_orderdate AS t, o_totalprice / 1000 AS y FROM orders"


def _rounded(m: DataFrame, *keys: str) -> DataFrame:
    return m.select(*keys, "atom", "n", *[F.round(F.col(c) + 0.0, 6).alias(c) for c in atoms.COLUMNS[1:]])


@register("atom_moments_orders_daily", moments_sql(ORDERS_DAILY, CUTS_1997))
def atom_moments_orders_daily(s, d):
    return _rounded(atoms.moments(w.daily_orders(s, d), CUTS_1997))


@register("atom_moments_lineitem_daily", moments_sql(SHIP_DAILY, CUTS_1997))
def atom_moments_lineitem_daily(s, d):
    return _rounded(atoms.moments(w.daily_shipments(s, d), CUTS_1997))


@register("atom_moments_events_ticks", moments_sql(TICKS, CUTS_EVENTS))
def atom_moments_events_ticks(s, d):
    return _rounded(atoms.moments(w.event_ticks(s, d), CUTS_EVENTS))


@register("atom_moments_by_event_type", moments_sql("SELECT event_type, ts AS t, value AS y FROM events", GRID_EVENTS, "event_type"))
def atom_moments_by_event_type(s, d):
    q = replace(w.event_ticks(s, d), by=("event_type",))
    return _rounded(atoms.moments(q, GRID_EVENTS, salt=8), "event_type")


@register("single_piece_fits_orders", pieces_sql(ORDERS_DAILY, [LB, UB], "year", SMALL.lattice, COUNT))
def single_piece_fits_orders(s, d):
    m = atoms.collect(w.daily_orders(s, d), atoms.cuts([LB, UB]))
    f = Fitter(m, [LB, UB], "year", LIBRARY, COUNT, SMALL)
    return planner.singles_df(s, f).select("shape", "y1", "y2", F.round(F.col("err") / m.total, 6).alias("mse"))


_LATTICE_ROWS = ", ".join(f"({v}::DOUBLE)" for v in SMALL.lattice)


@register("range_fits_orders", f"""WITH p AS ({ORDERS_DAILY}), c AS (SELECT date_trunc('month', t)::TIMESTAMP AS m, min(y) AS lo, max(y) AS hi, count(*) AS n FROM p WHERE t >= {_stamp(LB)} AND t < {_stamp(UB)} GROUP BY 1),
lattice(v) AS (VALUES {_LATTICE_ROWS}),
near AS (SELECT m, n, (SELECT arg_min(v, (abs(v - lo), v)) FROM lattice) AS a, (SELECT arg_min(v, (abs(v - hi), v)) FROM lattice) AS b FROM c)
SELECT m, 'up' AS shape, a AS y1, b AS y2 FROM near WHERE a <> b AND n >= 2 UNION ALL SELECT m, 'down', b, a FROM near WHERE a <> b AND n >= 2 UNION ALL SELECT m, 'peak', a, b FROM near WHERE a <> b AND n >= 3""")
def range_fits_orders(s, d):
    config = replace(SMALL, fit="range")
    f = Fitter(atoms.collect(w.daily_orders(s, d), atoms.cuts(GRID_1997)), GRID_1997, "month", LIBRARY, COUNT, config)
    rows = [(GRID_1997[k], i.pattern, i.y1, i.y2) for k in range(len(GRID_1997) - 1) for p in LIBRARY if p.rises for x in f.instantiate(p, k, k + 1) for i in x.instances]
    return s.createDataFrame(rows, "m timestamp_ntz, shape string, y1 double, y2 double")


# Speeches


def _speech(s: SparkSession, v: Vocalization) -> DataFrame:
    return s.createDataFrame([(v.pieces, v.chars, v.text, float(f"{v.mse:.6g}"))], "pieces int, chars int, text string, mse double")


def _best(name: str, points: str, query, lb, ub, grid, unit, prefs, config) -> None:
    register(name, speech_sql(points, grid, unit, config.lattice, prefs, lb, ub))(lambda s, d: _speech(s, baselines.full(query(s, d), prefs, config)))


_best("best_speech_orders_count_1997", ORDERS_DAILY, w.daily_orders, LB, UB, GRID_1997, "month", COUNT, SMALL)
_best("best_speech_lineitem_count_1997", SHIP_DAILY, w.daily_shipments, LB, UB, GRID_1997, "month", COUNT, SMALL)
_best("best_speech_events_30d", TICKS, w.event_ticks, EV_LB, EV_UB, GRID_EVENTS, UNIT_EVENTS, Preferences(), VALUES)
_best("best_speech_order_prices", PRICES, w.order_prices, LB, UB, GRID_1997, "month", PRICE, THOUSANDS)
_RUNNING = "SELECT t, sum(r) OVER (ORDER BY t) / 1e6 AS y FROM (SELECT o_orderdate AS t, sum(o_totalprice) AS r FROM orders WHERE year(o_orderdate) = 1997 GROUP BY o_orderdate)"
_MILLIONS = Config(lattice=tuple(float(v) for v in (*range(0, 100, 10), *range(100, 1001, 100))))
_best("best_speech_running_revenue", _RUNNING, w.running_revenue, LB, UB, GRID_1997, "month", replace(COUNT, name="revenue", unit="million"), _MILLIONS)
_best("best_speech_tight_limits", ORDERS_DAILY, w.daily_orders, LB, UB, GRID_1997, "month", replace(COUNT, max_chars=110, max_pieces=2), SMALL)


@register("speech_by_joins", speech_sql(ORDERS_DAILY, GRID_1997, "month", SMALL.lattice, COUNT, LB, UB))
def speech_by_joins(s, d):
    m = atoms.collect(w.daily_orders(s, d), CUTS_1997)
    f = Fitter(m, GRID_1997, "month", LIBRARY, COUNT, SMALL)
    best = planner.plan_sql(planner.singles_df(s, f).persist(), len(GRID_1997) - 1, COUNT)
    return best.select("pieces", "chars", "text", F.format_string("%.5e", F.col("err") / m.total).cast("double").alias("mse"))


@register("speech_interval_planner", ORACLES["best_speech_orders_count_1997"])
def speech_interval_planner(s, d):
    return _speech(s, baselines.full(w.daily_orders(s, d), COUNT, replace(SMALL, method="interval")))


@register("pareto_front_orders", front_sql(ORDERS_DAILY, GRID_1997, "month", SMALL.lattice, COUNT, LB, UB))
def pareto_front_orders(s, d):
    m = atoms.collect(w.daily_orders(s, d), CUTS_1997)
    found = planner.front(m, GRID_1997, "month", COUNT, SMALL)
    return s.createDataFrame([(f.pieces, f.chars, round(f.err / m.total, 6)) for f in found], "pieces int, chars int, mse double").distinct()


@register("skyline_generic", "SELECT p_partkey, p_retailprice, p_size FROM part a WHERE NOT EXISTS (SELECT 1 FROM part b WHERE b.p_retailprice <= a.p_retailprice AND b.p_size <= a.p_size AND (b.p_retailprice < a.p_retailprice OR b.p_size < a.p_size))")
def skyline_generic(s, d):
    return skyline.skyline(w.table(s, d, "part").select("p_partkey", "p_retailprice", "p_size"), ["p_retailprice", "p_size"])


def fixed_speech(values: list[tuple[datetime, float, datetime, float]]) -> Vocalization:
    """A speech of given lines."""
    return Vocalization(tuple(Instance("line", a, b, y1, y2, "", ((micros(a), y1), (micros(b), y2))) for a, y1, b, y2 in values), 0.0, 0)


FIXED = [(LB, 6.0, D(1997, 5, 1), 7.0), (D(1997, 5, 1), 7.0, D(1997, 9, 1), 6.0), (D(1997, 9, 1), 6.0, UB, 6.0)]


def _line_sql(t: str, lines: list) -> str:
    out = []
    for a, y1, b, y2 in reversed(lines):
        span = float(micros(b) - micros(a))
        out.append(f"WHEN {t} >= {_stamp(a)} THEN {y1} + {(y2 - y1)}::DOUBLE * (epoch_us({t}) - {micros(a)})::DOUBLE / {span}::DOUBLE")
    return f"CASE {' '.join(out)} END"


_IN_1997 = f"t >= {_stamp(LB)} AND t < {_stamp(UB)}"


@register("speech_predictions", f"SELECT t, round({_line_sql('t', FIXED)}, 6) AS said FROM ({ORDERS_DAILY}) WHERE {_IN_1997}")
def speech_predictions(s, d):
    return w.daily_orders(s, d).points().select("t", F.round(measures.predict_col(fixed_speech(FIXED), F.col("t")), 6).alias("said"))


@register("speech_error_full", f"SELECT count(*) AS n, round(sum(e), 6) AS sse, round(avg(e), 6) AS mse FROM (SELECT pow(y - {_line_sql('t', FIXED)}, 2) AS e FROM ({ORDERS_DAILY}) WHERE {_IN_1997})")
def speech_error_full(s, d):
    return measures.error_terms(w.daily_orders(s, d), fixed_speech(FIXED)).select("n", F.round("sse", 6).alias("sse"), F.round("mse", 6).alias("mse"))


@register("speech_scaled_mse", f"WITH best AS ({ORACLES['best_speech_orders_count_1997']}), own AS (SELECT avg(pow(y - {_line_sql('t', FIXED)}, 2)) AS mse FROM ({ORDERS_DAILY}) WHERE {_IN_1997}) SELECT round(own.mse / best.mse, 3) AS scaled_mse, chars, pieces FROM own, best")
def speech_scaled_mse(s, d):
    q = w.daily_orders(s, d)
    best = baselines.full(q, COUNT, SMALL)
    return s.createDataFrame([(round(measures.mse(q, fixed_speech(FIXED)) / float(f'{best.mse:.6g}'), 3), measures.chars(best), measures.pieces(best))], "scaled_mse double, chars int, pieces int")


# Probe design, on three speeches over hours of the events' month

HOURS = 720.0
THREE = [(0, 0.0, 10.0, 240.0, 60.0), (0, 240.0, 60.0, 720.0, 20.0), (1, 0.0, 10.0, 480.0, 40.0), (1, 480.0, 40.0, 720.0, 80.0), (2, 0.0, 30.0, 360.0, 30.0), (2, 360.0, 30.0, 720.0, 50.0)]
_SEG = "seg(speech, x1, y1, x2, y2) AS (VALUES " + ", ".join(f"({a}, {b}::DOUBLE, {c}::DOUBLE, {x}::DOUBLE, {y}::DOUBLE)" for a, b, c, x, y in THREE) + ")"
_CAND = "cand AS (SELECT DISTINCT t FROM (SELECT x1 AS t FROM seg UNION ALL SELECT x2 FROM seg))"
_PRED = f"pred AS (SELECT speech, t, y1 + (y2 - y1) * (t - x1) / (x2 - x1) AS y FROM seg JOIN cand ON t >= x1 AND (t < x2 OR (t = {HOURS} AND x2 = {HOURS})))"
_GAP = "gap AS (SELECT a.speech AS a, b.speech AS b, a.t, abs(a.y - b.y) AS gap FROM pred a JOIN pred b ON a.t = b.t AND a.speech < b.speech)"
_PAIRS = "pairs AS (SELECT x.t AS t1, y.t AS t2, sum(greatest(x.gap, y.gap)) AS utility FROM gap x JOIN gap y ON x.a = y.a AND x.b = y.b AND x.t < y.t GROUP BY 1, 2)"
_DESIGN = f"WITH {_SEG}, {_CAND}, {_PRED}, {_GAP}, {_PAIRS}"


def _segments(s: SparkSession) -> DataFrame:
    return s.createDataFrame(THREE, "speech int, x1 double, y1 double, x2 double, y2 double")


def _candidate_times(s: SparkSession) -> DataFrame:
    seg = _segments(s)
    return seg.select(F.explode(F.array("x1", "x2")).alias("t")).distinct()


def _gaps(s: SparkSession) -> DataFrame:
    return design.gaps_df(design.predictions_df(_segments(s), _candidate_times(s)))


# The same on speeches told from the events, one for each type: from its first
# day to its highest day and on to its last, in means of whole cents
_DAY_US, _EV_US = 86_400_000_000, round(micros(EV_LB))
_TOLD = f"""daily AS (SELECT event_type, (epoch_us(ts) - {_EV_US}) // {_DAY_US} AS day, sum(round(value * 100)::BIGINT)::DOUBLE / (100 * count(value))::DOUBLE AS m FROM events
    WHERE ts >= {_stamp(EV_LB)} AND ts < {_stamp(EV_UB)} AND value IS NOT NULL GROUP BY 1, 2),
told AS (SELECT row_number() OVER (ORDER BY event_type) AS speech, arg_min(m, day) AS a, arg_min(day, (-m, day)) * 24 + 12::DOUBLE AS x, max(m) AS b, arg_max(m, day) AS c FROM daily GROUP BY event_type),
seg AS (SELECT speech, 0::DOUBLE AS x1, a AS y1, x AS x2, b AS y2 FROM told UNION ALL SELECT speech, x, b, {HOURS}::DOUBLE, c FROM told)"""
_EV_DESIGN = f"WITH {_TOLD}, {_CAND}, {_PRED}, {_GAP}, {_PAIRS}"


def _told(s: SparkSession, d: str) -> DataFrame:
    """(speech, x1, y1, x2, y2): two lines for each type of event, in hours of the month."""
    day = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - _EV_US) / _DAY_US)
    inside = (F.col("ts") >= F.lit(EV_LB).cast("timestamp_ntz")) & (F.col("ts") < F.lit(EV_UB).cast("timestamp_ntz")) & F.col("value").isNotNull()
    cents = F.sum(F.round(F.col("value") * 100).cast("bigint")).cast("double")
    daily = w.table(s, d, "events").where(inside).groupBy("event_type", day.alias("day")).agg((cents / (100 * F.count("value"))).alias("m"))
    peak = F.min_by("day", F.struct((-F.col("m")).alias("down"), "day"))
    told = daily.groupBy("event_type").agg(F.min_by("m", "day").alias("a"), (peak * 24 + 12).cast("double").alias("x"), F.max("m").alias("b"), F.max_by("m", "day").alias("c"))
    told = told.withColumn("speech", F.row_number().over(Window.orderBy("event_type")))  # a row for each type
    line = lambda *of: F.struct(*[c.alias(n) for n, c in zip(("x1", "y1", "x2", "y2"), of, strict=True)])
    lines = F.array(line(F.lit(0.0), F.col("a"), F.col("x"), F.col("b")), line(F.col("x"), F.col("b"), F.lit(HOURS), F.col("c")))
    return told.select("speech", F.explode(lines).alias("l")).select("speech", "l.*")


def _told_times(seg: DataFrame) -> DataFrame:
    return seg.select(F.explode(F.array("x1", "x2")).alias("t")).distinct()


def _told_speeches(s: SparkSession, d: str) -> list[Vocalization]:
    by: dict[int, list] = {}
    for r in _told(s, d).orderBy("speech", "x1").collect():
        by.setdefault(r["speech"], []).append((EV_LB + timedelta(hours=r["x1"]), r["y1"], EV_LB + timedelta(hours=r["x2"]), r["y2"]))
    return [fixed_speech(lines) for lines in by.values()]


@register("probe_candidates", f"{_EV_DESIGN} SELECT t FROM cand")
def probe_candidates(s, d):
    return _told_times(_told(s, d))


@register("probe_separation", f"{_EV_DESIGN} SELECT t, round(sum(gap), 6) AS separation FROM gap GROUP BY t")
def probe_separation(s, d):
    seg = _told(s, d)
    return design.separation_df(design.gaps_df(design.predictions_df(seg, _told_times(seg)))).select("t", F.round("separation", 6).alias("separation"))


@register("probe_utility", f"{_DESIGN} SELECT t1, t2, round(utility, 6) AS utility FROM pairs")
def probe_utility(s, d):
    return design.utility_of_pairs_df(_gaps(s)).select("t1", "t2", F.round("utility", 6).alias("utility"))


def _three() -> list[Vocalization]:
    at = lambda h: EV_LB + timedelta(hours=h)
    return [fixed_speech([(at(a), y1, at(b), y2) for k, a, y1, b, y2 in THREE if k == v]) for v in range(3)]


def _hours(c: tuple[float, bool]) -> float:
    return (c[0] - micros(EV_LB)) / 3.6e9


@register("greedy_pair", f"{_EV_DESIGN}, one AS (SELECT t, sum(gap) AS u FROM gap GROUP BY t ORDER BY round(u, 6) DESC, t LIMIT 1), two AS (SELECT CASE WHEN p.t1 = one.t THEN p.t2 ELSE p.t1 END AS t, utility FROM pairs p, one WHERE p.t1 = one.t OR p.t2 = one.t ORDER BY round(utility, 6) DESC, 1 LIMIT 1) SELECT one.t AS first, two.t AS second, round(utility, 6) AS utility FROM one, two")
def greedy_pair(s, d):
    v = _told_speeches(s, d)
    c = design.candidates(v, sides=False)
    gap = design.gaps(v, c)
    a, b = design.greedy(gap, 2)
    return s.createDataFrame([(_hours(c[a]), _hours(c[b]), round(design.utility(gap, [a, b]), 6))], "first double, second double, utility double")


@register("best_pair_exhaustive", f"{_EV_DESIGN} SELECT round(max(utility), 6) AS utility FROM pairs")
def best_pair_exhaustive(s, d):
    v = _told_speeches(s, d)
    return s.createDataFrame([(round(design.exhaustive(design.gaps(v, design.candidates(v, sides=False)), 2)[1], 6),)], "utility double")


@register("utility_by_sum", f"{_DESIGN} SELECT round(sum(gap), 6) AS utility FROM gap WHERE t IN (240, 480)")
def utility_by_sum(s, d):
    v = _three()
    c = design.candidates(v, sides=False)
    chosen = [i for i, x in enumerate(c) if _hours(x) in (240.0, 480.0)]
    return s.createDataFrame([(round(design.utility(design.gaps(v, c), chosen, "sum"), 6),)], "utility double")


_WEIGHT = " + ".join(f"(u > {t!r}::DOUBLE)::INTEGER" for t in bootstrap.thresholds())


@register("bootstrap_weights", f"""WITH r AS (SELECT b, (('0x' || substr(md5('7:' || b || ':' || epoch_us(ts)), 1, 8))::BIGINT + 0.5::DOUBLE) / 4294967296.0::DOUBLE AS u FROM events, range(1, 6) n(b) WHERE value IS NOT NULL)
SELECT b::INTEGER AS b, sum(k)::BIGINT AS drawn, count(*) AS rows FROM (SELECT b, {_WEIGHT} AS k FROM r) WHERE k > 0 GROUP BY b""")
def bootstrap_weights(s, d):
    key = F.unix_micros(F.col("t").cast("timestamp"))
    return bootstrap.resample_df(w.event_ticks(s, d).points(), 5, 7, key).groupBy("b").agg(F.sum("weight").alias("drawn"), F.count(F.lit(1)).alias("rows"))


@register("bootstrap_draws", f"""WITH p AS (SELECT t, y, row_number() OVER (ORDER BY t) - 1 AS k, count(*) OVER () AS n FROM ({ORDERS_DAILY}) WHERE {_IN_1997}),
d AS (SELECT b, floor((('0x' || substr(md5('7:' || (b * n + k)), 1, 8))::BIGINT / 4294967296.0::DOUBLE * n)::DOUBLE)::BIGINT AS x FROM p, range(5) r(b))
SELECT b::INTEGER AS b, t, y, count(*)::INTEGER AS weight FROM d JOIN p ON p.k = d.x GROUP BY ALL""")
def bootstrap_draws(s, d):
    points = w.daily_orders(s, d).points().orderBy("t").collect()  # a row for each day of the year
    weights = bootstrap.resample(len(points), 5, 7)
    return s.createDataFrame([(b, points[k]["t"], float(points[k]["y"]), int(n)) for b, row in enumerate(weights) for k, n in enumerate(row) if n], "b int, t timestamp_ntz, y double, weight int")


# Probes

PROBE_TIMES = [D(2024, 1, 5, 6), D(2024, 1, 12, 18, 30), D(2024, 1, 25, 0, 0)]
WIDTH = timedelta(hours=2)
_WIN = " UNION ALL ".join(f"SELECT {k} AS probe, ts AS t, value AS y FROM events WHERE ts >= {_stamp(t)} AND ts < {_stamp(t + WIDTH)}" for k, t in enumerate(PROBE_TIMES))


@register("probe_window_events", _WIN)
def probe_window_events(s, d):
    return probes.fetch(w.event_ticks(s, d), PROBE_TIMES, WIDTH)


@register("probe_clustered_events", _WIN)
def probe_clustered_events(s, d):
    copy = w.clustered(s, w.event_ticks(s, d), scratch_path(s, "clustered"), "day", 4)
    return probes.fetch(copy, PROBE_TIMES, WIDTH)


@register("probe_asof_events", f"SELECT probe, min(t) AS t, arg_min(y, t) AS y FROM ({_WIN}) GROUP BY probe")
def probe_asof_events(s, d):
    return probes.fetch(w.event_ticks(s, d), PROBE_TIMES, WIDTH, "asof")


SHIP_DAYS = [D(1997, 2, 3), D(1997, 6, 1), D(1997, 11, 30)]


@register("probe_bucket_lineitem", " UNION ALL ".join(f"SELECT {k} AS probe, {_stamp(t)} AS t, count(*)::DOUBLE AS y FROM lineitem WHERE l_shipdate >= {_stamp(t)} AND l_shipdate < {_stamp(t + timedelta(days=1))} HAVING count(*) > 0" for k, t in enumerate(SHIP_DAYS)))
def probe_bucket_lineitem(s, d):
    return probes.fetch(w.daily_shipments(s, d), SHIP_DAYS)


_STAR = "SELECT date_trunc('day', l_shipdate)::TIMESTAMP AS t, round(sum(l_extendedprice * (1 - l_discount)), 0) AS y FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA' AND l_shipdate >= {lb} AND l_shipdate < {ub} GROUP BY 1"


@register("probe_star_join_region", " UNION ALL ".join(f"SELECT {k} AS probe, t, y FROM ({_STAR.format(lb=_stamp(t), ub=_stamp(t + timedelta(days=1)))})" for k, t in enumerate(SHIP_DAYS)))
def probe_star_join_region(s, d):
    return probes.fetch(w.region_revenue(s, d), SHIP_DAYS).select("probe", "t", F.round("y", 0).alias("y"))


@register("series_star_join_region", _STAR.format(lb=_stamp(LB), ub=_stamp(UB)))
def series_star_join_region(s, d):
    return w.region_revenue(s, d).points().select("t", F.round("y", 0).alias("y"))


def _uniform_sql(n: int, seed: int, lb: datetime, ub: datetime) -> str:
    return f"SELECT k, make_timestamp(round({micros(lb)}::DOUBLE + ('0x' || substr(md5('{seed}:' || k), 1, 8))::BIGINT / 4294967296.0::DOUBLE * {micros(ub) - micros(lb)}::DOUBLE)::BIGINT) AS t FROM range({n}) r(k)"


@register("uniform_times", _uniform_sql(50, 3, EV_LB, EV_UB))
def uniform_times(s, d):
    return probes.uniform_times_df(s, EV_LB, EV_UB, 50, 3)


ONE_SHOT = replace(SMALL, seed=5)


@register("uniform_sample_speech", speech_sql(f"SELECT * FROM ({ORDERS_DAILY}) WHERE t IN (SELECT day FROM (SELECT date_trunc('day', t)::TIMESTAMP AS day, min(k) AS k FROM ({_uniform_sql(4000, 5, LB, UB)}) GROUP BY 1) ORDER BY k LIMIT 40)", GRID_1997, "month", SMALL.lattice, COUNT, LB, UB))
def uniform_sample_speech(s, d):
    r = baselines.one_shot(w.daily_orders(s, d), COUNT, ONE_SHOT, 40)
    return _speech(s, r.speech)


def _equi_sql(src: str, lb: datetime, ub: datetime, k: int) -> str:
    span, width = micros(ub) - micros(lb), (micros(ub) - micros(lb)) // (2 * k)
    at = ", ".join(f"({i}, {_stamp(t)})" for i, t in enumerate(probes.equispaced_times(lb, ub, k)))
    return f"SELECT i, min(t) AS t, arg_min(y, t) AS y FROM (VALUES {at}) v(i, a) JOIN ({src}) ON t >= a AND t < a + INTERVAL {width} MICROSECONDS GROUP BY i" if span else ""


@register("equispaced_sample", _equi_sql(TICKS, EV_LB, EV_UB, 24))
def equispaced_sample(s, d):
    return baselines.equispaced(w.event_ticks(s, d), 24)


@register("chart_events", _equi_sql(TICKS, EV_LB, EV_UB, 12))
def chart_events(s, d):
    return renderings.chart(w.event_ticks(s, d), 12)


@register("sonify_events", f"WITH p AS ({_equi_sql(TICKS, EV_LB, EV_UB, 12)}) SELECT i, t, y, round(220 * pow(4, (y - min(y) OVER ()) / (max(y) OVER () - min(y) OVER ())), 6) AS hz FROM p")
def sonify_events(s, d):
    return renderings.notes(w.event_ticks(s, d), 12).withColumn("hz", F.round("hz", 6))


@register("readout_orders_monthly", f"SELECT i, {_round_sql('y', 1)} AS value FROM (SELECT month(o_orderdate)::INTEGER - 1 AS i, avg(o_totalprice) AS y FROM orders WHERE o_orderdate >= {_stamp(LB)} AND o_orderdate < {_stamp(UB)} GROUP BY 1)")
def readout_orders_monthly(s, d):
    monthly = replace(w.order_prices(s, d), value=F.avg("o_totalprice"), bucket="month")
    return renderings.items(monthly, 12)


@register("asof_many_times", f"WITH u AS ({_uniform_sql(200, 9, EV_LB, D(2024, 1, 29))}) SELECT k, u.t AS at, min(e.ts) AS t, arg_min(value, ts) AS y FROM u JOIN events e ON e.ts >= u.t AND e.ts <= u.t + INTERVAL 6 HOUR GROUP BY k, u.t")
def asof_many_times(s, d):
    q = probes.uniform_times_df(s, EV_LB, D(2024, 1, 29), 200, 9)
    return probes.asof(w.event_ticks(s, d).points(), q, timedelta(hours=6))


# The loop and the experiments (rows alone: SQL has no loop that chooses its own reads)


@register("designed_sample_speech")
def designed_sample_speech(s, d):
    r = vocalize(w.planted(s, d, 60.0), Preferences(), Config(seed=1))
    return r.trace_df(s).select("iteration", "probes", "rows", "utility").withColumn("text", F.lit(r.speech.text))


#: Runs of the registered experiments, where the workloads' own default is 10;
#: a job costs much the same however small its data are.
FEWER = 3
SAMPLERS = ["scaled_mse", "seconds", "probes", "rows"]


@register("experiment_samplers_planted")
def experiment_samplers_planted(s, d):
    return measures.summary(w.compare_samplers(s, w.planted(s, d, 60.0), (1, 8)), ["sampler", "iterations"], SAMPLERS)


@register("experiment_samplers_ticks")
def experiment_samplers_ticks(s, d):
    lengths = {"1 day": timedelta(days=1), "7 days": timedelta(days=7), "29 days": timedelta(days=29)}
    return measures.summary(w.compare_over_ranges(s, w.event_ticks(s, d), lengths, runs=FEWER), ["length", "sampler", "iterations"], SAMPLERS)


@register("experiment_samplers_counts")
def experiment_samplers_counts(s, d):
    lengths = {"3 months": timedelta(days=92), "12 months": timedelta(days=365)}
    whole = w.daily_shipments(s, d, D(1995, 2, 1), D(2001, 10, 1))
    return measures.summary(w.compare_over_ranges(s, whole, lengths, runs=FEWER, prefs=COUNT), ["length", "sampler", "iterations"], SAMPLERS)


@register("experiment_samplers_running")
def experiment_samplers_running(s, d):
    return measures.summary(w.compare_samplers(s, w.running_revenue(s, d), (3,)), ["sampler", "iterations"], SAMPLERS)


@register("experiment_metered")
def experiment_metered(s, d):
    return measures.summary(w.metered_study(s, d, runs=FEWER), ["sampler", "iterations"], ["scaled_mse", "fee", "calls"])


@register("experiment_tuning")
def experiment_tuning(s, d):
    return measures.summary(w.tune(s, w.planted(s, d, 60.0), runs=FEWER), ["parameter", "value"], ["scaled_mse", "seconds", "probes"])


@register("experiment_approximation")
def experiment_approximation(s, d):
    years = [w.order_prices(s, d, D(y, 1, 1), D(y + 1, 1, 1)) for y in range(1996, 2000)]
    runs = w.against_approximation(s, years, FEWER, PRICE)
    return measures.summary(runs.withColumn("violated", F.col("violated").cast("int")), ["data"], ["planner_mse", "pla_mse", "pla_raw_mse", "planner_s", "pla_s", "violated"])


@register("experiment_trading")
def experiment_trading(s, d):
    daily = replace(w.event_ticks(s, d), value=F.avg("value"), bucket="day")
    return w.trading_study(s, {"daily means": daily, "running revenue": w.running_revenue(s, d)}, runs=FEWER)


@register("pla_full_orders")
def pla_full_orders(s, d):
    q = w.daily_orders(s, d)
    p = pla.approximate(q, COUNT)
    return p.speech.to_df(s)


@register("pla_violations")
def pla_violations(s, d):
    years = [w.order_prices(s, d, D(y, 1, 1), D(y + 1, 1, 1)) for y in range(1996, 2000)]
    found = [pla.approximate(q, PRICE) for q in years]
    return s.createDataFrame([(len(found), pla.violation_rate(found))], "queries int, violation_rate double")


@register("speech_by_key")
def speech_by_key(s, d):
    return batch.vocalize_by(replace(w.event_ticks(s, d), by=("event_type",)), Preferences(), VALUES)


@register("speech_zoomed", speech_sql(ORDERS_DAILY, times.time_grid(D(1997, 1, 1), D(1997, 7, 1))[0], "month", SMALL.lattice, COUNT, D(1997, 1, 1), D(1997, 7, 1)))
def speech_zoomed(s, d):
    q = w.daily_orders(s, d)
    half = fixed_speech([(LB, 6.0, D(1997, 7, 1), 7.0), (D(1997, 7, 1), 7.0, UB, 6.0)])
    return _speech(s, baselines.full(half.zoom(0, q), COUNT, SMALL))


@register("speech_sql_function")
def speech_sql_function(s, d):
    sql_surface.register(s)
    w.event_ticks(s, d).points().createOrReplaceTempView("ticks_for_speech")
    return s.sql("SELECT * FROM speak(row => TABLE(SELECT t, y, 'all' AS key FROM ticks_for_speech) PARTITION BY key, lb => '2024-01-01', ub => '2024-01-31')")


# Metered source, trading, sessions

METER_HOURS = [D(2024, 1, 2, 5), D(2024, 1, 9, 12), D(2024, 1, 20, 23)]


@register("metered_hourly_mean", " UNION ALL ".join(f"SELECT {_stamp(t)} AS t, round(avg(value), 6) AS y FROM events WHERE ts >= {_stamp(t)} AND ts < {_stamp(t + timedelta(hours=1))}" for t in METER_HOURS))
def metered_hourly_mean(s, d):
    return w.metered_readings(s, d, METER_HOURS)[0].select("t", F.round("y", 6).alias("y"))


@register("metered_fee", "SELECT 30 * 24::BIGINT AS probes, (SELECT count(DISTINCT date_trunc('hour', ts)) FROM events WHERE ts < TIMESTAMP '2024-01-31') AS rows, round(30 * 24 * 0.0001::DOUBLE, 6) AS fee")
def metered_fee(s, d):
    _, meter = w.metered_readings(s, d, [EV_LB + timedelta(hours=h) for h in range(30 * 24)])
    return s.createDataFrame([(meter.ledger.probes, meter.ledger.rows, round(measures.fee(meter.ledger), 6))], "probes bigint, rows bigint, fee double")


@register("best_trade_events", "SELECT round(max(value - low), 6) AS gain FROM (SELECT value, min(value) OVER (ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low FROM events)")
def best_trade_events(s, d):
    return measures.best_gain(w.event_ticks(s, d).points()).select(F.round("gain", 6).alias("gain"))


_TRADE = [(EV_LB, 50.0, D(2024, 1, 10), 10.0), (D(2024, 1, 10), 10.0, D(2024, 1, 22), 90.0), (D(2024, 1, 22), 90.0, EV_UB, 40.0)]


@register("speech_trade_events", f"SELECT b AS buy, s AS sell, round(s - b, 6) AS gain FROM (SELECT arg_min(value, ts) FILTER (WHERE ts >= {_stamp(_TRADE[1][0])}) AS b, arg_max(value, ts) FILTER (WHERE ts <= {_stamp(_TRADE[1][2])}) AS s FROM events)")
def speech_trade_events(s, d):
    return measures.gain_of(w.event_ticks(s, d), fixed_speech(_TRADE)).withColumn("gain", F.round("gain", 6))


_SESSION = "SELECT user_id, ts, event_type, row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts) > 1 AS again, lag(event_type) OVER o = event_type AS right_again, epoch_us(ts) - lag(epoch_us(ts)) OVER o AS pause FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_type)"


@register("session_repeats", f"WITH r AS ({_SESSION}), e AS (SELECT user_id, count(*) AS n, (max(epoch_us(ts)) - min(epoch_us(ts))) / 1e6 AS s FROM events GROUP BY user_id) SELECT queries, round(duplicates, 6) AS duplicates, round(immediate, 6) AS immediate, round(in_memory, 6) AS in_memory, workers, round(per_worker, 6) AS per_worker, round(mean_duration_s, 3) AS mean_duration_s FROM (SELECT count(*) AS queries, avg(again::INT) AS duplicates, avg(coalesce(right_again, false)::INT) AS immediate, avg((coalesce(right_again, false) AND pause <= 30000000)::INT) AS in_memory FROM r), (SELECT count(*) AS workers, avg(n) AS per_worker, avg(s) AS mean_duration_s FROM e)")
def session_repeats(s, d):
    m = measures.sessions(w.table(s, d, "events"))
    six = ("duplicates", "immediate", "in_memory", "per_worker")
    return m.select("queries", "workers", *[F.round(c, 6).alias(c) for c in six], F.round("mean_duration_s", 3).alias("mean_duration_s"))


@register("mode_preference", "SELECT count(*) AS tried_both, count(*) FILTER (WHERE a > b) AS more_first, count(*) FILTER (WHERE a = b) AS same, count(*) FILTER (WHERE a < b) AS more_second FROM (SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS a, count(*) FILTER (WHERE event_type = 'click') AS b FROM events GROUP BY user_id) WHERE a > 0 AND b > 0")
def mode_preference(s, d):
    return measures.preference(w.table(s, d, "events"))


@register("run_summary", "SELECT event_type, count(*) AS runs, round(avg(value), 6) AS mean_value, round(stddev_samp(value), 6) AS sd_value FROM events GROUP BY event_type")
def run_summary(s, d):
    m = measures.summary(w.table(s, d, "events"), ["event_type"], ["value"])
    return m.select("event_type", "runs", F.round("mean_value", 6).alias("mean_value"), F.round("sd_value", 6).alias("sd_value"))


# Streams


def _stream(s: SparkSession, d: str) -> DataFrame:
    return live.read_events(s, d, w.table(s, d, "events").schema, file="events.parquet")


@register("stream_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def stream_tumbling(s, d):
    return live.drain(live.tumbling(_stream(s, d)), "complete").select("start", "n", F.round("total", 4).alias("total"))


@register("stream_update_mode", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def stream_update_mode(s, d):
    return live.latest(live.tumbling(_stream(s, d)), ["start"]).select("start", "n", F.round("total", 4).alias("total"))


@register("stream_sliding", "SELECT start, count(*) AS n FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS start FROM events UNION ALL SELECT date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY FROM events) GROUP BY start")
def stream_sliding(s, d):
    return live.drain(live.sliding(_stream(s, d)), "complete")


@register("stream_session", "WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 12 HOUR AS \"end\", count(*) AS n FROM g GROUP BY user_id, k")
def stream_session(s, d):
    return live.drain(live.listener_sessions(_stream(s, d)), "complete")


@register("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(s, d):
    events = live.read_events(s, d, w.table(s, d, "events").schema, file="events.parquet", late="60 days")
    return live.drain(live.first_seen(events, ["user_id", "event_type"]).select("user_id", "event_type"), "append")


@register("stream_static_join", "SELECT event_type, c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2")
def stream_static_join(s, d):
    customers = w.table(s, d, "customer").select("c_custkey", "c_mktsegment")
    joined = live.enrich(_stream(s, d), customers, "user_id", "c_custkey")
    return live.drain(joined.groupBy("event_type", "c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")


@register("stream_moments", moments_sql(TICKS, GRID_EVENTS))
def stream_moments(s, d):
    return _rounded(live.drain(live.live_moments(_stream(s, d), "value", GRID_EVENTS), "complete"))


@register("texts_sink", "SELECT 'the ' || lower(c_mktsegment) || ' segment has ' || count(*) || ' customers' AS text FROM customer GROUP BY c_mktsegment")
def texts_sink(s, d):
    path = scratch_path(s, "texts")
    lines = w.table(s, d, "customer").groupBy("c_mktsegment").count()
    said = F.concat(F.lit("the "), F.lower("c_mktsegment"), F.lit(" segment has "), F.col("count"), F.lit(" customers"))
    formats.write_texts(lines.select(said.alias("text")), path)
    return s.read.text(path).select(F.col("value").alias("text"))


@register("stream_level_changes")
def stream_level_changes(s, d):
    return live.drain(live.level_changes(_stream(s, d), "event_type", "value"), "append")


@register("prefix_moments_running", f"SELECT t, round(avg(y) OVER (ORDER BY t ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS smooth FROM ({ORDERS_DAILY}) WHERE {_IN_1997}")
def prefix_moments_running(s, d):
    """A moving average inside one year of days."""
    o = Window.orderBy("t").rowsBetween(-6, 0)
    return w.daily_orders(s, d).points().select("t", F.round(F.avg("y").over(o), 6).alias("smooth"))


@register("counts_with_absent_days", f"SELECT d AS t, coalesce(y, 0) AS y FROM (SELECT unnest(generate_series({_stamp(LB)}, {_stamp(UB)}, INTERVAL 1 DAY)) AS d) LEFT JOIN ({ORDERS_DAILY}) ON t = d WHERE d < {_stamp(UB)}")
def counts_with_absent_days(s, d):
    return replace(w.daily_orders(s, d), fill="zero").points()


for _fmt in formats.FORMATS:

    def _through(s, d, fmt=_fmt):
        path = scratch_path(s, f"series-{fmt}")
        formats.write_series(w.daily_orders(s, d).points(), path, fmt)
        return formats.read_series(s, path, fmt)

    register(f"series_through_{_fmt}", f"SELECT * FROM ({ORDERS_DAILY}) WHERE {_IN_1997}")(_through)


@register("uniform_rows_sample")
def uniform_rows_sample(s, d):
    return baselines.by_rows(w.event_ticks(s, d), 0.05, 3)


@register("pieces_of_every_length")
def pieces_of_every_length(s, d):
    """For each range of cells and shape all instances that are best for their length."""
    m = atoms.collect(w.daily_orders(s, d), CUTS_1997)
    return planner.singles_df(s, Fitter(m, GRID_1997, "month", LIBRARY, COUNT, replace(SMALL, keep="pareto")))


@register("read_out_with_times")
def read_out_with_times(s, d):
    monthly = replace(w.order_prices(s, d), value=F.avg("o_totalprice"), bucket="month")
    rows = [(n, k, t, renderings.read_out(monthly, n, Preferences(digits=k), t)) for n in (3, 6) for k in (1, 2) for t in (False, True)]
    return s.createDataFrame(rows, "items int, digits int, with_times boolean, text string")


@register("stream_interval_join", "SELECT a.event_id AS viewed, b.event_id AS clicked FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 12 HOUR")
def stream_interval_join(s, d):
    return live.drain(live.followed(_stream(s, d), _stream(s, d), "user_id", "view", "click", "12 hours"), "append")


QUERIES |= GENERIC
ORACLES |= GENERIC_SQL
__all__ = ["ORACLES", "QUERIES", "cuts_sql"]
