"""The experiment workloads on the given tables."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import replace
from datetime import datetime, timedelta

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import Config, Preferences, micros
from .operators import baselines, measures, pla, probes, renderings
from .operators.loop import vocalize
from .sources import layout
from .sources.metered import Meter
from .sources.series import SeriesQuery

D = datetime
YEAR_1997 = (D(1997, 1, 1), D(1998, 1, 1))
EVENTS_MONTH = (D(2024, 1, 1), D(2024, 1, 31))
#: Values quick to say up to 100, for series of small counts.
SMALL_LATTICE = tuple(float(v) for v in (*range(10), *range(10, 101, 10)))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def event_ticks(spark: SparkSession, sf_dir: str, lb: D = EVENTS_MONTH[0], ub: D = EVENTS_MONTH[1]) -> SeriesQuery:
    """Raw irregular ticks."""
    return SeriesQuery(table(spark, sf_dir, "events"), "ts", F.col("value"), lb, ub)


def order_prices(spark: SparkSession, sf_dir: str, lb: D = YEAR_1997[0], ub: D = YEAR_1997[1]) -> SeriesQuery:
    """Ticks with several rows at one time; prices in thousands."""
    return SeriesQuery(table(spark, sf_dir, "orders"), "o_orderdate", F.col("o_totalprice") / 1000, lb, ub)


def daily_orders(spark: SparkSession, sf_dir: str, lb: D = YEAR_1997[0], ub: D = YEAR_1997[1]) -> SeriesQuery:
    return SeriesQuery(table(spark, sf_dir, "orders"), "o_orderdate", F.count(F.lit(1)), lb, ub, bucket="day")


def daily_shipments(spark: SparkSession, sf_dir: str, lb: D = YEAR_1997[0], ub: D = YEAR_1997[1]) -> SeriesQuery:
    return SeriesQuery(table(spark, sf_dir, "lineitem"), "l_shipdate", F.count(F.lit(1)), lb, ub, bucket="day")


def hourly_readings(spark: SparkSession, sf_dir: str, lb: D = EVENTS_MONTH[0], ub: D = EVENTS_MONTH[1]) -> SeriesQuery:
    return SeriesQuery(table(spark, sf_dir, "events"), "ts", F.avg("value"), lb, ub, bucket="hour")


def region_revenue(spark: SparkSession, sf_dir: str, region: str = "ASIA", lb: D = YEAR_1997[0], ub: D = YEAR_1997[1]) -> SeriesQuery:
    """Revenue by ship day of one region's customers, over a star of four
    joins. Nations of the region and their customers are filtered first; the
    fact table is bounded by time below all joins."""
    t = lambda name: table(spark, sf_dir, name)
    nations = t("nation").join(F.broadcast(t("region").where(F.col("r_name") == region)), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey")
    customers = t("customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey")
    orders = t("orders").join(customers, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey")
    revenue = F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount")))
    return SeriesQuery(t("lineitem"), "l_shipdate", revenue, lb, ub, bucket="day").join_dim(orders, "l_orderkey", "o_orderkey")


def planted(spark: SparkSession, sf_dir: str, noise: float = 0.0) -> SeriesQuery:
    """A known curve at the days of 1997 on which there are orders: a climb, a
    peak and a fall. noise: half-width of what an MD5 draw adds."""
    days = table(spark, sf_dir, "orders").where((F.col("o_orderdate") >= F.lit("1997-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit("1998-01-01").cast("timestamp_ntz"))).select("o_orderdate").distinct()
    dd = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1997-01-01").cast("date"))
    climb, fall = 100 + 400 * dd / 120, 500 - 300 * (dd - 243) / 122
    peak = 500 + 400 * (1 - F.abs(2 * (dd - 120) / 123 - 1))
    y = F.when(dd < 120, climb).when(dd < 243, peak).otherwise(fall)
    if noise:
        draw = F.conv(F.substring(F.md5(F.col("o_orderdate").cast("string")), 1, 8), 16, 10).cast("double") / 2.0**32
        y = y + (draw - 0.5) * 2 * noise
    return SeriesQuery(days.withColumn("y", y), "o_orderdate", F.avg("y"), *YEAR_1997, bucket="day")


def running_revenue(spark: SparkSession, sf_dir: str) -> SeriesQuery:
    """Revenue of 1997 so far, by day, in millions: a clear climb. The running
    sum is over one row for each day."""
    from pyspark.sql import Window

    day = F.date_trunc("day", "o_orderdate").cast("timestamp_ntz").alias("t")
    rows = table(spark, sf_dir, "orders").where(F.year("o_orderdate") == 1997).groupBy(day).agg(F.sum("o_totalprice").alias("r"))
    total = F.sum("r").over(Window.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)) / 1e6
    return SeriesQuery(rows.withColumn("y", total), "t", F.col("y"), *YEAR_1997)


# Experiments


RUNS = 10
_RUNS_TYPE = "sampler string, iterations int, run int, scaled_mse double, seconds double, probe_s double, probes bigint, rows bigint, fee double"


def compare_samplers(spark: SparkSession, query: SeriesQuery, iterations: tuple[int, ...] = (1, 3, 6), runs: int = RUNS, prefs: Preferences = Preferences(), config: Config = Config()) -> DataFrame:
    """(sampler, iterations, run, scaled_mse, seconds, probe_s, probes, rows, fee)
    for full, uniform and designed sampling; samplers read the same number of
    times in each iteration."""
    return spark.createDataFrame(_sampler_runs(query, iterations, range(runs), prefs, config), _RUNS_TYPE)


def _sampler_runs(query: SeriesQuery, iterations: Sequence[int], runs: Iterable[int], prefs: Preferences, config: Config) -> list[tuple]:
    reference, seconds = baselines.timed_full(query, prefs, config)
    e = measures.error_terms(query, reference).first()
    base, n = e["mse"], e["n"]
    out = [("full", 0, 0, 1.0, seconds, seconds, n, n, n * measures.FEE_PER_CALL)]
    for k in iterations:
        for run in runs:
            for sampler in ("uniform", "designed"):
                r = vocalize(query, prefs, replace(config, sampler=sampler, max_iterations=k, seed=run))
                m = measures.mse(query, r.speech)
                out.append((sampler, k, run, m / base if base else 1.0, r.elapsed_s, r.ledger.seconds, r.ledger.probes, r.ledger.rows, measures.fee(r.ledger)))
    return out


def drawn_ranges(lb: D, ub: D, length: timedelta, runs: int, seed: int = 0) -> list[tuple[D, D]]:
    """Ranges of one length inside [lb, ub], on whole days, their starts drawn uniformly."""
    room = (ub - lb - length) // timedelta(days=1)
    starts = [lb + timedelta(days=int(probes.draw(seed, k) * (room + 1))) for k in range(runs)]
    return [(a, a + length) for a in starts]


def compare_over_ranges(spark: SparkSession, query: SeriesQuery, lengths: dict[str, timedelta], iterations: tuple[int, ...] = (3,), runs: int = RUNS, prefs: Preferences = Preferences(), config: Config = Config()) -> DataFrame:
    """compare_samplers for range queries of several lengths inside the query's
    interval: each run draws its own start and is scaled by full evaluation of
    its own range. (length, sampler, ...)"""
    out = []
    for name, length in lengths.items():
        for run, (lb, ub) in enumerate(drawn_ranges(query.lb, query.ub, length, runs)):
            out += [(name, *r[:2], run, *r[3:]) for r in _sampler_runs(query.between(lb, ub), iterations, [run], prefs, config)]
    return spark.createDataFrame(out, "length string, " + _RUNS_TYPE)


def tune(spark: SparkSession, query: SeriesQuery, samples: int = 10, splits: tuple[int, ...] = (1, 2, 5, 10), nus: tuple[int, ...] = (2, 5, 10), runs: int = RUNS, prefs: Preferences = Preferences()) -> DataFrame:
    """(parameter, value, run, scaled_mse, seconds, probes): after the same few
    random probes, the same number of samples split over more iterations; and
    more candidates in each iteration."""
    base = measures.mse(query, baselines.full(query, prefs))
    out = []
    for run in range(runs):
        tried = [("iterations", k, Config(initial=3, max_iterations=k, beta=max(1, samples // k), seed=run)) for k in splits]
        tried += [("nu", nu, Config(nu=nu, seed=run)) for nu in nus]
        for parameter, value, config in tried:
            r = vocalize(query, prefs, config)
            out.append((parameter, value, run, measures.mse(query, r.speech) / base, r.elapsed_s, r.ledger.probes))
    return spark.createDataFrame(out, "parameter string, value int, run int, scaled_mse double, seconds double, probes bigint")


def against_approximation(spark: SparkSession, queries: list[SeriesQuery], runs: int = RUNS, prefs: Preferences = Preferences(), config: Config = Config()) -> DataFrame:
    """(data, query, run, planner_mse, pla_mse, pla_raw_mse, planner_s, pla_s,
    violated): planner and approximation on uniform, designed and full data,
    errors in units of the planner's on full data."""
    import time

    out = []
    for qi, query in enumerate(queries):
        best, full_s = baselines.timed_full(query, prefs, config)
        base = measures.mse(query, best)
        began = time.monotonic()
        p = pla.approximate(query, prefs)
        seconds = time.monotonic() - began
        out.append(("full", qi, 0, 1.0, measures.mse(query, p.speech) / base, pla.raw_mse(query, p.approximation) / base, full_s, seconds, p.violated))
        for run in range(runs):
            for sampler in ("uniform", "designed"):
                r = vocalize(query, prefs, replace(config, sampler=sampler, seed=run))
                began = time.monotonic()
                p = pla.approximate(query, prefs, (r.sample.t, r.sample.y, r.sample.w))
                seconds = r.ledger.seconds + time.monotonic() - began
                out.append((sampler, qi, run, measures.mse(query, r.speech) / base, measures.mse(query, p.speech) / base, pla.raw_mse(query, p.approximation) / base, r.elapsed_s, seconds, p.violated))
    return spark.createDataFrame(out, "data string, query int, run int, planner_mse double, pla_mse double, pla_raw_mse double, planner_s double, pla_s double, violated boolean")


def meter(spark: SparkSession, sf_dir: str) -> Meter:
    """The paid service for hourly readings."""
    return Meter(spark, f"{sf_dir}/events.parquet", "ts", "value")


def metered_study(spark: SparkSession, sf_dir: str, iterations: tuple[int, ...] = (1, 3), runs: int = RUNS, prefs: Preferences = Preferences(), interval: tuple[D, D] = EVENTS_MONTH) -> DataFrame:
    """(sampler, iterations, run, scaled_mse, fee, calls): speeches about hourly
    readings that a paid service gives, each sampler with a ledger of its own.
    Full evaluation calls the service for every hour."""
    query = hourly_readings(spark, sf_dir, *interval)
    hours = [interval[0] + timedelta(hours=h) for h in range((interval[1] - interval[0]) // timedelta(hours=1))]
    bought = meter(spark, sf_dir)
    rows = bought.fetch(hours)
    points = spark.createDataFrame([(probes.from_micros(r["t"]), float(r["y"])) for r in rows], "t timestamp_ntz, y double")
    whole = SeriesQuery(points, "t", F.avg("y"), *interval, bucket="hour")
    base = measures.mse(query, baselines.full(whole, prefs))
    out = [("full", 0, 0, 1.0, measures.fee(bought.ledger), bought.ledger.probes)]
    for k in iterations:
        for run in range(runs):
            for sampler in ("uniform", "designed"):
                m = meter(spark, sf_dir)
                r = vocalize(query, prefs, Config(sampler=sampler, max_iterations=k, seed=run), fetch=m.fetch)
                out.append((sampler, k, run, measures.mse(query, r.speech) / base, measures.fee(m.ledger), m.ledger.probes))
    return spark.createDataFrame(out, "sampler string, iterations int, run int, scaled_mse double, fee double, calls bigint")


def metered_readings(spark: SparkSession, sf_dir: str, hours: list[D]) -> tuple[DataFrame, Meter]:
    m = meter(spark, sf_dir)
    return m.readings(hours), m


def listen_and_zoom(query: SeriesQuery, prefs: Preferences, depth: int = 2, config: Config | None = None) -> tuple[float, int]:
    """A scripted listener: hears a speech, trades on it, asks again about the
    piece with the largest change. (best gain, queries asked). The speech is
    planned on all data, or by the loop if config is given."""
    best, asked = 0.0, 0
    for _ in range(depth):
        try:
            v = baselines.full(query, prefs) if config is None else vocalize(query, prefs, config).speech
        except ValueError:
            break
        asked += 1
        gain = measures.gain_of(query, v).first()["gain"]
        best = max(best, gain or 0.0)
        steep = int(np.argmax([abs(i.y2 - i.y1) for i in v.instances]))
        query = v.zoom(steep, query)
        if micros(query.ub) - micros(query.lb) < 86_400_000_000:
            break
    return best, asked


def look_at_chart(query: SeriesQuery, k: int = 24) -> float:
    """A listener with a chart of k points: the best trade among those."""
    return _best_of([r["y"] for r in baselines.equispaced(query, k).orderBy("i").collect()])  # k rows


def hear_notes(query: SeriesQuery, k: int = 24, apart: float = 1.122) -> float:
    """A listener to k notes, who tells notes apart whose frequencies differ by
    `apart`, a whole tone: of the notes heard as lowest the first is bought, of
    those then heard as highest the last is sold."""
    rows = renderings.notes(query, k).orderBy("i").collect()  # k rows
    best, gain = 1.0, 0.0
    for i, low in enumerate(rows):
        for high in rows[i + 1 :]:
            if high["hz"] / low["hz"] >= best * apart:
                best, gain = high["hz"] / low["hz"], high["y"] - low["y"]
    return gain


def _best_of(values: list[float]) -> float:
    low, best = float("inf"), 0.0
    for y in values:
        best, low = max(best, y - low if low < float("inf") else 0.0), min(low, y)
    return best


def trading_study(spark: SparkSession, queries: dict[str, SeriesQuery], prefs: Preferences = Preferences(), runs: int = RUNS) -> DataFrame:
    """(series, way, gain, share, queries): the best trade possible and those of
    listeners to speech (on all data, and from the loop, means over runs), to
    notes, and with a chart."""
    rows = []
    for name, query in queries.items():
        top = measures.best_gain(query.points()).first()["gain"]
        heard = [listen_and_zoom(query, prefs, config=Config(seed=run)) for run in range(runs)]
        loop = float(np.mean([g for g, _ in heard])), float(np.mean([n for _, n in heard]))
        ways = (("optimum", top, 0.0), ("speech", *listen_and_zoom(query, prefs)), ("sampled speech", *loop), ("notes", hear_notes(query), 1.0), ("chart", look_at_chart(query), 1.0))
        rows += [(name, way, float(g), float(g) / top, float(n)) for way, g, n in ways]
    return spark.createDataFrame(rows, "series string, way string, gain double, share double, queries double")


def clustered(spark: SparkSession, query: SeriesQuery, path: str, unit: str = "month", files: int | None = None) -> SeriesQuery:
    """The query over a copy of its fact table that is clustered by time, whose
    folders a probe's range prunes."""
    layout.write_clustered(query.fact, query.time, path, unit, files)
    return replace(query, fact=spark.read.parquet(path), partition=layout.partition_of(query.time, unit))
