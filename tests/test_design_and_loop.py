from collections import defaultdict
from datetime import datetime as D
from datetime import timedelta

import numpy as np
import pytest
from pyspark.sql import functions as F

from series_speech import workloads as w
from series_speech.functions.patterns import EXTENDED, LIBRARY
from series_speech.model import Config, Preferences, micros
from series_speech.operators import atoms, baselines, bootstrap, design, measures, pla, probes
from series_speech.operators.fit import Fitter
from series_speech.operators.loop import vocalize
from series_speech.plans import rewrite
from series_speech.queries import fixed_speech
from series_speech.sources import layout
from series_speech.sources.series import SeriesQuery

A, B = D(1997, 1, 1), D(1998, 1, 1)


def random_speech(seed):
    r = np.random.default_rng(seed)
    ends = [A, *(A + (B - A) * float(x) for x in sorted(r.uniform(0.05, 0.95, 2))), B]
    return fixed_speech([(a, float(r.integers(0, 10)), b, float(r.integers(0, 10))) for a, b in zip(ends, ends[1:])])


@pytest.mark.parametrize("seed", range(20))
def test_largest_gap_is_at_a_candidate(seed):
    pair = [random_speech(seed), random_speech(seed + 100)]
    c = design.candidates(pair)
    at_candidates = design.gaps(pair, c).max()
    t = np.linspace(micros(A), micros(B) - 1, 4001)
    assert np.abs(pair[0].predict(t) - pair[1].predict(t)).max() <= at_candidates + 1e-6


def test_jump_needs_both_sides():
    half = A + (B - A) / 2
    up = fixed_speech([(A, 0.0, half, 10.0), (half, 0.0, B, 0.0)])
    flat = fixed_speech([(A, 0.0, B, 0.0)])
    assert design.gaps([up, flat], design.candidates([up, flat], sides=False)).max() == 0
    assert design.gaps([up, flat], design.candidates([up, flat])).max() == pytest.approx(10)


@pytest.mark.parametrize("seed", range(10))
def test_greedy_is_near_the_best_set(seed):
    gap = np.random.default_rng(seed).random((10, 9))
    best = design.exhaustive(gap, 3)[1]
    assert design.utility(gap, design.greedy(gap, 3)) >= (1 - 1 / np.e) * best
    s, big = [0, 1], [0, 1, 2, 3]
    assert design.utility(gap, big) >= design.utility(gap, s) >= 0
    gain = lambda base: design.utility(gap, [*base, 5]) - design.utility(gap, base)
    assert gain(s) >= gain(big) - 1e-12


def test_complementary_pair_beats_redundant_pair():
    """Rows: pairs of speeches; columns: April, May, December."""
    gap = np.array([[9.0, 5, 0], [6, 8, 0], [1, 1, 7]])
    assert design.utility(gap, [0, 2]) > design.utility(gap, [0, 1])
    assert sorted(design.greedy(gap, 2)) == [0, 2]


def test_resamples():
    weights = bootstrap.resample(30, 5, 1)
    assert weights.shape == (5, 30) and (weights.sum(axis=1) == 30).all()


def test_bounds_reach_the_scan(spark, small):
    q = w.daily_shipments(spark, small).restrict([(D(1997, 2, 3, 5), D(1997, 2, 3, 6))])
    plan = q.points()._jdf.queryExecution().executedPlan().toString()
    pushed = [line for line in plan.split("\n") if "PushedFilters" in line][0]
    assert "GreaterThanOrEqual(l_shipdate,1997-02-03T00:00)" in pushed and "LessThan(l_shipdate,1997" in pushed
    assert "ReadSchema: struct<l_shipdate:timestamp_ntz>" in plan


def test_ranges():
    merged = rewrite.merge_ranges([(D(2024, 1, 2), D(2024, 1, 4)), (D(2024, 1, 1), D(2024, 1, 2)), (D(2024, 1, 6), D(2024, 1, 7))])
    assert merged == [(D(2024, 1, 1), D(2024, 1, 4)), (D(2024, 1, 6), D(2024, 1, 7))]
    assert rewrite.invert_bucket_bounds([(D(2024, 1, 1, 5), D(2024, 1, 3))], "day") == [(D(2024, 1, 2), D(2024, 1, 3))]


def test_clustered_copy_prunes_folders(spark, small, tmp_path):
    events = w.table(spark, small, "events")
    layout.write_clustered(events, "ts", f"file://{tmp_path}/e", "day", 4)
    copy = spark.read.parquet(f"file://{tmp_path}/e")
    assert copy.count() == events.count()
    q = SeriesQuery(copy, "ts", F.col("value"), *w.EVENTS_MONTH, partition=layout.partition_of("ts", "day"))
    probe = q.restrict([(D(2024, 1, 5), D(2024, 1, 5, 2))])
    plan = probe.points()._jdf.queryExecution().executedPlan().toString()
    assert "ts_day" in plan.split("PartitionFilters")[1][:200]
    plain = w.event_ticks(spark, small).restrict([(D(2024, 1, 5), D(2024, 1, 5, 2))])
    assert probe.points().count() == plain.points().count()


def test_predict_column_is_predict(spark, small):
    q = w.daily_orders(spark, small)
    v = baselines.full(q, Preferences(), Config(lattice=w.SMALL_LATTICE))
    assert measures.mse(q, v) == pytest.approx(v.mse, rel=1e-9)


def test_planted_curve_is_found_and_sampling_ranks(spark, small):
    clean = w.planted(spark, small)
    v = baselines.full(clean, Preferences())
    assert [i.pattern for i in v.instances] == ["up", "peak", "down"] and v.mse < 1e-6
    q = w.planted(spark, small.replace("0.001", "0.01"), 60.0)
    points = q.points().persist()
    q = SeriesQuery(points, "t", F.avg("y"), q.lb, q.ub, bucket="day")
    base = measures.mse(q, baselines.full(q, Preferences()))
    scaled = {}
    for sampler in ("uniform", "designed"):
        runs = [vocalize(q, Preferences(), Config(sampler=sampler, max_iterations=8, seed=s)) for s in range(6)]
        scaled[sampler] = np.mean([measures.mse(q, r.speech) / base for r in runs])
    points.unpersist()
    assert scaled["designed"] >= 1 - 1e-9 and scaled["uniform"] >= 1 - 1e-9
    assert scaled["designed"] <= scaled["uniform"]


def test_loop_limits(spark, small):
    q = w.planted(spark, small, 60.0)
    r = vocalize(q, Preferences(), Config(max_iterations=2, seed=3))
    assert len(r.steps) == 2 and set(r.ledger.calls) == {3} and len(r.ledger.calls) >= 3 and r.speech.pieces >= 1
    assert vocalize(q, Preferences(), Config(max_iterations=None, time_limit_s=0.0)).steps == []
    flat = w.daily_orders(spark, small)
    assert vocalize(flat, Preferences(), Config(max_iterations=8, stop_when_equal=True, nu=1)).steps[-1].iteration == 1
    with pytest.raises(ValueError):
        vocalize(q, Preferences(), Config(max_iterations=None))


def test_samplers_read_alike_and_every_round_probes(spark, small):
    """Designed probes are read in each round, the first one too; both samplers
    read the same number of ticks."""
    q = w.planted(spark, small.replace("0.001", "0.01"), 60.0)
    for rounds in (1, 4):
        designed, uniform = (vocalize(q, Preferences(), Config(sampler=s, max_iterations=rounds, seed=2)) for s in ("designed", "uniform"))
        assert designed.ledger.calls == uniform.ledger.calls == [3] * (rounds + 1)
        assert set(designed.sample.t) != set(uniform.sample.t) and designed.steps[0].utility > 0
    assert baselines.one_shot(q, Preferences(), Config(), 10).ledger.calls == [10]


def test_listeners_and_fees(spark, small):
    runs = w.metered_study(spark, small, (1,), 1, interval=(D(2024, 1, 2), D(2024, 1, 5))).collect()
    calls = {r["sampler"]: r["calls"] for r in runs}
    assert calls["full"] == 72 and calls["uniform"] == calls["designed"] and calls["designed"] in (6, 9)
    assert all(r["fee"] == pytest.approx(r["calls"] * measures.FEE_PER_CALL) for r in runs)
    found = {r["way"]: r["share"] for r in w.trading_study(spark, {"r": w.running_revenue(spark, small)}, runs=2).collect()}
    assert found["optimum"] == 1.0 and all(0 <= x <= 1 + 1e-9 for x in found.values()) and set(found) == {"optimum", "speech", "sampled speech", "notes", "chart"}


def test_range_fit_uses_the_values_of_an_atom(spark):
    rows = [(D(1997, 1, 1 + i % 28, i // 28), 50.0 if i == 300 else 1.0 + i / 400) for i in range(400)]
    q = SeriesQuery(spark.createDataFrame(rows, "t timestamp_ntz, y double"), "t", F.col("y"), D(1997, 1, 1), D(1997, 2, 1))
    grid = [q.lb, q.ub]
    f = Fitter(atoms.collect(q, atoms.cuts(grid)), grid, "month", LIBRARY, Preferences(), Config(fit="range", lattice=w.SMALL_LATTICE))
    assert f.bounds(0, 1) == (1.0, 50.0)
    assert [(i.y1, i.y2) for x in f.instantiate(LIBRARY[0], 0, 1) for i in x.instances] == [(1.0, 50.0)]


def test_step_shape(spark):
    rows = [(D(1997, 1 + k // 28, 1 + k % 28), 2.0 if (D(1997, 1 + k // 28, 1 + k % 28) - A).days < 181 else 8.0) for k in range(336)]
    q = SeriesQuery(spark.createDataFrame(rows, "t timestamp_ntz, y double"), "t", F.col("y"), A, D(1997, 12, 29))
    v = baselines.full(q, Preferences(max_pieces=1), Config(lattice=w.SMALL_LATTICE, grid_unit="month"), EXTENDED)
    assert [(i.pattern, i.y1, i.y2) for i in v.instances] == [("step", 2.0, 8.0)]
    assert measures.mse(q, v) == pytest.approx(v.mse, rel=1e-9, abs=1e-9) and v.mse < 1.0


def test_many_probe_windows(spark, small):
    q = w.event_ticks(spark, small)
    times = probes.equispaced_times(q.lb, q.ub, 1000)
    got = {r["probe"]: r["n"] for r in probes.fetch(q, times, timedelta(minutes=30)).groupBy("probe").agg(F.count("*").alias("n")).collect()}
    want = defaultdict(int)
    for r in q.points().collect():
        for k, t in enumerate(times):
            if t <= r["t"] < t + timedelta(minutes=30):
                want[k] += 1
                break
    assert got == dict(want)


def test_approximation_recovers_knots(spark, small):
    q = w.planted(spark, small)
    x = np.linspace(0, 1, 400)
    y = np.interp(x, [0, 0.25, 0.75, 1], [0, 10, 2, 8])
    a = pla.fit(x, y, 3)
    assert a.mse < 1e-3 and np.allclose(a.predict(x), y, atol=0.3)
    p = pla.approximate(q, Preferences())
    assert p.violated and p.speech.chars <= 300
    assert measures.mse(q, p.speech) >= measures.mse(q, baselines.full(q, Preferences()))


def test_metered_reads_do_not_leak(spark, small):
    hours = [D(2024, 1, 2, h) for h in range(3)]
    first, meter = w.metered_readings(spark, small, hours)
    assert first.count() == 3
    assert meter.readings([D(2024, 1, 3)]).count() == 1 and first.count() == 3
    assert meter.ledger.probes == 4 and measures.fee(meter.ledger) == pytest.approx(0.0004)


def test_best_trade(spark):
    rows = [(D(2024, 1, 1 + i // 3, i % 3), float(y)) for i, y in enumerate([5, 9, 1, 7, 2, 8, 3, 3, 4])]
    points = spark.createDataFrame(rows, "t timestamp_ntz, y double")
    assert measures.best_gain(points).first()["gain"] == 7.0


def test_nulls_and_nan_are_no_points(spark):
    rows = [(D(1997, 1, 2), 1.0), (D(1997, 1, 3), None), (D(1997, 1, 4), float("nan")), (None, 3.0)]
    q = SeriesQuery(spark.createDataFrame(rows, "t timestamp_ntz, y double"), "t", F.col("y"), A, B).check()
    assert q.points().count() == 1
    assert baselines.full(q, Preferences()).text.startswith("From January to December")


def test_zoom_and_windows(spark, small):
    q = w.event_ticks(spark, small)
    v = baselines.full(q, Preferences())
    z = v.zoom(0, q)
    assert (z.lb, z.ub) == (v.instances[0].x1, v.instances[0].x2)
    a, b = probes.windows(q, [w.EVENTS_MONTH[1] - timedelta(minutes=1)], timedelta(hours=1))[0]
    assert b == w.EVENTS_MONTH[1] and b - a == timedelta(hours=1)


def test_stream_of_late_files_equals_batch(spark, small, tmp_path):
    from series_speech.operators import atoms
    from series_speech.queries import GRID_EVENTS
    from series_speech.streaming import live

    events = w.table(spark, small, "events").repartition(3, "event_type")
    events.write.parquet(f"file://{tmp_path}/s")
    stream = live.read_events(spark, f"file://{tmp_path}/s", events.schema, max_files=1, late="60 days")
    found = {r["atom"]: r for r in live.drain(live.live_moments(stream, "value", GRID_EVENTS), "complete").collect()}
    for r in atoms.moments(w.event_ticks(spark, small), GRID_EVENTS).collect():
        assert found[r["atom"]]["n"] == r["n"] and found[r["atom"]]["var_y"] == pytest.approx(r["var_y"], rel=1e-9)


def test_update_mode_keeps_the_last_row_of_each_key(spark, small, tmp_path):
    """Windows that several batches change: the rows of the last batch count."""
    from series_speech.streaming import live

    events = spark.read.parquet(f"{small}/events.parquet")
    events.repartition(4).write.parquet(f"file://{tmp_path}/s")
    stream = live.read_events(spark, f"file://{tmp_path}/s", events.schema, max_files=1, late="60 days")
    got = {r["start"]: r["n"] for r in live.latest(live.tumbling(stream), ["start"]).collect()}
    want = {r["day"]: r["count"] for r in events.groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).count().collect()}
    assert got == want


def test_rate_source_on_the_console(spark):
    from series_speech.streaming import live

    query = live.show(live.read_rate(spark, 5), "append")
    try:
        for _ in range(60):  # a rate source never runs dry, so wait for a batch and not for all
            if query.lastProgress is not None:
                break
            query.awaitTermination(1)
        assert query.lastProgress is not None and query.exception() is None
    finally:
        query.stop()
