"""The anytime loop: probe, resample, plan, choose the next probes."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from datetime import datetime, timedelta

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..functions.patterns import LIBRARY, Pattern
from ..model import Config, Preferences, Vocalization, micros
from ..plans.grid import floor_to, time_grid
from ..sources.series import SeriesQuery
from . import atoms, bootstrap, design, probes
from .planner import plan


@dataclass
class Sample:
    """Points fetched so far, on the driver: times in microseconds, values, weights."""

    t: np.ndarray = field(default_factory=lambda: np.zeros(0))
    y: np.ndarray = field(default_factory=lambda: np.zeros(0))
    w: np.ndarray = field(default_factory=lambda: np.zeros(0))
    seen: set = field(default_factory=set)

    def add(self, rows) -> None:
        self.t = np.concatenate([self.t, [r["t"] for r in rows]])
        self.y = np.concatenate([self.y, [r["y"] for r in rows]])
        self.w = np.concatenate([self.w, [r["weight"] for r in rows]])


@dataclass(frozen=True)
class Step:
    """The trace of one iteration, after its probes. Time outside probes is
    elapsed_s less probe_s."""

    iteration: int
    probes: int
    rows: int
    utility: float
    elapsed_s: float
    probe_s: float


@dataclass
class Result:
    speech: Vocalization
    steps: list[Step]
    sample: Sample
    ledger: probes.Ledger
    elapsed_s: float

    def trace_df(self, spark: SparkSession) -> DataFrame:
        rows = [tuple(vars(s).values()) for s in self.steps]
        return spark.createDataFrame(rows, "iteration int, probes int, rows int, utility double, elapsed_s double, probe_s double")


#: Evaluates a series at some times: rows with t in microseconds, y and weight.
Fetch = Callable[[Sequence[datetime]], list]


def _tick(query: SeriesQuery, t: datetime, width: timedelta) -> object:
    return floor_to(t, query.bucket) if query.bucket else micros(t) // max(1, width // timedelta(microseconds=1))


def _probe(query: SeriesQuery, sample: Sample, times: Sequence[datetime], config: Config, width: timedelta, ledger: probes.Ledger, fetch: Fetch | None = None) -> None:
    new = []
    for t in times:
        tick = _tick(query, t, width)
        if tick not in sample.seen:
            sample.seen.add(tick)
            new.append(t)
    if not new:
        return
    began = time.monotonic()
    rows = fetch(new) if fetch else probes.fetch_bounded(query, new, width, config.policy).collect()  # MAX_ROWS for each probe at most
    sample.add(rows)
    ledger.seconds += time.monotonic() - began
    ledger.probes += len(new)
    ledger.calls.append(len(new))
    ledger.jobs += 1
    ledger.rows += int(sum(r["weight"] for r in rows))


def _speak(sample: Sample, weight: np.ndarray, at, grid, unit, prefs, config, library) -> Vocalization:
    m = atoms.from_points(sample.t, sample.y, at, sample.w * weight)
    if config.lattice is None:  # one lattice for all resamples
        lo, hi = (float(sample.y.min()), float(sample.y.max())) if len(sample.y) else (0.0, 0.0)
        from dataclasses import replace

        from ..functions.numbers import lattice

        config = replace(config, lattice=tuple(lattice(lo, hi, prefs.digits, config.decades)))
    return plan(m, grid, unit, prefs, config, library)


def vocalize(query: SeriesQuery, prefs: Preferences, config: Config, library: Sequence[Pattern] = LIBRARY, fetch: Fetch | None = None) -> Result:
    """Starts from random probes. Each iteration resamples what has been seen,
    plans a speech for each resample and probes where these differ most, until
    the time or the number of iterations is used up; a last speech is planned
    on all that was seen. The time limit is looked at between iterations; by how
    much it was overrun shows in the result.

    With config.sampler 'uniform' times are drawn at random instead. Both
    samplers read `initial` (beta, unless set) new times first and beta new
    times in each iteration, as long as the interval has so many. `fetch`
    evaluates the query elsewhere, at a paid service for one."""
    if config.time_limit_s is None and config.max_iterations is None:
        raise ValueError("the loop needs a time limit or a number of iterations")
    began = time.monotonic()
    grid, unit = time_grid(query.lb, query.ub, config.grid_unit)
    at = atoms.cuts(grid, tuple(library))
    width = timedelta(seconds=config.width_s) if config.width_s else probes.default_width(query)
    sample, ledger, steps, drawn = Sample(), probes.Ledger(), [], 0

    def random(n: int, also: Sequence[datetime] = ()) -> list[datetime]:
        """n drawn times whose ticks are new, fewer only if these are hard to find."""
        nonlocal drawn
        out: list[datetime] = []
        known = {_tick(query, t, width) for t in also}
        for _ in range(100 * n):
            if len(out) == n:
                break
            t = probes.uniform_times(query.lb, query.ub, 1, config.seed, drawn)[0]
            drawn += 1
            tick = _tick(query, t, width)
            if tick not in sample.seen and tick not in known:
                known.add(tick)
                out.append(t)
        return out

    def designed() -> tuple[list[datetime], float]:
        """The next times, and how far apart they tell the speeches."""
        weights = bootstrap.resample(len(sample.t), config.nu, config.seed * 1000 + len(steps) + 1)
        speeches = [_speak(sample, w, at, grid, unit, prefs, config, library) for w in weights]
        options = design.candidates(speeches, config.sides)
        moment = {}
        for t, left in options:
            us = t - 1 if left else t
            us = us - width / timedelta(microseconds=1) + 1 if left and not query.bucket else us
            when = probes.from_micros(min(max(us, micros(query.lb)), micros(query.ub) - 1))
            if _tick(query, when, width) not in sample.seen:
                moment.setdefault((t, left), when)
        fresh = [c for c in options if c in moment]
        gap = design.gaps(speeches, fresh)
        wanted, ticks, picked = [], set(), []
        for i in design.greedy(gap, len(fresh)) if fresh else []:  # two options may be of one tick
            tick = _tick(query, moment[fresh[i]], width)
            if tick not in ticks and len(wanted) < config.beta:
                ticks.add(tick)
                wanted.append(moment[fresh[i]])
                picked.append(i)
        return wanted, design.utility(gap, picked)

    _probe(query, sample, random(config.beta if config.initial is None else config.initial), config, width, ledger, fetch)
    for _ in range(50):
        if len(sample.t):
            break
        _probe(query, sample, random(config.beta), config, width, ledger, fetch)
    else:
        raise ValueError("no probe met a point of the series")

    def over() -> bool:
        late = config.time_limit_s is not None and time.monotonic() - began >= config.time_limit_s
        return late or (config.max_iterations is not None and len(steps) >= config.max_iterations)

    while not over():
        wanted, value = designed() if config.sampler == "designed" else ([], 0.0)
        alike = config.stop_when_equal and config.sampler == "designed" and value == 0.0
        if not alike:
            wanted += random(config.beta - len(wanted), wanted)
            _probe(query, sample, wanted, config, width, ledger, fetch)
        steps.append(Step(len(steps) + 1, ledger.probes, ledger.rows, value, time.monotonic() - began, ledger.seconds))
        if alike:
            break
    speech = _speak(sample, np.ones(len(sample.t)), at, grid, unit, prefs, config, library)
    return Result(speech, steps, sample, ledger, time.monotonic() - began)
