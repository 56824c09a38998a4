"""What the anytime loop is compared with."""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import replace
from datetime import timedelta

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import LIBRARY, Pattern
from ..model import Config, Preferences, Vocalization
from ..plans.grid import time_grid
from ..sources.series import SeriesQuery
from . import atoms, probes
from .loop import Result, vocalize
from .planner import plan


def full(query: SeriesQuery, prefs: Preferences, config: Config = Config(), library: Sequence[Pattern] = LIBRARY) -> Vocalization:
    """The whole series, as moments: one scan, no row leaves the executors."""
    grid, unit = time_grid(query.lb, query.ub, config.grid_unit)
    m = atoms.collect(query, atoms.cuts(grid, tuple(library)))
    if not m.total:
        raise ValueError("the series has no points")
    return plan(m, grid, unit, prefs, config, library)


def timed_full(query: SeriesQuery, prefs: Preferences, config: Config = Config()) -> tuple[Vocalization, float]:
    began = time.monotonic()
    return full(query, prefs, config), time.monotonic() - began


def uniform(query: SeriesQuery, prefs: Preferences, config: Config) -> Result:
    """Random times of the interval, as many in each iteration as the loop reads."""
    return vocalize(query, prefs, replace(config, sampler="uniform"))


def one_shot(query: SeriesQuery, prefs: Preferences, config: Config, n: int = 10) -> Result:
    """All samples at once."""
    return vocalize(query, prefs, replace(config, sampler="uniform", initial=n, max_iterations=0))


def by_rows(query: SeriesQuery, share: float, seed: int) -> DataFrame:
    """A share of the series' rows. It reads every block, unlike probes."""
    return query.points().sample(fraction=share, seed=seed)


def equispaced(query: SeriesQuery, k: int, width: timedelta | None = None) -> DataFrame:
    """(i, t, y): the series at k equally spaced times: a bucket's value, or
    the first point at or after the time; no row where there is none."""
    times = probes.equispaced_times(query.lb, query.ub, k)
    return probes.fetch(query, times, width or (query.ub - query.lb) / (2 * k), policy="asof").select(F.col("probe").alias("i"), "t", "y")
