"""Piecewise linear approximation with free break times, and its speech."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from datetime import timedelta
from itertools import combinations

import numpy as np
from pyspark.sql import functions as F

from ..functions import numbers
from ..model import Config, Instance, Preferences, Vocalization, micros
from ..plans import grid as times
from ..sources.series import SeriesQuery
from . import atoms, probes

#: Bins of the interval in which break times are sought.
BINS = 48


@dataclass(frozen=True)
class Approximation:
    """Knots of a continuous line: shares of the interval, and values."""

    x: np.ndarray
    y: np.ndarray
    mse: float

    def predict(self, x: np.ndarray) -> np.ndarray:
        return np.interp(x, self.x, self.y)


def fit(x: np.ndarray, y: np.ndarray, k: int, w: np.ndarray | None = None, inner: float = 0.0) -> Approximation:
    """Least squares with k segments: all sets of k - 1 breaks among the bins'
    borders. x in [0, 1]; w weights; inner: squared error inside the points, if
    they are means of many."""
    w = np.ones(len(x)) if w is None else w
    marks = np.linspace(0, 1, BINS + 1)[1:-1]
    if len(x) < BINS:
        marks = np.unique((x[1:] + x[:-1]) / 2) if len(x) > 1 else marks[:1]
    marks = marks[(marks > 0) & (marks < 1)]
    root = np.sqrt(w)
    best = None
    for k_now in range(k, 0, -1):
        for breaks in combinations(marks, k_now - 1):
            a = np.stack([np.ones(len(x)), x, *(np.maximum(x - b, 0) for b in breaks)], 1)
            c, *_ = np.linalg.lstsq(a * root[:, None], y * root, rcond=None)
            err = float((w * (y - a @ c) ** 2).sum())
            if best is None or err < best[0] - 1e-12 * abs(best[0]):
                best = (err, breaks, c)
        if best is not None:
            break
    err, breaks, c = best
    knots = np.array([0.0, *breaks, 1.0])
    values = np.stack([np.ones(len(knots)), knots, *(np.maximum(knots - b, 0) for b in breaks)], 1) @ c
    return Approximation(knots, values, (err + inner) / max(w.sum(), 1e-300))


def fit_full(query: SeriesQuery, k: int) -> Approximation:
    """On the whole series: bins' moments in one scan, breaks on bin borders."""
    cuts = [query.lb + (query.ub - query.lb) * i / BINS for i in range(BINS + 1)]
    m = atoms.from_rows(atoms.moments(query, cuts).collect(), cuts)
    full = m.n > 0
    return fit(m.mean_x[full], m.mean_y[full], k, m.n[full], float((m.n * m.var_y).sum()))


def _say(t, with_year: bool) -> str:
    return times.spoken(t, "day", with_year)


def speak(a: Approximation, query: SeriesQuery, prefs: Preferences) -> Vocalization:
    """The approximation in the planner's words. Break times are arbitrary, so
    they are said to the day; values are rounded as everywhere."""
    span, out = query.ub - query.lb, []
    for x1, x2, y1, y2 in zip(a.x, a.x[1:], a.y, a.y[1:], strict=False):
        t1, t2 = query.lb + span * float(x1), query.lb + span * float(x2)
        r1, r2 = numbers.round_sig(float(y1), prefs.digits), numbers.round_sig(float(y2), prefs.digits)
        shape = "up" if r2 > r1 else "down" if r2 < r1 else "flat"
        said = f"climbs from {numbers.words(r1)} to {numbers.words(r2)}" if shape == "up" else f"drops from {numbers.words(r1)} to {numbers.words(r2)}" if shape == "down" else f"stays near {numbers.words(r1)}"
        unit = f" {prefs.unit}" if prefs.unit else ""
        text = f"From {_say(t1, True)} to {_say(t2 - timedelta(microseconds=1), True)}, {prefs.name} {said}{unit}. "
        out.append(Instance(shape, t1, t2, r1, r2, text, ((micros(t1), r1), (micros(t2), r2))))
    return Vocalization(tuple(out), 0.0, 0)


@dataclass(frozen=True)
class PlaResult:
    speech: Vocalization
    approximation: Approximation
    first_chars: int
    violated: bool


def approximate(query: SeriesQuery, prefs: Preferences, sample: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None) -> PlaResult:
    """Fits with as many segments as pieces are allowed, and with one less as
    long as the speech is too long. sample: times in microseconds, values and
    weights of a sample; without, the whole series."""
    k, first = prefs.max_pieces or 3, None
    while True:
        if sample is None:
            a = fit_full(query, k)
        else:
            t, y, w = sample
            x = (t - micros(query.lb)) / (micros(query.ub) - micros(query.lb))
            order = np.argsort(x)
            a = fit(x[order], y[order], k, w[order])
        speech = speak(a, query, prefs)
        first = speech.chars if first is None else first
        if prefs.max_chars is None or speech.chars <= prefs.max_chars or k == 1:
            return PlaResult(speech, a, first, prefs.max_chars is not None and first > prefs.max_chars)
        k -= 1


def raw_mse(query: SeriesQuery, a: Approximation) -> float:
    """Error of the unrounded approximation over the series."""
    x = atoms.place(F.col("t"), query.lb, query.ub)
    y = F.lit(None).cast("double")
    for x1, x2, y1, y2 in reversed(list(zip(a.x, a.x[1:], a.y, a.y[1:], strict=False))):
        line = F.lit(float(y1)) + F.lit(float((y2 - y1) / (x2 - x1))) * (x - F.lit(float(x1)))
        y = F.when(x <= F.lit(float(x2)), line).otherwise(y)
    return query.points().agg(F.avg(F.pow(F.col("y") - y, 2)).alias("m")).first()["m"]


def violation_rate(results: Sequence[PlaResult]) -> float:
    """Share of approximations whose first speech is too long."""
    return sum(r.violated for r in results) / len(results)


__all__ = ["Approximation", "Config", "PlaResult", "approximate", "fit", "fit_full", "probes", "raw_mse", "speak", "violation_rate"]
