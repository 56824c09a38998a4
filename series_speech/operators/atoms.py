"""Mergeable moments of a series between consecutive cuts.

All shapes are linear between the grid's borders and the places where a shape
may bend. Counts, means, variances and the covariance of time and value in
these atoms are therefore all that is needed to score any speech: one partial
and final aggregation, whose result has as many rows as there are atoms.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from datetime import datetime, timedelta

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import LIBRARY, Pattern, breaks
from ..model import micros
from ..plans.rewrite import literal
from ..sources.series import SeriesQuery

COLUMNS = ("n", "mean_x", "mean_y", "var_x", "var_y", "cov_xy")


def cuts(grid: Sequence[datetime], library: tuple[Pattern, ...] = LIBRARY) -> list[datetime]:
    """Borders and every place at which a shape over some cells may bend."""
    out = set(grid)
    for u in breaks(library):
        for i in range(len(grid)):
            for j in range(i + 1, len(grid)):
                span = (grid[j] - grid[i]) // timedelta(microseconds=1)
                out.add(grid[i] + timedelta(microseconds=round(span * u)))
    return sorted(out)


def assign(t: Column, at: Sequence[datetime]) -> Column:
    """Number of the atom [at[i], at[i + 1]) of a time, by a balanced tree of
    comparisons that stays in generated code."""

    def tree(lo: int, hi: int) -> Column:
        if hi - lo == 1:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(t < literal(at[mid]), tree(lo, mid)).otherwise(tree(mid, hi))

    return tree(0, len(at) - 1)


#: Above so many atoms the tree gives way to a look-up among sorted borders.
TREE_ATOMS = 400


def place(t: Column, lb: datetime, ub: datetime) -> Column:
    """A time as a share of the interval."""
    us = (F.unix_micros(t.cast("timestamp")) - F.unix_micros(literal(lb).cast("timestamp"))).cast("double")
    return us / F.lit(float(micros(ub) - micros(lb)))


def moments(query: SeriesQuery, at: Sequence[datetime], salt: int = 0) -> DataFrame:
    """(keys, atom, n, mean_x, mean_y, var_x, var_y, cov_xy, min_y, max_y) of the series.

    x is the share of [at[0], at[-1]). With `salt`, rows of a hot key are first
    aggregated apart and the parts merged, in two steps."""
    points = query.points()
    if len(at) - 1 <= TREE_ATOMS:
        atom = assign(F.col("t"), at)
    else:
        marks = F.array(*[literal(t) for t in at[1:-1]])
        atom = F.size(F.filter(marks, lambda m: m <= F.col("t")))
    rows = points.select(*query.by, atom.alias("atom"), place(F.col("t"), at[0], at[-1]).alias("x"), "y")
    keys = [*query.by, "atom"]
    own = [
        F.count(F.lit(1)).alias("n"), F.avg("x").alias("mean_x"), F.avg("y").alias("mean_y"), F.var_pop("x").alias("var_x"),
        F.var_pop("y").alias("var_y"), F.covar_pop("x", "y").alias("cov_xy"), F.min("y").alias("min_y"), F.max("y").alias("max_y"),
    ]
    if not salt:
        return rows.groupBy(*keys).agg(*own)
    parts = rows.groupBy(*keys, F.pmod(F.xxhash64("x", "y"), F.lit(salt)).alias("_salt")).agg(*own)
    return merge(parts, keys)


def merge(parts: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Moments of the union of parts, from weighted means and the parts' own
    centred moments."""
    n = F.col("n")
    total = F.sum("n")
    mean = lambda c: F.sum(n * F.col(c)) / total
    wide = parts.groupBy(*keys).agg(total.cast("bigint").alias("n"), mean("mean_x").alias("mean_x"), mean("mean_y").alias("mean_y"), F.min("min_y").alias("min_y"), F.max("max_y").alias("max_y"))
    back = parts.alias("p").join(wide.select(*keys, F.col("mean_x").alias("_mx"), F.col("mean_y").alias("_my")), list(keys))
    dx, dy = F.col("mean_x") - F.col("_mx"), F.col("mean_y") - F.col("_my")
    spread = back.groupBy(*keys).agg(
        (F.sum(n * (F.col("var_x") + dx * dx)) / total).alias("var_x"), (F.sum(n * (F.col("var_y") + dy * dy)) / total).alias("var_y"),
        (F.sum(n * (F.col("cov_xy") + dx * dy)) / total).alias("cov_xy"),
    )
    return wide.join(spread, list(keys))


@dataclass
class Moments:
    """Moments of all atoms on the driver; arrays over atoms."""

    at: list[datetime]
    n: np.ndarray
    mean_x: np.ndarray
    mean_y: np.ndarray
    var_x: np.ndarray
    var_y: np.ndarray
    cov_xy: np.ndarray
    low: np.ndarray
    high: np.ndarray

    @property
    def total(self) -> float:
        return float(self.n.sum())

    @property
    def x(self) -> np.ndarray:
        """Cuts as shares of the interval."""
        a = np.array([micros(t) for t in self.at], float)
        return (a - a[0]) / (a[-1] - a[0])

    def value_range(self) -> tuple[float, float]:
        """The smallest and the largest value of the series."""
        some = self.n > 0
        return (float(self.low[some].min()), float(self.high[some].max())) if some.any() else (0.0, 0.0)


def from_rows(rows, at: Sequence[datetime]) -> Moments:
    """From collected rows of `moments`; atoms without points are empty."""
    m = {c: np.zeros(len(at) - 1) for c in (*COLUMNS, "min_y", "max_y")}
    for r in rows:
        for c in m:
            m[c][r["atom"]] = r[c]
    low, high = m.pop("min_y"), m.pop("max_y")
    return Moments(list(at), **m, low=low, high=high)


def from_points(t: np.ndarray, y: np.ndarray, at: Sequence[datetime], weight: np.ndarray | None = None) -> Moments:
    """From points on the driver: times in microseconds, values, weights."""
    t, y = np.asarray(t, float), np.asarray(y, float)
    w = np.ones(len(t)) if weight is None else np.asarray(weight, float)
    marks = np.array([micros(c) for c in at], float)
    x = (t - marks[0]) / (marks[-1] - marks[0])
    k = np.clip(np.searchsorted(marks, t, "right") - 1, 0, len(at) - 2)
    add = lambda v: np.bincount(k, v, len(at) - 1)
    n = add(w)
    safe = np.where(n > 0, n, 1)
    mx, my = add(w * x) / safe, add(w * y) / safe
    dx, dy = x - mx[k], y - my[k]
    low, high = np.full(len(at) - 1, np.inf), np.full(len(at) - 1, -np.inf)
    np.minimum.at(low, k[w > 0], y[w > 0])
    np.maximum.at(high, k[w > 0], y[w > 0])
    low, high = np.where(n > 0, low, 0.0), np.where(n > 0, high, 0.0)
    return Moments(list(at), n, mx, my, add(w * dx * dx) / safe, add(w * dy * dy) / safe, add(w * dx * dy) / safe, low, high)


def union(a: Moments, b: Moments) -> Moments:
    """Moments of two sets of points over the same cuts, taken together."""
    n = a.n + b.n
    safe = np.where(n > 0, n, 1)
    mix = lambda p, q: (a.n * p + b.n * q) / safe
    mx, my = mix(a.mean_x, b.mean_x), mix(a.mean_y, b.mean_y)
    (ax, ay), (bx, by) = (a.mean_x - mx, a.mean_y - my), (b.mean_x - mx, b.mean_y - my)
    low = np.where(a.n > 0, np.where(b.n > 0, np.minimum(a.low, b.low), a.low), b.low)
    high = np.where(a.n > 0, np.where(b.n > 0, np.maximum(a.high, b.high), a.high), b.high)
    var_x, var_y = mix(a.var_x + ax * ax, b.var_x + bx * bx), mix(a.var_y + ay * ay, b.var_y + by * by)
    return Moments(list(a.at), n, mx, my, var_x, var_y, mix(a.cov_xy + ax * ay, b.cov_xy + bx * by), low, high)


def collect(query: SeriesQuery, at: Sequence[datetime]) -> Moments:
    return from_rows(moments(query, at).collect(), at)  # a row for each atom
