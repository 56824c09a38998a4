"""The best instance of a shape over a range of cells, from moments."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from datetime import datetime, timedelta

import numpy as np

from ..functions import numbers
from ..functions.patterns import Pattern
from ..model import Config, Instance, Preferences, micros
from ..plans import grid as times
from .atoms import Moments

#: Errors closer than this share of the series' own spread are alike.
ALIKE = 1e-9


@dataclass(frozen=True)
class Fragment:
    """A speech over cells s to e: its costs and its instances."""

    err: float
    chars: int
    pieces: int
    instances: tuple[Instance, ...]

    @property
    def text(self) -> str:
        return "".join(i.text for i in self.instances)

    @property
    def rank(self) -> tuple:
        return self.err, self.pieces, self.chars, self.text


class Fitter:
    """Sums over any range of atoms in constant time, and instances from them.

    Values are taken about the mean of the series, so that squares of large
    values do not cancel."""

    def __init__(self, m: Moments, grid: Sequence[datetime], unit: str, library: Sequence[Pattern], prefs: Preferences, config: Config):
        self.m, self.grid, self.unit, self.library, self.prefs, self.config = m, list(grid), unit, tuple(library), prefs, config
        self.centre = float((m.n * m.mean_y).sum() / m.total) if m.total else 0.0
        z = m.mean_y - self.centre
        columns = (m.n, m.n * m.mean_x, m.n * (m.var_x + m.mean_x**2), m.n * z, m.n * (m.var_y + z**2), m.n * (m.cov_xy + m.mean_x * z))
        self.sums = np.concatenate([np.zeros((6, 1)), np.cumsum(np.stack(columns), axis=1)], axis=1)
        self.at = {t: i for i, t in enumerate(m.at)}
        self.x = m.x
        self.spread = max(float(self.sums[4, -1]), 1e-9 * (1.0 + self.centre**2) * max(m.total, 1.0))
        lo, hi = m.value_range()
        self.values = np.array(config.lattice if config.lattice is not None else numbers.lattice(lo, hi, prefs.digits, config.decades))
        self.said = [numbers.words(v) for v in self.values]
        self.length = np.array([len(w) for w in self.said])
        self.years = times.spans_years(self.grid)

    def range_sums(self, a: datetime, b: datetime) -> np.ndarray:
        return self.sums[:, self.at[b]] - self.sums[:, self.at[a]]

    def shape_sums(self, p: Pattern, s: int, e: int) -> np.ndarray:
        """n, sum of z, z², f, f², f·z over the points of cells s to e."""
        a, b = self.grid[s], self.grid[e]
        total = np.zeros(6)
        span = (b - a) // timedelta(microseconds=1)
        bend = lambda u: b if u == 1 else a + timedelta(microseconds=round(span * u))
        xa, xb = self.x[self.at[a]], self.x[self.at[b]]
        for (u0, v0), (u1, v1) in zip(p.knots, p.knots[1:], strict=False):
            if u0 == u1:  # a jump holds no points
                continue
            lo, hi = bend(u0), bend(u1)
            n, sx, sxx, sz, szz, sxz = self.range_sums(lo, hi)
            slope = (v1 - v0) / ((u1 - u0) * (xb - xa))
            base = v0 - slope * (xa + u0 * (xb - xa))
            total += (n, sz, szz, base * n + slope * sx, base * base * n + 2 * base * slope * sx + slope * slope * sxx, base * sz + slope * sxz)
        return total

    def distinct(self, s: int, e: int) -> int:
        """A lower bound on the number of distinct times: 3 if it cannot be told
        from the moments that there are fewer."""
        a, b = self.at[self.grid[s]], self.at[self.grid[e]]
        n, v = self.m.n[a:b], self.m.var_x[a:b]
        each = np.where(n > 0, np.where(v > 1e-18, np.minimum(n, 3), 1), 0)
        return int(min(3, each.sum()))

    def error(self, q: np.ndarray, y1: np.ndarray, y2: np.ndarray) -> np.ndarray:
        n, sz, szz, sf, sff, sfz = q
        a, b = y1 - self.centre, y2 - y1
        return np.maximum(szz - 2 * a * sz - 2 * b * sfz + n * a * a + 2 * a * b * sf + b * b * sff, 0.0)

    def words_for(self, p: Pattern, s: int, e: int, i: int, j: int) -> str:
        shape = p.template.format(y1=self.said[i], y2=self.said[j])
        unit = f" {self.prefs.unit}" if self.prefs.unit else ""
        return f"{self.phrase(s, e)}{self.prefs.name} {shape}{unit}. "

    def phrase(self, s: int, e: int) -> str:
        return times.phrase(self.grid[s], self.grid[e], self.unit, self.years, self.grid[e - 1])

    def instance(self, p: Pattern, s: int, e: int, i: int, j: int, err: float) -> Fragment:
        a, b = micros(self.grid[s]), micros(self.grid[e])
        y1, y2 = float(self.values[i]), float(self.values[j])
        knots = tuple((a + u * (b - a), y1 + (y2 - y1) * v) for u, v in p.knots)
        text = self.words_for(p, s, e, i, j)
        return Fragment(float(err), len(text), 1, (Instance(p.name, self.grid[s], self.grid[e], y1, y2, text, knots),))

    def instantiate(self, p: Pattern, s: int, e: int) -> list[Fragment]:
        """The instances of a shape over cells s to e: the best one, or with
        keep='pareto' all that are best for their length. None where there are
        too few points."""
        if self.distinct(s, e) < min(p.least, 3):
            return []
        q = self.shape_sums(p, s, e)
        k = len(self.values)
        if self.config.fit == "range" and p.rises:
            pairs = self._range_pair(p, s, e)
        elif p.rises == 0:
            pairs = np.stack([np.arange(k)] * 2, 1)
        else:
            i, j = np.divmod(np.arange(k * k), k)
            up = self.values[j] > self.values[i]
            down = self.values[j] < self.values[i]
            pairs = np.stack([i, j], 1)[up if p.rises > 0 else down]
        if not len(pairs):
            return []
        i, j = pairs[:, 0], pairs[:, 1]
        err = self.error(q, self.values[i], self.values[j])
        said = np.zeros(len(i), int)
        for name, idx in (("{y1}", i), ("{y2}", j)):
            said += self.length[idx] * (name in p.template)
        rounded = np.round(err / (self.spread * ALIKE))
        order = np.lexsort((np.abs(self.values[j]), np.abs(self.values[i]), said, rounded))
        best = order[0]
        if p.rises and self.config.min_slope_gain and not self._slope_pays(q, err[best]):
            return []
        if self.config.keep == "best":
            return [self.instance(p, s, e, i[best], j[best], err[best])]
        out, shortest = [], 1 << 30
        for c in order:
            if said[c] < shortest:
                shortest = said[c]
                out.append(self.instance(p, s, e, i[c], j[c], err[c]))
        return out

    def _slope_pays(self, q: np.ndarray, err: float) -> bool:
        n, sz, szz, *_ = q
        flat = szz - sz * sz / n if n else 0.0
        return err <= (1 - self.config.min_slope_gain) * flat

    def _range_pair(self, p: Pattern, s: int, e: int) -> np.ndarray:
        """The least and the greatest value of the range, rounded: the cheap fit."""
        lo, hi = self.bounds(s, e)
        near = lambda v: int(np.abs(self.values - v).argmin())
        lo, hi = near(lo), near(hi)
        if lo == hi:
            return np.zeros((0, 2), int)
        return np.array([[lo, hi] if p.rises > 0 else [hi, lo]])

    def bounds(self, s: int, e: int) -> tuple[float, float]:
        """The least and the greatest value over cells s to e."""
        a, b = self.at[self.grid[s]], self.at[self.grid[e]]
        some = self.m.n[a:b] > 0
        return float(self.m.low[a:b][some].min()), float(self.m.high[a:b][some].max())

    def singles(self) -> dict[tuple[int, int], list[Fragment]]:
        g = len(self.grid) - 1
        return {(s, e): [f for p in self.library for f in self.instantiate(p, s, e)] for s in range(g) for e in range(s + 1, g + 1)}


Singles = dict[tuple[int, int], list[Fragment]]
