"""Plain records: limits, settings, pieces of speech and whole speeches."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from datetime import datetime

import numpy as np
from pyspark.sql import DataFrame, SparkSession


class NoAdmissibleSpeech(ValueError):
    """No speech meets the limits, not even one piece over the whole range."""


@dataclass(frozen=True)
class Preferences:
    """Upper bounds on speech and how values are said. None switches a bound off."""

    max_chars: int | None = 300
    max_pieces: int | None = 3
    digits: int = 1
    name: str = "the value"
    unit: str = ""


@dataclass(frozen=True)
class Config:
    """Settings of the anytime loop and of fitting."""

    nu: int = 5
    beta: int = 3
    initial: int | None = None
    time_limit_s: float | None = None
    max_iterations: int | None = 3
    seed: int = 0
    method: str = "prefix"
    fit: str = "lattice"
    keep: str = "best"
    lattice: tuple[float, ...] | None = None
    decades: int = 3
    min_slope_gain: float = 0.0
    sides: bool = True
    policy: str = "window"
    width_s: float | None = None
    stop_when_equal: bool = False
    sampler: str = "designed"
    grid_unit: str = "auto"


@dataclass(frozen=True)
class Instance:
    """A shape laid over a time range and a value range, with its words.
    knots: (time in microseconds, value), in order."""

    pattern: str
    x1: datetime
    x2: datetime
    y1: float
    y2: float
    text: str
    knots: tuple[tuple[float, float], ...] = field(repr=False, default=())


def micros(t: datetime) -> int:
    d = t - datetime(1970, 1, 1)
    return (d.days * 86_400 + d.seconds) * 1_000_000 + d.microseconds


@dataclass(frozen=True)
class Vocalization:
    """Consecutive instances and the squared error of what they say."""

    instances: tuple[Instance, ...]
    sse: float
    n: int

    @property
    def text(self) -> str:
        return "".join(i.text for i in self.instances)

    @property
    def chars(self) -> int:
        return sum(len(i.text) for i in self.instances)

    @property
    def pieces(self) -> int:
        return len(self.instances)

    @property
    def mse(self) -> float:
        return self.sse / self.n if self.n else 0.0

    @property
    def cost(self) -> tuple[float, int, int]:
        return self.sse, self.chars, self.pieces

    def segments(self) -> list[tuple[float, float, float, float]]:
        """(x1, y1, x2, y2) of each line, times in microseconds."""
        return [(a[0], a[1], b[0], b[1]) for i in self.instances for a, b in zip(i.knots, i.knots[1:], strict=False)]

    def predict(self, t: np.ndarray, before: bool = False) -> np.ndarray:
        """Values at times in microseconds. A border belongs to the piece on
        its right; with `before`, what is said just to the left of it."""
        t = np.asarray(t, float)
        s = np.array(self.segments())
        k = np.clip(np.searchsorted(s[:, 0], t, "left" if before else "right") - 1, 0, len(s) - 1)
        span = np.where(s[k, 2] > s[k, 0], s[k, 2] - s[k, 0], 1.0)
        return s[k, 1] + (s[k, 3] - s[k, 1]) * (t - s[k, 0]) / span

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(k, i.pattern, i.x1, i.x2, float(i.y1), float(i.y2), i.text) for k, i in enumerate(self.instances)]
        return spark.createDataFrame(rows, "piece int, pattern string, x1 timestamp_ntz, x2 timestamp_ntz, y1 double, y2 double, text string")

    def zoom(self, k: int, query):
        """The query over the range of piece k alone."""
        i = self.instances[k]
        return query.between(i.x1, i.x2)


def with_config(config: Config, **changes) -> Config:
    return replace(config, **changes)
