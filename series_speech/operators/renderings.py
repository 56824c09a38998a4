"""Other ways to present a series: notes, a chart, and values read out."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import numbers
from ..model import Preferences
from ..sources.series import SeriesQuery
from .baselines import equispaced


def notes(query: SeriesQuery, k: int, lo_hz: float = 220.0, hi_hz: float = 880.0, scale: str = "log") -> DataFrame:
    """(i, t, y, hz): k equally spaced values as pitches; the smallest value
    has the lowest pitch. scale 'log' spaces equal steps by equal intervals."""
    points = equispaced(query, k)
    lo, hi = points.agg(F.min("y").alias("lo"), F.max("y").alias("hi")).first()  # k rows at most
    span = (hi - lo) if lo is not None and hi > lo else 1.0
    u = (F.col("y") - F.lit(lo if lo is not None else 0.0)) / F.lit(span)
    hz = F.lit(lo_hz) * F.pow(F.lit(hi_hz / lo_hz), u) if scale == "log" else F.lit(lo_hz) + u * F.lit(hi_hz - lo_hz)
    return points.select("i", "t", "y", hz.alias("hz"))


def chart(query: SeriesQuery, k: int) -> DataFrame:
    """(i, t, y): k equally spaced points to draw."""
    return equispaced(query, k)


def items(query: SeriesQuery, n: int, with_times: bool = False, digits: int = 1) -> DataFrame:
    """(i, t, value): n equally spaced values as they are read out."""
    points = equispaced(query, n).select("i", "t", numbers.round_sig_col(F.col("y"), digits).alias("value"))
    return points if with_times else points.select("i", "value")


def read_out(query: SeriesQuery, n: int, prefs: Preferences, with_times: bool = False, unit: str = "month") -> str:
    """The text of the read-out."""
    from ..plans.grid import spans_years, spoken

    rows = sorted(items(query, n, True, prefs.digits).collect(), key=lambda r: r["i"])  # n rows
    years = spans_years([query.lb, query.ub])
    said = [(f"{spoken(r['t'], unit, years)}: " if with_times else "") + numbers.words(r["value"]) for r in rows]
    return ", ".join(said) + "."


def spoken_digits(values: list[float]) -> int:
    """Significant digits that a listener has to remember."""
    return sum(len(f"{v:.12g}".replace(".", "").replace("-", "").strip("0")) or 1 for v in values)
