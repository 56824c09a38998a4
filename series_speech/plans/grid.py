"""Times that are quick to say: the grid of a range, its unit, and the words."""

from __future__ import annotations

from datetime import datetime, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.numbers import ONES, words

#: Month names, ordinals and the ladder of units below a month.
MONTHS = ("January", "February", "March", "April", "May", "June", "July", "August", "September", "October", "November", "December")
ORDINALS = ("", "first", "second", "third", "fourth", "fifth", "sixth", "seventh", "eighth", "ninth", "tenth", "eleventh", "twelfth", "thirteenth", "fourteenth", "fifteenth", "sixteenth", "seventeenth", "eighteenth", "nineteenth", "twentieth")
LADDER = (("minute", 1), ("minute", 2), ("minute", 5), ("minute", 10), ("minute", 30), ("hour", 1), ("hour", 2), ("hour", 3), ("hour", 6), ("hour", 12), ("day", 1), ("day", 2), ("day", 5), ("day", 10))
_MONTHS_IN = {"month": 1, "quarter": 3, "year": 12}
INTERVALS = {"month": "1 MONTH", "quarter": "3 MONTH", "year": "1 YEAR", "day": "1 DAY", "hour": "1 HOUR", "minute": "1 MINUTE"}
_DELTA = {"minute": timedelta(minutes=1), "hour": timedelta(hours=1), "day": timedelta(days=1)}


def add_months(t: datetime, n: int) -> datetime:
    k = t.year * 12 + t.month - 1 + n
    return t.replace(year=k // 12, month=k % 12 + 1)


def floor_to(t: datetime, unit: str) -> datetime:
    if unit == "minute":
        return t.replace(second=0, microsecond=0)
    if unit == "hour":
        return t.replace(minute=0, second=0, microsecond=0)
    day = t.replace(hour=0, minute=0, second=0, microsecond=0)
    if unit == "day":
        return day
    first = day.replace(day=1)
    return add_months(first, -((first.month - 1) % _MONTHS_IN[unit]))


def step(t: datetime, unit: str, n: int = 1) -> datetime:
    return add_months(t, n * _MONTHS_IN[unit]) if unit in _MONTHS_IN else t + n * _DELTA[unit]


def ceil_to(t: datetime, unit: str) -> datetime:
    down = floor_to(t, unit)
    return down if down == t else step(down, unit)


def choose_unit(lb: datetime, ub: datetime, max_cells: int = 16) -> tuple[str, int]:
    """One unit and stride for the range [lb, ub): months from two months to a
    year, quarters to four years, then years; below, the finest rung of the
    ladder that gives few enough cells."""
    if ub > add_months(floor_to(lb, "month"), 48 + (lb.day > 1)):
        return "year", 1
    if ub > add_months(floor_to(lb, "month"), 12 + (lb.day > 1)):
        return "quarter", 1
    if ub - lb >= timedelta(days=59):
        return "month", 1
    for unit, n in LADDER:
        if len(_points(lb, ub, unit, n)) - 1 <= max_cells:
            return unit, n
    return "month", 1


def _points(lb: datetime, ub: datetime, unit: str, n: int) -> list[datetime]:
    out, end = [floor_to(lb, unit)], ceil_to(ub, unit)
    while out[-1] < end:
        out.append(step(out[-1], unit, n))
    return out


def time_grid(lb: datetime, ub: datetime, unit: str = "auto", max_cells: int = 16) -> tuple[list[datetime], str]:
    """Borders of the cells that cover [lb, ub), and their unit."""
    name, n = choose_unit(lb, ub, max_cells) if unit == "auto" else (unit, 1)
    return _points(lb, ub, name, n), name


def grid_df(spark: SparkSession, lb: datetime, ub: datetime, unit: str) -> DataFrame:
    """(t): the same borders, made by the engine."""
    interval = INTERVALS[unit]
    first, last = floor_to(lb, unit), ceil_to(ub, unit)
    at = lambda t: f"timestamp_ntz'{t:%Y-%m-%d %H:%M:%S}'"
    return spark.sql(f"SELECT explode(sequence({at(first)}, {at(last)}, INTERVAL {interval})) AS t").select(F.col("t").cast("timestamp_ntz").alias("t"))


def grid_of(times: DataFrame, unit: str) -> DataFrame:
    """(t): borders of the cells that cover the times (t) of a table; none without times."""
    start = lambda c: F.date_trunc(unit, c).cast("timestamp_ntz")
    ends = times.agg(start(F.min("t")).alias("a"), start(F.max("t")).alias("b"))
    return ends.selectExpr(f"explode(sequence(a, b + INTERVAL {INTERVALS[unit]}, INTERVAL {INTERVALS[unit]})) AS t")


def ordinal(n: int) -> str:
    if n <= 20:
        return ORDINALS[n]
    return "thirtieth" if n == 30 else f"{'twenty' if n < 30 else 'thirty'}-{ORDINALS[n % 10]}"


def year_words(y: int) -> str:
    if 2000 <= y < 2010 or y % 100 == 0:
        return words(float(y))
    low = f"oh {ONES[y % 100]}" if y % 100 < 10 else words(float(y % 100))
    return f"{words(float(y // 100))} {low}"


def spoken(t: datetime, unit: str, with_year: bool = False) -> str:
    """A time as it is said at the precision of the unit."""
    tail = f" of {year_words(t.year)}" if with_year else ""
    if unit == "year":
        return year_words(t.year)
    if unit == "quarter":
        return f"the {ORDINALS[(t.month - 1) // 3 + 1]} quarter{tail}"
    if unit == "month":
        return MONTHS[t.month - 1] + tail
    day = f"{MONTHS[t.month - 1]} {ordinal(t.day)}"
    if unit == "day":
        return day + tail
    if unit == "hour" and t.hour in (0, 12):
        clock = "noon" if t.hour else "midnight"
    else:
        minute = f" {words(float(t.minute))}" if unit == "minute" and t.minute else ""
        clock = f"{words(float((t.hour - 1) % 12 + 1))}{minute} {'a.m.' if t.hour < 12 else 'p.m.'}"
    return f"{clock} on {day}{tail}"


def phrase(a: datetime, b: datetime, unit: str, with_year: bool = False, cell: datetime | None = None) -> str:
    """How the range [a, b) is named. Calendar units name the first and the
    last unit inside; the clock names both ends. cell: start of the last cell."""
    if unit in ("hour", "minute"):
        return f"From {spoken(a, unit, with_year)} to {spoken(b, unit, with_year)}, "
    last = b - timedelta(days=1) if unit == "day" else (cell or step(b, unit, -1))
    if last <= a:
        return f"{'On' if unit == 'day' else 'In'} {spoken(a, unit, with_year)}, "
    return f"From {spoken(a, unit, with_year)} to {spoken(last, unit, with_year)}, "


def spans_years(grid: list[datetime]) -> bool:
    return grid[0].year != (grid[-1] - timedelta(microseconds=1)).year
