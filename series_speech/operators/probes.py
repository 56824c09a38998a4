"""Partial evaluation: the series at a few times, one job for all of them."""

from __future__ import annotations

import hashlib
from collections.abc import Sequence
from dataclasses import dataclass, field
from datetime import datetime, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import micros
from ..plans.rewrite import literal
from ..sources.series import SeriesQuery

EPOCH = datetime(1970, 1, 1)
#: Rows that a probe of raw ticks brings to the driver at most; of more, their mean.
MAX_ROWS = 1000


def from_micros(us: float) -> datetime:
    return EPOCH + timedelta(microseconds=round(us))


def draw(seed: int, k: int) -> float:
    """A share of [0, 1) from an MD5, the same in any engine."""
    return int(hashlib.md5(f"{seed}:{k}".encode()).hexdigest()[:8], 16) / 2.0**32


def uniform_times(lb: datetime, ub: datetime, n: int, seed: int, first: int = 0) -> list[datetime]:
    """n times drawn uniformly from the interval, not from its rows."""
    return [from_micros(micros(lb) + draw(seed, first + k) * (micros(ub) - micros(lb))) for k in range(n)]


def uniform_times_df(spark: SparkSession, lb: datetime, ub: datetime, n: int, seed: int) -> DataFrame:
    """(k, t): the same times, made by the engine."""
    u = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"))), 1, 8), 16, 10).cast("double") / F.lit(2.0**32)
    us = F.round(F.lit(float(micros(lb))) + u * F.lit(float(micros(ub) - micros(lb)))).cast("bigint")
    return spark.range(n).select(F.col("id").alias("k"), F.timestamp_micros(us).cast("timestamp_ntz").alias("t"))


def equispaced_times(lb: datetime, ub: datetime, k: int) -> list[datetime]:
    """The middles of k equal parts of the interval."""
    span = micros(ub) - micros(lb)
    return [from_micros(micros(lb) + (i + 0.5) * span / k) for i in range(k)]


@dataclass
class Ledger:
    """What probing has cost."""

    probes: int = 0
    rows: int = 0
    jobs: int = 0
    seconds: float = 0.0
    calls: list[int] = field(default_factory=list)


def windows(query: SeriesQuery, times: Sequence[datetime], width: timedelta) -> list[tuple[datetime, datetime]]:
    """The half-open range that each probe evaluates: its bucket, or `width`
    from its time, kept inside the interval."""
    if query.bucket:
        return [query.tick(t) for t in times]
    out = []
    for t in times:
        a = min(t, query.ub - width)
        out.append((max(a, query.lb), min(max(a, query.lb) + width, query.ub)))
    return out


def default_width(query: SeriesQuery) -> timedelta:
    return (query.ub - query.lb) / 1000


def fetch(query: SeriesQuery, times: Sequence[datetime], width: timedelta | None = None, policy: str = "window") -> DataFrame:
    """(probe, t, y): the series at the times. All probes are one filter, a
    disjunction of ranges, that reaches the file scan.

    policy 'window': all points of a probe's window. policy 'asof': the first
    point at or after the probe's time within the window. Points in windows of
    several probes count for the first."""
    w = windows(query, times, width or default_width(query))
    points = query.restrict(w).points()
    borders = sorted({x for r in w for x in r})
    owner = [next((k for k, (a, b) in enumerate(w) if a <= lo < b), None) for lo in borders[:-1]]
    from .atoms import assign

    # a balanced tree over the borders of all windows, however many there are
    cell = assign(F.col("t"), borders)
    tagged = points.where((F.col("t") >= literal(borders[0])) & (F.col("t") < literal(borders[-1]))).withColumn("probe", F.element_at(F.array(*[F.lit(k).cast("int") for k in owner]), cell + 1))
    tagged = tagged.where(F.col("probe").isNotNull())
    if policy == "asof" and not query.bucket:
        first = F.min_by(F.struct("t", "y"), F.struct("t", "y"))
        return tagged.groupBy("probe").agg(first.alias("p")).select("probe", "p.t", "p.y")
    return tagged.select("probe", "t", "y")


def fetch_bounded(query: SeriesQuery, times: Sequence[datetime], width: timedelta | None = None, policy: str = "window") -> DataFrame:
    """As `fetch`, with a probe's rows beyond MAX_ROWS replaced by their means
    over time and value; (probe, t in microseconds, y, weight)."""
    rows = fetch(query, times, width, policy)
    us = F.unix_micros(F.col("t").cast("timestamp"))
    cell = F.pmod(F.xxhash64("t", "y"), F.lit(MAX_ROWS))
    packed = rows.groupBy("probe", cell.alias("c")).agg(F.avg(us.cast("double")).alias("t"), F.avg("y").alias("y"), F.count(F.lit(1)).alias("weight"))
    return packed.select("probe", "t", "y", "weight")


def asof(points: DataFrame, times: DataFrame, within: timedelta) -> DataFrame:
    """(k, at, t, y): for each of many times (k, t) the first point at or after
    it, at most `within` later. Times and points are dealt into cells as long as
    `within`; a time looks into its own cell and the next."""
    us = lambda c: F.unix_micros(c.cast("timestamp"))
    size = within // timedelta(microseconds=1)
    p = points.select(F.col("t").alias("pt"), "y", F.floor(us(F.col("t")) / size).alias("cell"))
    q = times.select("k", F.col("t").alias("at"), F.explode(F.array(F.floor(us(F.col("t")) / size), F.floor(us(F.col("t")) / size) + 1)).alias("cell"))
    near = (F.col("pt") >= F.col("at")) & (us(F.col("pt")) <= us(F.col("at")) + size)
    met = q.join(p, "cell").where(near)
    best = met.groupBy("k", "at").agg(F.min_by(F.struct("pt", "y"), F.struct("pt", "y")).alias("b"))
    return best.select("k", "at", F.col("b.pt").alias("t"), "b.y")
