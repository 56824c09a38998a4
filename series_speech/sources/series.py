"""A query whose answer is a time series, kept symbolic.

Time bounds, bucket, dimension joins and filters stay apart until a plan is
asked for, so that a probe of a few instants becomes bounds on the raw time
column below every join and aggregate.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace
from datetime import datetime

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans import rewrite
from ..plans.grid import floor_to, step


@dataclass(frozen=True)
class Dimension:
    """A dimension table with an equi-join and, optionally, a filter on it."""

    df: DataFrame
    fact_key: str
    key: str
    where: Column | None = None


@dataclass(frozen=True)
class SeriesQuery:
    """fact: the table with the time column; value: what is plotted, a plain
    column or, with a bucket, an aggregate; ranges: times asked for."""

    fact: DataFrame
    time: str
    value: Column
    lb: datetime
    ub: datetime
    bucket: str | None = None
    by: tuple[str, ...] = ()
    dims: tuple[Dimension, ...] = ()
    where: Column | None = None
    partition: tuple[str, str] | None = None
    ranges: tuple[tuple[datetime, datetime], ...] | None = None
    fill: str = "none"

    @staticmethod
    def from_sql(spark: SparkSession, sql: str, time: str, value: str, lb: datetime, ub: datetime) -> SeriesQuery:
        """A series from an opaque statement; only its own columns can be bounded."""
        return SeriesQuery(spark.sql(sql), time, F.col(value), lb, ub)

    def between(self, lb: datetime, ub: datetime) -> SeriesQuery:
        """The half-open range [lb, ub)."""
        return replace(self, lb=lb, ub=ub, ranges=None)

    def closed(self, lb: datetime, ub: datetime) -> SeriesQuery:
        """Both ends included; a tick is a bucket or else a microsecond."""
        from datetime import timedelta

        end = step(floor_to(ub, self.bucket), self.bucket) if self.bucket else ub + timedelta(microseconds=1)
        return self.between(lb, end)

    def join_dim(self, df: DataFrame, fact_key: str, key: str, where: Column | None = None) -> SeriesQuery:
        return replace(self, dims=(*self.dims, Dimension(df, fact_key, key, where)))

    def restrict(self, ranges: Sequence[tuple[datetime, datetime]]) -> SeriesQuery:
        """The same query for some ranges of its interval alone. With a bucket,
        every bucket that a range touches is evaluated whole."""
        inside = [(max(a, self.lb), min(b, self.ub)) for a, b in ranges]
        if self.bucket:
            inside = [(max(a, self.lb), min(b, self.ub)) for a, b in rewrite.whole_buckets([r for r in inside if r[0] < r[1]], self.bucket)]
        return replace(self, ranges=tuple(rewrite.merge_ranges(inside)))

    def check(self) -> SeriesQuery:
        """Raises where the columns cannot make a series."""
        kind = self.fact.schema[self.time].dataType
        if not isinstance(kind, T.TimestampNTZType | T.TimestampType | T.DateType):
            raise TypeError(f"{self.time} is {kind.simpleString()}, not a time")
        if not isinstance(self.points().schema["y"].dataType, T.DoubleType):
            raise TypeError("the value does not cast to double")
        if self.lb >= self.ub:
            raise ValueError("an empty interval")
        return self

    def source(self) -> DataFrame:
        """The fact table within bounds, below joins and aggregates."""
        ranges = self.ranges if self.ranges is not None else ((self.lb, self.ub),)
        out = self.fact.where(rewrite.in_ranges(F.col(self.time), ranges))
        if self.partition:
            out = out.where(rewrite.add_partition_bounds(ranges, *self.partition))
        return out if self.where is None else out.where(self.where)

    def joined(self) -> DataFrame:
        out = self.source()
        for d in self.dims:
            dim = d.df if d.where is None else d.df.where(d.where)
            out = out.join(dim, out[d.fact_key] == dim[d.key])
        return out

    def points(self) -> DataFrame:
        """(keys, t timestamp_ntz, y double). Null and NaN values are no points."""
        at = F.col(self.time).cast("timestamp_ntz")
        rows = self.joined()
        if self.bucket:
            tick = F.date_trunc(self.bucket, at).cast("timestamp_ntz").alias("t")
            rows = rows.groupBy(*self.by, tick).agg(self.value.cast("double").alias("y"))
        else:
            rows = rows.select(*self.by, at.alias("t"), self.value.cast("double").alias("y"))
        if self.bucket and self.fill == "zero" and not self.by:
            rows = self._spine().join(rows, "t", "left").select("t", F.coalesce("y", F.lit(0.0)).alias("y"))
        return rows.where(F.col("y").isNotNull() & ~F.isnan("y"))

    def _spine(self) -> DataFrame:
        from ..plans.grid import grid_df

        spine = grid_df(self.fact.sparkSession, self.lb, self.ub, self.bucket)
        ranges = self.ranges if self.ranges is not None else ((self.lb, self.ub),)
        return spine.where(rewrite.in_ranges(F.col("t"), ranges))

    def tick(self, t: datetime) -> tuple[datetime, datetime]:
        """The bucket of an instant."""
        a = floor_to(t, self.bucket)
        return a, step(a, self.bucket)
