"""Rewrites of time bounds that Catalyst does not make itself.

A range on a bucket of time becomes a range on the raw time below the
aggregate, where it reaches the file scan; a range on raw time is repeated on a
partition column that is derived from it, which prunes folders.
"""

from __future__ import annotations

from collections.abc import Sequence
from datetime import datetime
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from .grid import ceil_to, floor_to

Range = tuple[datetime, datetime]


def merge_ranges(ranges: Sequence[Range]) -> list[Range]:
    """The same times as few disjoint half-open ranges in order."""
    out: list[Range] = []
    for a, b in sorted(r for r in ranges if r[0] < r[1]):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def invert_bucket_bounds(ranges: Sequence[Range], unit: str) -> list[Range]:
    """Raw times of all buckets that start inside the ranges."""
    return merge_ranges([(ceil_to(a, unit), ceil_to(b, unit)) for a, b in ranges])


def whole_buckets(ranges: Sequence[Range], unit: str) -> list[Range]:
    """Raw times of all buckets that the ranges touch."""
    return merge_ranges([(floor_to(a, unit), ceil_to(b, unit)) for a, b in ranges])


def literal(t: datetime) -> Column:
    return F.lit(t.isoformat(sep=" ")).cast("timestamp_ntz")


def in_ranges(column: Column, ranges: Sequence[Range]) -> Column:
    """One disjunction of half-open ranges; it is pushed to Parquet as such."""
    parts = [(column >= literal(a)) & (column < literal(b)) for a, b in ranges]
    return reduce(lambda x, y: x | y, parts) if parts else F.lit(False)


def add_partition_bounds(ranges: Sequence[Range], column: str, unit: str) -> Column:
    """The implied ranges on a partition column that holds the start of the
    unit as a date."""
    wide = merge_ranges([(floor_to(a, unit), ceil_to(b, unit)) for a, b in ranges])
    c = F.col(column)
    parts = [(c >= F.lit(a.date())) & (c < F.lit(b.date())) for a, b in wide]
    return reduce(lambda x, y: x | y, parts) if parts else F.lit(False)
