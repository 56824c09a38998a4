"""Tables laid out by time, so that a probe opens few files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.rewrite import Range, add_partition_bounds, in_ranges


def write_clustered(df: DataFrame, time: str, path: str, unit: str = "month", files: int | None = None, row_group_rows: int = 20_000) -> None:
    """Writes df in folders by the start of the unit, sorted by time in files
    that hold disjoint ranges. Statistics of row groups then skip within files."""
    part = f"{time}_{unit}"
    out = df.withColumn(part, F.date_trunc(unit, F.col(time)).cast("date"))
    out = out.repartitionByRange(files, time) if files else out.repartitionByRange(time)
    out.sortWithinPartitions(time).write.partitionBy(part).option("parquet.block.row.count.limit", row_group_rows).mode("overwrite").parquet(path)


def partition_of(time: str, unit: str = "month") -> tuple[str, str]:
    """What SeriesQuery.partition is for such a table."""
    return f"{time}_{unit}", unit


def read_clustered(spark: SparkSession, path: str, time: str, ranges: list[Range], unit: str = "month") -> DataFrame:
    """The rows of some ranges of time, with folders pruned."""
    return spark.read.parquet(path).where(in_ranges(F.col(time), ranges)).where(add_partition_bounds(ranges, *partition_of(time, unit)))


def rollup(df: DataFrame, time: str, unit: str, *aggregates) -> DataFrame:
    """Aggregates by bucket of time, to be kept: later speeches about buckets
    then never touch the fact table."""
    tick = F.date_trunc(unit, F.col(time)).cast("timestamp_ntz").alias("t")
    return df.groupBy(tick).agg(*aggregates)
