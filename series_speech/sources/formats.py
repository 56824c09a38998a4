"""Series and speeches in the formats that Spark reads and writes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")


def write_series(points: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Writes (keys, t, y); CSV gets a header."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    points.write.format(fmt).option("header", True).mode("overwrite").save(path)


def read_series(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "t timestamp_ntz, y double") -> DataFrame:
    """Reads what `write_series` wrote, with the schema given and not inferred."""
    return spark.read.format(fmt).schema(schema).option("header", True).load(path)


def write_texts(speeches: DataFrame, path: str, column: str = "text") -> None:
    """One line of plain text for each speech."""
    speeches.select(column).write.mode("overwrite").text(path)
