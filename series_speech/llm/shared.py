"""Folders that the driver and all executors see, and steps kept there.

A step that several later steps read is written once as Parquet, which also
cuts its lineage: a lost executor costs no more than the tasks it was running.
"""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; a temporary one where that is
    unset and everything runs on this machine. On a cluster without the
    setting there is no folder to rely on, which is an error."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = "file://" + tempfile.mkdtemp(prefix="series-speech-")
        spark.sparkContext.setCheckpointDir(_own[app])
    return _own[app]


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other call gets."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def keep(df: DataFrame, name: str) -> DataFrame:
    """Writes df to the shared folder and returns what reads it back."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_key(text: Column) -> Column:
    """A 64-bit hash that stands for a text where rows are told apart by it."""
    return F.xxhash64(text.cast("string"))


def plain_spaces(text: Column) -> Column:
    """text with a space for each of the other five ASCII spaces. The slow
    character map is used only where there is one besides line ends."""
    lines = F.replace(text, F.lit("\n"), F.lit(" "))
    return F.when(text.rlike("[\\x09\\x0B-\\x0D]"), F.translate(text, "\t\n\x0b\x0c\r", "     ")).otherwise(lines)


def words(text: Column) -> Column:
    """The runs of characters other than the six ASCII spaces; none for null."""
    return F.array_remove(F.split(plain_spaces(F.coalesce(text, F.lit(""))), " "), "")


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Inside, Arrow batches hold so many rows at most: texts and packed sets
    are large, and a batch is held by the engine and by Python at once."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def local_rank(df: DataFrame, group: str, order: list, name: str, out: str) -> DataFrame:
    """Numbers the rows of each group from 0 in the given order, whatever the
    size of a group: rows are dealt out by range of (group, order), numbered
    inside their partition, and shifted by what earlier partitions hold of
    their group. Only counts per partition and group meet in one place.
    """
    dealt = df.repartitionByRange(F.col(group), *order).sortWithinPartitions(F.col(group), *order)
    numbered = keep(dealt.withColumn("_at", F.monotonically_increasing_id()), name)
    part, place = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    numbered = numbered.withColumns({"_part": part, "_place": place})
    held = numbered.groupBy("_part", group).agg(F.min("_place").alias("_first"), F.count(F.lit(1)).alias("_n"))
    from pyspark.sql import Window

    before = Window.partitionBy(group).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    held = held.select("_part", F.col(group).alias("_group"), (F.coalesce(F.sum("_n").over(before), F.lit(0)) - F.col("_first")).alias("_shift"))
    # at most one row for each partition and one more for each group
    both = numbered.join(F.broadcast(held), (numbered["_part"] == held["_part"]) & numbered[group].eqNullSafe(held["_group"]))
    return both.select(*df.columns, (F.col("_place") + F.col("_shift")).alias(out))
