"""Speech about a stream: moments in state, speeches from moments."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator, Sequence
from datetime import datetime

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.query import StreamingQuery

from ..functions.patterns import LIBRARY
from ..model import Config, Preferences, Vocalization
from ..operators import atoms
from ..operators.planner import plan
from ..plans.grid import time_grid
from ..sources.scratch import scratch_path


def read_events(spark: SparkSession, folder: str, schema: T.StructType, time: str = "ts", file: str | None = None, late: str = "1 hour", max_files: int | None = None) -> DataFrame:
    """A stream of Parquet files with event time `t`. A watermark needs a
    timestamp with a zone, so a local time is taken as UTC."""
    source = spark.readStream.schema(schema)
    if file:
        source = source.option("pathGlobFilter", file)
    if max_files:
        source = source.option("maxFilesPerTrigger", max_files)
    return source.parquet(folder).withColumn("t", F.col(time).cast("timestamp")).withWatermark("t", late)


def drain(out: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what is there and returns its result table. For
    results of bounded size, as counts by window."""
    spark = out.sparkSession
    path = scratch_path(spark, "live")
    name = f"live_{uuid.uuid4().hex[:12]}"
    query = out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True).start()
    query.awaitTermination()
    if (e := query.exception()) is not None:
        raise e
    return spark.table(name)


def read_rate(spark: SparkSession, per_second: int = 10, late: str = "1 minute") -> DataFrame:
    """A stream that makes its own rows: event time `t`, and a counter as `value`."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    return rows.select(F.col("timestamp").alias("t"), F.col("value").cast("double").alias("value")).withWatermark("t", late)


def show(out: DataFrame, mode: str = "update", every: str = "1 second", rows: int = 20) -> StreamingQuery:
    """Prints the rows that change to the driver's console, at intervals."""
    path = scratch_path(out.sparkSession, "console")
    return out.writeStream.format("console").outputMode(mode).option("numRows", rows).option("checkpointLocation", path).trigger(processingTime=every).start()


def latest(out: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Runs a stream over what is there in update mode and returns the last
    row of each key. A batch is a folder that a repeated batch writes again."""
    spark = out.sparkSession
    path = scratch_path(spark, "latest")
    spark.createDataFrame([], out.schema).write.parquet(f"{path}/rows/batch=-1")

    def store(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")

    query = out.writeStream.outputMode("update").foreachBatch(store).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if (e := query.exception()) is not None:
        raise e
    row = F.struct(*[c for c in out.columns if c not in keys])
    return spark.read.parquet(f"{path}/rows").groupBy(*keys).agg(F.max_by(row, "batch").alias("_row")).select(*keys, "_row.*")


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    w = events.groupBy(F.window("t", size)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n", "total")


def sliding(events: DataFrame, size: str = "2 days", slide: str = "1 day") -> DataFrame:
    w = events.groupBy(F.window("t", size, slide)).agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def listener_sessions(events: DataFrame, key: str = "user_id", gap: str = "12 hours") -> DataFrame:
    w = events.groupBy(F.session_window("t", gap), key).agg(F.count(F.lit(1)).alias("n"))
    return w.select(key, F.col("session_window.start").cast("timestamp_ntz").alias("start"), F.col("session_window.end").cast("timestamp_ntz").alias("end"), "n")


def first_seen(events: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Each key combination once within the watermark."""
    return events.dropDuplicatesWithinWatermark(list(keys))


def enrich(events: DataFrame, static: DataFrame, on: str, key: str) -> DataFrame:
    """Stream joined with a static table."""
    return events.join(static, events[on] == static[key])


def followed(a: DataFrame, b: DataFrame, key: str, first: str, second: str, within: str) -> DataFrame:
    """Pairs of events of one key, the second kind after the first within a
    time. Both sides have watermarks, so state is dropped when it is too old."""
    x = a.where(F.col("event_type") == first).select(F.col(key).alias("k1"), F.col("t").alias("t1"), F.col("event_id").alias("viewed"))
    y = b.where(F.col("event_type") == second).select(F.col(key).alias("k2"), F.col("t").alias("t2"), F.col("event_id").alias("clicked"))
    near = F.expr(f"k1 = k2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")
    return x.join(y, near).select("viewed", "clicked")


def live_moments(events: DataFrame, value: str, at: Sequence[datetime]) -> DataFrame:
    """Moments by atom as running state: as many rows as atoms, however long
    the stream. Take them in complete or update mode."""
    t = F.col("t").cast("timestamp_ntz")
    rows = events.where((t >= atoms.literal(at[0])) & (t < atoms.literal(at[-1]))).select(atoms.assign(t, at).alias("atom"), atoms.place(t, at[0], at[-1]).alias("x"), F.col(value).cast("double").alias("y"))
    return rows.groupBy("atom").agg(F.count(F.lit(1)).alias("n"), F.avg("x").alias("mean_x"), F.avg("y").alias("mean_y"), F.var_pop("x").alias("var_x"), F.var_pop("y").alias("var_y"), F.covar_pop("x", "y").alias("cov_xy"), F.min("y").alias("min_y"), F.max("y").alias("max_y"))


def live_speech(events: DataFrame, value: str, lb: datetime, ub: datetime, prefs: Preferences, on_speech: Callable[[int, Vocalization], None], config: Config = Config()):
    """Starts a query that plans anew after each batch and hands the speech on."""
    grid, unit = time_grid(lb, ub)
    at = atoms.cuts(grid, LIBRARY)

    def speak(batch: DataFrame, number: int) -> None:
        m = atoms.from_rows(batch.collect(), at)  # a row for each atom
        if m.total:
            on_speech(number, plan(m, grid, unit, prefs, config))

    return live_moments(events, value, at).writeStream.outputMode("complete").foreachBatch(speak)


CHANGE_TYPE = "key string, level double, changes int"


def level_changes(events: DataFrame, key: str, value: str) -> DataFrame:
    """Alerts when the value that would be said of a key changes: its mean so
    far to one digit. State for each key: count, sum, what was said, changes."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    from ..functions.numbers import round_sig

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total, said, changes = state.get if state.exists else (0, 0.0, float("nan"), 0)
        for f in frames:
            n, total = n + len(f), total + float(f[value].sum())
        level = round_sig(total / n) if n else float("nan")
        changed = level != said
        state.update((n, total, level, changes + int(changed)))
        if changed:
            yield pd.DataFrame({"key": [str(k[0])], "level": [level], "changes": [changes + 1]})

    return events.select(key, value).groupBy(key).applyInPandasWithState(update, CHANGE_TYPE, "n bigint, total double, said double, changes int", "append", GroupStateTimeout.NoTimeout)
