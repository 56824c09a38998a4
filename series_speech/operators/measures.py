"""Accuracy and cost of speeches, of probing, and of listeners' sessions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import Vocalization, micros
from ..plans.rewrite import literal
from ..sources.series import SeriesQuery
from .loop import Result
from .probes import Ledger, from_micros

#: Dollars for one call of a metered source.
FEE_PER_CALL = 0.0001


def predict_col(v: Vocalization, t: Column) -> Column:
    """What the speech says at a time, as nested comparisons in generated code.
    Before its start and after its end the first and last line go on."""
    us = F.unix_micros(t.cast("timestamp")).cast("double")
    out = None
    for x1, y1, x2, y2 in v.segments():
        slope = (y2 - y1) / (x2 - x1) if x2 > x1 else 0.0
        line = F.lit(y1) + F.lit(slope) * (us - F.lit(x1))
        out = line if out is None else F.when(t >= literal(from_micros(x1)), line).otherwise(out)
    return out


def error_terms(query: SeriesQuery, v: Vocalization) -> DataFrame:
    """(n, sse, mse) over all points of the series."""
    gap = F.pow(F.col("y") - predict_col(v, F.col("t")), 2)
    return query.points().agg(F.count(F.lit(1)).alias("n"), F.sum(gap).alias("sse"), F.avg(gap).alias("mse"))


def mse(query: SeriesQuery, v: Vocalization) -> float:
    return error_terms(query, v).first()["mse"]


def sse(query: SeriesQuery, v: Vocalization) -> float:
    return error_terms(query, v).first()["sse"]


def scaled_mse(query: SeriesQuery, v: Vocalization, reference: Vocalization) -> float:
    """Error in units of the error of a speech planned on the whole series."""
    a, b = mse(query, v), mse(query, reference)
    return 1.0 if a == b else a / b if b else float("inf")


def chars(v: Vocalization) -> int:
    return v.chars


def pieces(v: Vocalization) -> int:
    return v.pieces


def fee(ledger: Ledger, per_call: float = FEE_PER_CALL) -> float:
    return ledger.probes * per_call


def reads(result: Result) -> dict[str, float]:
    """What the loop read: times, rows of the series, jobs, seconds in and
    outside probes."""
    return {"probes": result.ledger.probes, "rows": result.ledger.rows, "jobs": result.ledger.jobs, "probe_s": result.ledger.seconds, "other_s": result.elapsed_s - result.ledger.seconds}


def files_read(query: SeriesQuery) -> int:
    """Files that the query's scans open after pruning by partition columns."""
    return len(query.source().inputFiles())


def summary(runs: DataFrame, keys: Sequence[str], columns: Sequence[str]) -> DataFrame:
    """Means and standard deviations over runs."""
    return runs.groupBy(*keys).agg(F.count(F.lit(1)).alias("runs"), *[f(c).alias(f"{name}_{c}") for c in columns for name, f in (("mean", F.avg), ("sd", F.stddev_samp))])


# Trading


def best_gain(points: DataFrame, levels: Sequence[str] = ("second", "hour", "year")) -> DataFrame:
    """(gain): the most that buying at one time and selling at a later one can
    bring. Of adjacent ranges the lowest, the highest and the best gain merge
    into those of both, so cells of time are folded level by level: a task sees
    the ticks of a second, then 3,600 rows an hour, and so on."""
    value = points.select("t", F.col("y").alias("lo"), F.col("y").alias("hi"), F.lit(None).cast("double").alias("gain"))

    def fold(rows: DataFrame, cell: Column) -> DataFrame:
        before = Window.partitionBy("cell").orderBy("t").rowsBetween(Window.unboundedPreceding, -1)
        own = rows.withColumn("cell", cell).withColumn("low", F.min("lo").over(before))
        best = F.greatest(F.max("gain"), F.max(F.col("hi") - F.col("low"))).alias("gain")
        return own.groupBy("cell").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), best).withColumnRenamed("cell", "t")

    for level in levels:
        value = fold(value, F.date_trunc(level, "t"))
    return fold(value, F.lit(0)).select("gain")  # a row for each cell of the last level


def advice(v: Vocalization) -> tuple[float, float]:
    """When a listener buys and sells who takes the speech's lines as they are:
    the pair of line ends with the largest gain, buying first."""
    ends = [(x, y) for s in v.segments() for x, y in ((s[0], s[1]), (s[2], s[3]))]
    best, low, pair = float("-inf"), ends[0], (ends[0][0], ends[-1][0])
    for x, y in ends:
        if y - low[1] > best and x > low[0]:
            best, pair = y - low[1], (low[0], x)
        if y < low[1]:
            low = (x, y)
    return pair


def gain_of(query: SeriesQuery, v: Vocalization) -> DataFrame:
    """(buy, sell, gain): what the listener gets, at the first price at or
    after buying and the last at or before selling."""
    a, b = advice(v)
    p = query.points().select(F.unix_micros(F.col("t").cast("timestamp")).alias("us"), "y")
    key = F.struct("us", "y")
    buy = F.min_by("y", F.when(F.col("us") >= F.lit(round(a)), key))
    sell = F.max_by("y", F.when(F.col("us") <= F.lit(round(b)), key))
    out = p.agg(buy.alias("buy"), sell.alias("sell"))
    return out.select("buy", "sell", (F.col("sell") - F.col("buy")).alias("gain"))


# Sessions of listeners


def sessions(log: DataFrame, worker: str = "user_id", action: str = "event_type", at: str = "ts", memory_s: int = 30) -> DataFrame:
    """(queries, workers, per_worker, mean_duration_s, duplicates, immediate,
    in_memory): shares of actions that the worker did before, right before, and
    right before within `memory_s` seconds."""
    w = Window.partitionBy(worker).orderBy(at, action)
    same = Window.partitionBy(worker, action).orderBy(at)
    us = F.unix_micros(F.col(at).cast("timestamp"))
    rows = log.select(F.col(worker).alias("worker"), us.alias("us"), (F.row_number().over(same) > 1).alias("again"), (F.lag(action).over(w) == F.col(action)).alias("right_again"), (us - F.lag(us).over(w)).alias("pause"))
    share = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    each = rows.groupBy("worker").agg(F.count(F.lit(1)).alias("n"), ((F.max("us") - F.min("us")) / 1e6).alias("s"))
    total = rows.agg(F.count(F.lit(1)).alias("queries"), share(F.col("again")).alias("duplicates"), share(F.col("right_again")).alias("immediate"), share(F.col("right_again") & (F.col("pause") <= memory_s * 1_000_000)).alias("in_memory"))
    workers = each.agg(F.count(F.lit(1)).alias("workers"), F.avg("n").alias("per_worker"), F.avg("s").alias("mean_duration_s"))
    return total.crossJoin(workers)  # one row each


def preference(log: DataFrame, worker: str = "user_id", mode: str = "event_type", first: str = "view", second: str = "click") -> DataFrame:
    """(tried_both, more_first, same, more_second) over workers who used both modes."""
    n = lambda m: F.count(F.when(F.col(mode) == m, 1))
    each = log.groupBy(worker).agg(n(first).alias("a"), n(second).alias("b")).where("a > 0 AND b > 0")
    count = lambda c: F.count(F.when(c, 1))
    return each.agg(F.count(F.lit(1)).alias("tried_both"), count(F.col("a") > F.col("b")).alias("more_first"), count(F.col("a") == F.col("b")).alias("same"), count(F.col("a") < F.col("b")).alias("more_second"))


def duration_us(v: Vocalization) -> int:
    return micros(v.instances[-1].x2) - micros(v.instances[0].x1)
