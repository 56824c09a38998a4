"""Which times tell candidate speeches apart best."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Vocalization

#: A time in microseconds and whether what is said just before it is meant.
Candidate = tuple[float, bool]


def candidates(speeches: Sequence[Vocalization], sides: bool = True) -> list[Candidate]:
    """Ends of all lines of all speeches. Where pieces meet, a speech may jump:
    with `sides` both sides of each end are candidates."""
    ends = sorted({x for v in speeches for s in v.segments() for x in (s[0], s[2])})
    if not ends:
        return []
    after = [(t, False) for t in ends[:-1]]
    return sorted(after + [(t, True) for t in ends[1:]]) if sides else [(t, False) for t in ends]


def predictions(speeches: Sequence[Vocalization], at: Sequence[Candidate]) -> np.ndarray:
    """A row for each speech, a column for each candidate."""
    t = np.array([c[0] for c in at])
    left = np.array([c[1] for c in at], bool)
    return np.array([np.where(left, v.predict(t, before=True), v.predict(t)) for v in speeches])


def gaps(speeches: Sequence[Vocalization], at: Sequence[Candidate]) -> np.ndarray:
    """A row for each unordered pair of speeches: how far they are apart."""
    p = predictions(speeches, at)
    pairs = list(combinations(range(len(speeches)), 2))
    return np.array([np.abs(p[i] - p[j]) for i, j in pairs]) if pairs else np.zeros((0, len(at)))


def utility(gap: np.ndarray, chosen: Sequence[int], combine: str = "max") -> float:
    """Sum over pairs of the largest gap among the chosen candidates; with
    combine='sum' of all their gaps, which favours redundant choices."""
    if not len(chosen) or not gap.size:
        return 0.0
    part = gap[:, list(chosen)]
    return float((part.max(axis=1) if combine == "max" else part.sum(axis=1)).sum())


def separation(gap: np.ndarray, k: int) -> float:
    """Sum of all pairs' gaps at one candidate."""
    return float(gap[:, k].sum()) if gap.size else 0.0


def greedy(gap: np.ndarray, beta: int, combine: str = "max") -> list[int]:
    """Up to beta candidates, each the one that adds most to what is chosen.
    The pairs' best gaps so far are kept, so a step is one pass over gaps."""
    chosen: list[int] = []
    best = np.zeros(gap.shape[0])
    for _ in range(min(beta, gap.shape[1])):
        gain = (np.maximum(gap - best[:, None], 0) if combine == "max" else gap).sum(axis=0)
        gain[chosen] = -1.0
        k = int(gain.argmax())
        chosen.append(k)
        best = np.maximum(best, gap[:, k])
    return chosen


def exhaustive(gap: np.ndarray, beta: int) -> tuple[list[int], float]:
    """The best set of beta candidates, by trying all."""
    best = max(combinations(range(gap.shape[1]), min(beta, gap.shape[1])), key=lambda s: utility(gap, s))
    return list(best), utility(gap, best)


# The same measures as relations, for candidates and speeches held as rows


def predictions_df(segments: DataFrame, times: DataFrame) -> DataFrame:
    """(speech, t, y) of segments (speech, x1, y1, x2, y2) at times (t), all in
    one unit of time; a border belongs to the line on its right."""
    last = segments.groupBy("speech").agg(F.max("x2").alias("end"))
    s = segments.join(last, "speech")
    inside = (F.col("t") >= F.col("x1")) & ((F.col("t") < F.col("x2")) | ((F.col("t") == F.col("end")) & (F.col("x2") == F.col("end"))))
    y = F.col("y1") + (F.col("y2") - F.col("y1")) * (F.col("t") - F.col("x1")) / (F.col("x2") - F.col("x1"))
    # a few lines against a few times
    return s.join(F.broadcast(times), inside).select("speech", "t", y.alias("y"))


def gaps_df(predicted: DataFrame) -> DataFrame:
    """(a, b, t, gap) for each pair of speeches."""
    a = predicted.select(F.col("speech").alias("a"), "t", F.col("y").alias("ya"))
    b = predicted.select(F.col("speech").alias("b"), "t", F.col("y").alias("yb"))
    return a.join(b, "t").where("a < b").select("a", "b", "t", F.abs(F.col("ya") - F.col("yb")).alias("gap"))


def separation_df(gap: DataFrame) -> DataFrame:
    """(t, separation): the measure for single times."""
    return gap.groupBy("t").agg(F.sum("gap").alias("separation"))


def utility_of_pairs_df(gap: DataFrame) -> DataFrame:
    """(t1, t2, utility) of all sets of two times."""
    g1 = gap.select("a", "b", F.col("t").alias("t1"), F.col("gap").alias("g1"))
    g2 = gap.select("a", "b", F.col("t").alias("t2"), F.col("gap").alias("g2"))
    return g1.join(g2, ["a", "b"]).where("t1 < t2").groupBy("t1", "t2").agg(F.sum(F.greatest("g1", "g2")).alias("utility"))
