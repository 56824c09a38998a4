"""Resamples of what has been sampled so far."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .probes import draw

#: Weights above this many are as rare as not to matter: less than one in 10^9.
MOST = 12


def resample(n: int, nu: int, seed: int) -> np.ndarray:
    """nu rows of weights: how often each of n points is drawn, with
    replacement, in a resample of n. The draws are MD5s, the same in any engine."""
    out = np.zeros((nu, n), int)
    for b in range(nu if n else 0):
        np.add.at(out[b], [int(draw(seed, b * n + k) * n) for k in range(n)], 1)
    return out


def thresholds() -> list[float]:
    """Distribution function of a Poisson number of mean 1."""
    return [sum(math.exp(-1.0) / math.factorial(j) for j in range(k + 1)) for k in range(MOST)]


def resample_df(sample: DataFrame, nu: int, seed: int, key: Column) -> DataFrame:
    """For a sample too large for the driver: each row with Poisson weights of
    mean 1 from an MD5 of its key, for each of nu resamples (column b); rows of
    weight 0 are left out."""
    each = sample.withColumn("b", F.explode(F.sequence(F.lit(1), F.lit(nu))))
    text = F.concat_ws(":", F.lit(str(seed)), F.col("b").cast("string"), key.cast("string"))
    u = (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") + 0.5) / F.lit(2.0**32)
    weight = F.lit(0)
    for t in thresholds():
        weight = weight + F.when(u > t, 1).otherwise(0)
    return each.withColumn("weight", weight).where(F.col("weight") > 0)
