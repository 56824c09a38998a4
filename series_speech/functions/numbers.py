"""Values that are quick to say: rounding, the lattice of such values, words."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: English number words.
ONES = ("zero", "one", "two", "three", "four", "five", "six", "seven", "eight", "nine", "ten", "eleven", "twelve", "thirteen", "fourteen", "fifteen", "sixteen", "seventeen", "eighteen", "nineteen")
TENS = ("", "", "twenty", "thirty", "forty", "fifty", "sixty", "seventy", "eighty", "ninety")
SCALES = ("", "thousand", "million", "billion", "trillion", "quadrillion", "quintillion")


def round_sig(x: float, digits: int = 1) -> float:
    """x to so many significant digits, halves away from zero."""
    if x == 0 or math.isnan(x) or math.isinf(x):
        return x
    k = math.floor(math.log10(abs(x))) - digits + 1
    m = math.floor(abs(x) / 10.0**k + 0.5) if k >= 0 else math.floor(abs(x) * 10.0**-k + 0.5)
    return math.copysign(m * 10.0**k if k >= 0 else m / 10.0**-k, x)


def round_sig_col(x: Column, digits: int = 1) -> Column:
    """The same for a column."""
    x = x.cast("double")
    k = F.floor(F.log10(F.abs(x))) - (digits - 1)
    up = F.pow(F.lit(10.0), F.abs(k).cast("double"))
    shifted = F.floor(F.when(k >= 0, F.abs(x) / up).otherwise(F.abs(x) * up) + 0.5).cast("double")
    out = F.when(k >= 0, shifted * up).otherwise(shifted / up) * F.signum(x)
    return F.when((x == 0) | F.isnan(x), x).otherwise(out)


def lattice(lo: float, hi: float, digits: int = 1, decades: int = 3) -> list[float]:
    """All values of so many significant digits that may describe data between
    lo and hi, with one step beyond either end: `decades` powers of ten below
    the largest magnitude, and 0."""
    top = max(abs(lo), abs(hi))
    if top == 0 or not math.isfinite(top):
        return [0.0]
    k_top = math.floor(math.log10(top))
    mantissas = range(10 ** (digits - 1), 10**digits)
    step = lambda m, k: float(m * 10**k) if k >= 0 else m / 10.0**-k
    up = sorted({step(m, k - digits + 1) for k in range(k_top - decades + 1, k_top + 1) for m in mantissas} | {step(1, k_top + 1)})
    both = sorted({0.0, *up, *(-v for v in up)})
    inside = [v for v in both if lo <= v <= hi]
    below, above = [v for v in both if v < lo], [v for v in both if v > hi]
    return sorted({*below[-1:], *inside, *above[:1]})


def lattice_df(spark: SparkSession, digits: int, k_lo: int, k_hi: int) -> DataFrame:
    """(value): positive values of the lattice from one power of ten to another."""
    d = spark.range(10 ** (digits - 1), 10**digits).select(F.col("id").alias("m"))
    k = spark.range(k_lo, k_hi + 1).select(F.col("id").alias("k"))
    up = F.pow(F.lit(10.0), F.abs(F.col("k") - (digits - 1)).cast("double"))
    value = F.when(F.col("k") >= digits - 1, F.col("m") * up).otherwise(F.col("m") / up)
    return d.crossJoin(F.broadcast(k)).select(value.alias("value"))


def _below_thousand(n: int) -> str:
    out = []
    if n >= 100:
        out.append(f"{ONES[n // 100]} hundred")
        n %= 100
    if n >= 20:
        out.append(TENS[n // 10] + (f"-{ONES[n % 10]}" if n % 10 else ""))
    elif n or not out:
        out.append(ONES[n])
    return " ".join(out)


def words(x: float) -> str:
    """x as it is said."""
    if x < 0:
        return f"minus {words(-x)}"
    plain = f"{x:.12f}".rstrip("0").rstrip(".") if x < 1e15 else str(int(x))
    whole, _, rest = plain.partition(".")
    n, parts, k = int(whole), [], 0
    while n:
        if n % 1000:
            parts.append(f"{_below_thousand(n % 1000)} {SCALES[k]}".strip())
        n, k = n // 1000, k + 1
    said = " ".join(reversed(parts)) or "zero"
    return said + (f" point {' '.join(ONES[int(c)] for c in rest)}" if rest else "")


def words_col(value: Column, values: list[float]) -> Column:
    """Words of a column whose values are all in a short list."""
    pairs = [F.lit(x) for v in values for x in (float(v), words(v))]
    return F.element_at(F.create_map(*pairs), value.cast("double"))
