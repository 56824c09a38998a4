"""Rows that no other row beats in all of several costs."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def undominated(costs: np.ndarray) -> np.ndarray:
    """Mask of rows of which no other is lower in one cost and not higher in any."""
    order = np.lexsort(costs.T[::-1])
    keep = np.zeros(len(costs), bool)
    front = np.zeros((0, costs.shape[1]))
    for k in order:
        c = costs[k]
        if not len(front) or not ((front <= c).all(axis=1) & (front < c).any(axis=1)).any():
            keep[k] = True
            front = np.vstack([front, c])
    return keep


def skyline(df: DataFrame, costs: Sequence[str]) -> DataFrame:
    """Rows of df that are not dominated; a row without one of its costs is kept.

    Two costs are settled by running minima in cells of the first. With more,
    each partition drops what it can see to be dominated and what is left meets
    in one task, which fits as long as few rows are left undominated."""
    if len(costs) == 2:
        return _two(df, *costs)

    def local(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for f in frames:
            both = f if held is None else pd.concat([held, f])
            held = both[undominated(both[list(costs)].to_numpy(float))]
        if held is not None:
            yield held

    few = df.mapInPandas(local, df.schema)
    return few.coalesce(1).mapInPandas(local, df.schema)


#: Cells of the first cost; a task of the last step holds the values of one.
CELLS = 256


def _two(df: DataFrame, a: str, b: str) -> DataFrame:
    """A value of the first cost is on the front where its least second cost is
    below that of every smaller value: within the cell by a window, in the cells
    before by one over a row for each cell."""
    x, y = F.col(a).cast("double"), F.col(b).cast("double")
    marks = df.select(x.alias("x")).approxQuantile("x", [k / CELLS for k in range(1, CELLS)], 1 / (4 * CELLS))
    cell = F.size(F.filter(F.array(*[F.lit(m) for m in sorted(set(marks))]).cast("array<double>"), lambda m: m <= F.col("_x")))
    known = x.isNotNull() & y.isNotNull() & ~F.isnan(x) & ~F.isnan(y)
    least = df.where(known).select(x.alias("_x"), y.alias("_y")).groupBy("_x").agg(F.min("_y").alias("_low")).withColumn("_cell", cell)
    earlier = Window.orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)  # CELLS rows at most
    cells = least.groupBy("_cell").agg(F.min("_low").alias("_m")).select("_cell", F.min("_m").over(earlier).alias("_before"))
    smaller = Window.partitionBy("_cell").orderBy("_x").rowsBetween(Window.unboundedPreceding, -1)
    front = least.withColumn("_own", F.min("_low").over(smaller)).join(F.broadcast(cells), "_cell")
    front = front.where(F.coalesce(F.col("_low") < F.least("_own", "_before"), F.lit(True))).select("_x", "_low")
    best = df.where(known).join(front, (x == F.col("_x")) & (y == F.col("_low")), "left_semi")
    return best.unionByName(df.where(~known))


def skyline_join(df: DataFrame, costs: Sequence[str]) -> DataFrame:
    """The same by an anti join, for a few hundred rows of speeches' costs."""
    a, b = df.alias("a"), F.broadcast(df.alias("b"))
    no_worse, better = F.lit(True), F.lit(False)
    for c in costs:
        no_worse = no_worse & (F.col(f"b.{c}") <= F.col(f"a.{c}"))
        better = better | (F.col(f"b.{c}") < F.col(f"a.{c}"))
    return a.join(b, no_worse & better, "left_anti")
