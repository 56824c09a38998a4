"""Functions and a table function for SQL users."""

from __future__ import annotations

from datetime import datetime

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import Config, Preferences, micros
from ..operators import atoms
from ..operators.planner import plan
from ..plans.grid import time_grid
from . import numbers
from .patterns import LIBRARY


@F.pandas_udf(T.StringType())
def spoken_number(values: pd.Series) -> pd.Series:
    """A number in words; for a short list of values words_col is quicker."""
    return values.map(lambda x: None if pd.isna(x) else numbers.words(float(x)))


@F.pandas_udf(T.DoubleType())
def lattice_level(values: pd.Series) -> float:
    """The value quick to say that is nearest to a group's mean."""
    x = values.dropna().to_numpy()
    if not len(x):
        return float("nan")
    near = np.array(numbers.lattice(float(x.min()), float(x.max())))
    return float(near[np.abs(near - x.mean()).argmin()])


class Speak:
    """Pieces of a speech about rows (t, y) of a partition, over [lb, ub).

    Rows become moments a block at a time, so that a key of any length takes
    the memory of one block. `batch.vocalize_by` makes the moments in the JVM."""

    BLOCK = 8192

    def __init__(self) -> None:
        self._t: list[int] = []
        self._y: list[float] = []
        self._key = self._grid = self._unit = self._moments = None

    def eval(self, row, lb: str, ub: str):
        if self._grid is None:
            self._grid, self._unit = time_grid(datetime.fromisoformat(lb), datetime.fromisoformat(ub))
            self._at = atoms.cuts(self._grid)
        self._key = row["key"] if "key" in row else None
        if row["t"] is not None and row["y"] is not None:
            self._t.append(micros(row["t"].replace(tzinfo=None)))
            self._y.append(float(row["y"]))
            if len(self._t) >= self.BLOCK:
                self._fold()

    def _fold(self) -> None:
        if self._t:
            block = atoms.from_points(np.array(self._t), np.array(self._y), self._at)
            self._moments = block if self._moments is None else atoms.union(self._moments, block)
            self._t, self._y = [], []

    def terminate(self):
        if self._grid is not None:
            self._fold()
        if self._moments is None:
            return
        config = Config(lattice=tuple(numbers.lattice(*self._moments.value_range())))
        v = plan(self._moments, self._grid, self._unit, Preferences(), config, LIBRARY)
        for k, i in enumerate(v.instances):
            yield None if self._key is None else str(self._key), k, i.pattern, i.x1.isoformat(), i.x2.isoformat(), i.y1, i.y2, i.text


SPEAK_TYPE = "key string, piece int, pattern string, x1 string, x2 string, y1 double, y2 double, text string"


def register(spark: SparkSession) -> None:
    """spoken_number(double), lattice_level(double), speak(TABLE(...) PARTITION BY key, lb, ub)."""
    spark.udf.register("spoken_number", spoken_number)
    spark.udf.register("lattice_level", lattice_level)
    spark.udtf.register("speak", F.udtf(Speak, returnType=SPEAK_TYPE))
