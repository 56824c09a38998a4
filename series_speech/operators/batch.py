"""A speech for every key of a grouped series, planned on the executors."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame

from ..functions.patterns import LIBRARY, Pattern
from ..model import Config, NoAdmissibleSpeech, Preferences
from ..plans.grid import time_grid
from ..sources.series import SeriesQuery
from . import atoms
from .planner import plan


def vocalize_by(query: SeriesQuery, prefs: Preferences, config: Config = Config(), library: Sequence[Pattern] = LIBRARY, salt: int = 16) -> DataFrame:
    """(keys, points, mse, pieces, chars, text): one scan makes the moments of
    all keys (a hot key is aggregated in `salt` parts first), then each key's
    few rows of moments are planned where they are. Keys for which no speech
    meets the limits have a null text."""
    grid, unit = time_grid(query.lb, query.ub, config.grid_unit)
    at = atoms.cuts(grid, tuple(library))
    library = tuple(library)
    rows = atoms.moments(query, at, salt)
    keys = list(query.by)

    def one(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        m = atoms.from_rows(frame.to_dict("records"), at)
        out = dict(zip(keys, key, strict=True))
        try:
            v = plan(m, grid, unit, prefs, config, library)
            out |= {"points": int(m.total), "mse": v.mse, "pieces": v.pieces, "chars": v.chars, "text": v.text}
        except NoAdmissibleSpeech:
            out |= {"points": int(m.total), "mse": None, "pieces": None, "chars": None, "text": None}
        return pd.DataFrame([out]).astype({"pieces": "Int32", "chars": "Int32", "mse": "float64"})

    kinds = ", ".join(f"`{k}` {rows.schema[k].dataType.simpleString()}" for k in keys)
    return rows.groupBy(*keys).applyInPandas(one, f"{kinds}, points bigint, mse double, pieces int, chars int, text string")
