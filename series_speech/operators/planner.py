"""Exact planning under limits: dynamic programming over cells, with fronts of
speeches that no other beats in error, length and number of pieces at once."""

from __future__ import annotations

from collections.abc import Sequence
from datetime import datetime

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import LIBRARY, Pattern
from ..model import Config, NoAdmissibleSpeech, Preferences, Vocalization
from .atoms import Moments
from .fit import Fitter, Fragment, Singles


def compose(a: Fragment, b: Fragment) -> Fragment:
    """Two adjacent speeches as one; all costs add up."""
    return Fragment(a.err + b.err, a.chars + b.chars, a.pieces + b.pieces, a.instances + b.instances)


def admissible(prefs: Preferences, f: Fragment) -> bool:
    return (prefs.max_chars is None or f.chars <= prefs.max_chars) and (prefs.max_pieces is None or f.pieces <= prefs.max_pieces)


def dominates(a: Fragment, b: Fragment) -> bool:
    return a.err <= b.err and a.chars <= b.chars and a.pieces <= b.pieces


def prune(prefs: Preferences, front: list[Fragment], f: Fragment) -> bool:
    """Adds f to the front if it is within limits and nothing there is at least
    as good in every cost; what f beats leaves. Of equals the first stays."""
    if not admissible(prefs, f) or any(dominates(o, f) for o in front):
        return False
    front[:] = [o for o in front if not dominates(f, o)]
    front.append(f)
    return True


def _interval_front(singles: Singles, g: int, prefs: Preferences) -> list[Fragment]:
    """Fronts of all ranges of cells, from short to long."""
    held: dict[tuple[int, int], list[Fragment]] = {}
    for width in range(1, g + 1):
        for s in range(g - width + 1):
            e, front = s + width, []
            for f in singles[s, e]:
                prune(prefs, front, f)
            for d in range(s + 1, e):
                for a in held[s, d]:
                    for b in held[d, e]:
                        prune(prefs, front, compose(a, b))
            held[s, e] = front
    return held[0, g]


def _prefix_front(singles: Singles, g: int, prefs: Preferences) -> list[Fragment]:
    """Fronts of ranges from the first cell alone: joining is associative, so a
    speech grows by one piece at its end."""
    held: list[list[Fragment]] = [[] for _ in range(g + 1)]
    for e in range(1, g + 1):
        for f in singles[0, e]:
            prune(prefs, held[e], f)
        for d in range(1, e):
            for a in held[d]:
                for b in singles[d, e]:
                    prune(prefs, held[e], compose(a, b))
    return held[g]


def front(m: Moments, grid: Sequence[datetime], unit: str, prefs: Preferences, config: Config, library: Sequence[Pattern] = LIBRARY) -> list[Fragment]:
    """All speeches over the whole range that no other beats."""
    fitter = Fitter(m, grid, unit, library, prefs, config)
    solve = {"interval": _interval_front, "prefix": _prefix_front}[config.method]
    found = solve(fitter.singles(), len(grid) - 1, prefs)
    return sorted(found, key=lambda f: (round(f.err / (fitter.spread * 1e-9)), *f.rank[1:]))


def plan(m: Moments, grid: Sequence[datetime], unit: str, prefs: Preferences, config: Config, library: Sequence[Pattern] = LIBRARY) -> Vocalization:
    """The speech of least error within limits."""
    found = front(m, grid, unit, prefs, config, library)
    if not found:
        raise NoAdmissibleSpeech(f"no speech of {prefs.max_chars} characters and {prefs.max_pieces} pieces")
    return Vocalization(found[0].instances, found[0].err, int(m.total))


def singles_df(spark, fitter: Fitter) -> DataFrame:
    """(s, e, shape, y1, y2, err, chars, text) of all single pieces."""
    rows = [
        (s, e, i.pattern, i.y1, i.y2, float(f.err), f.chars, i.text)
        for (s, e), fs in fitter.singles().items() for f in fs for i in f.instances
    ]
    return spark.createDataFrame(rows, "s int, e int, shape string, y1 double, y2 double, err double, chars int, text string")


def plan_sql(singles: DataFrame, g: int, prefs: Preferences, pieces: int | None = None) -> DataFrame:
    """The same choice as joins on matching borders: (err, pieces, chars, text),
    one row. `singles` has a few hundred rows, whatever the series' size."""
    limit = F.col("chars") <= prefs.max_chars if prefs.max_chars is not None else F.lit(True)
    grown = singles.where(F.col("s") == 0).select("e", "err", F.lit(1).alias("pieces"), "chars", "text").where(limit)
    out = grown.where(F.col("e") == g)
    for k in range(2, (pieces or prefs.max_pieces or 3) + 1):
        nxt = singles.select(F.col("s").alias("e"), F.col("e").alias("to"), F.col("err").alias("err2"), F.col("chars").alias("chars2"), F.col("text").alias("text2"))
        grown = grown.join(nxt, "e").select(F.col("to").alias("e"), (F.col("err") + F.col("err2")).alias("err"), F.lit(k).alias("pieces"), (F.col("chars") + F.col("chars2")).alias("chars"), F.concat("text", "text2").alias("text")).where(limit)
        out = out.unionByName(grown.where(F.col("e") == g))
    return out.orderBy(F.round("err", 6), "pieces", "chars", "text").limit(1).select("err", "pieces", "chars", "text")
