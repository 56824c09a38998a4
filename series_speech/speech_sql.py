"""SQL that plans speeches by brute force, for comparison with the planner.

Everything is computed from points directly: all ranges of cells, all pairs of
values, all speeches of up to three pieces.
"""

from __future__ import annotations

from collections.abc import Sequence
from datetime import datetime, timedelta

from .functions import numbers
from .functions.patterns import LIBRARY
from .model import Preferences, micros
from .plans import grid as times


def _stamp(t: datetime) -> str:
    return f"TIMESTAMP '{t:%Y-%m-%d %H:%M:%S.%f}'"


def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def cuts_sql(at: Sequence[datetime]) -> str:
    return ", ".join(f"({i}, {_stamp(a)}, {_stamp(b)})" for i, (a, b) in enumerate(zip(at, at[1:], strict=False)))


def moments_sql(points: str, at: Sequence[datetime], key: str = "") -> str:
    """Moments by atom, rounded to six decimals."""
    lead = f"{key}, " if key else ""
    span = float(micros(at[-1]) - micros(at[0]))
    six = ", ".join(f"round({f} + 0.0, 6) AS {c}" for c, f in (("mean_x", "avg(x)"), ("mean_y", "avg(y)"), ("var_x", "var_pop(x)"), ("var_y", "var_pop(y)"), ("cov_xy", "covar_pop(x, y)")))
    return f"""WITH atoms(atom, a, b) AS (VALUES {cuts_sql(at)}),
p AS (SELECT {lead}atom, (epoch_us(t) - {micros(at[0])})::DOUBLE / {span} AS x, y FROM ({points}) JOIN atoms ON t >= a AND t < b)
SELECT {lead}atom, count(*) AS n, {six} FROM p GROUP BY {lead}atom"""


def _singles(points: str, grid: Sequence[datetime], unit: str, lattice: Sequence[float], prefs: Preferences, lb: datetime, ub: datetime) -> str:
    years = times.spans_years(list(grid))
    base, span = micros(grid[0]), float(micros(grid[-1]) - micros(grid[0]))
    cells = []
    for s in range(len(grid) - 1):
        for e in range(s + 1, len(grid)):
            mid = grid[s] + timedelta(microseconds=round(((grid[e] - grid[s]) // timedelta(microseconds=1)) * 0.5))
            said = times.phrase(grid[s], grid[e], unit, years, grid[e - 1]) + prefs.name + " "
            x = [(micros(t) - base) / span for t in (grid[s], mid, grid[e])]
            cells.append(f"({s}, {e}, {_stamp(grid[s])}, {_stamp(grid[e])}, {x[0]!r}::DOUBLE, {x[1]!r}::DOUBLE, {x[2]!r}::DOUBLE, {_quoted(said)})")
    lat = ", ".join(f"({float(v)!r}::DOUBLE, {_quoted(numbers.words(float(v)))})" for v in lattice)
    tail = (f" {prefs.unit}" if prefs.unit else "") + ". "
    parts = []
    for rank, p in enumerate(LIBRARY):
        f = "q.f" if p.name == "peak" else "q.u"
        cond = {1: "b.v > a.v", -1: "b.v < a.v", 0: "b.v = a.v"}[p.rises]
        template = " || ".join(x for x in (_quoted(t) if t not in ("{y1}", "{y2}") else ("a.w" if t == "{y1}" else "b.w") for t in _split(p.template)))
        said = " + ".join(f"length({c})" for n, c in (("{y1}", "a.w"), ("{y2}", "b.w")) if n in p.template)
        parts.append(f"""SELECT q.s, q.e, {rank} AS shape_rank, '{p.name}' AS shape, a.v AS y1, b.v AS y2, q.n AS points, {said} AS said,
  greatest(q.syy - 2 * a.v * q.sy - 2 * (b.v - a.v) * {f}y + q.n * a.v * a.v + 2 * a.v * (b.v - a.v) * {f}s + (b.v - a.v) * (b.v - a.v) * {f}f, 0) AS err,
  q.phrase || {template} || {_quoted(tail)} AS text
FROM q JOIN lat a ON true JOIN lat b ON {cond} WHERE q.times >= {min(p.least, 3)}""")
    joined = "\nUNION ALL ".join(parts)
    return f"""WITH raw AS ({points}),
pts AS (SELECT t, y - m AS y, m, (epoch_us(t) - {base})::DOUBLE / {span} AS x FROM (SELECT t, y, avg(y) OVER () AS m FROM raw WHERE t >= {_stamp(lb)} AND t < {_stamp(ub)})),
lat AS (SELECT v0 - (SELECT any_value(m) FROM pts) AS v, w, v0 FROM (VALUES {lat}) l(v0, w)),
cells(s, e, a, b, xa, xm, xb, phrase) AS (VALUES {", ".join(cells)}),
q AS (SELECT s, e, any_value(phrase) AS phrase, count(*) AS n, count(DISTINCT t) AS times, sum(y) AS sy, sum(y * y) AS syy,
  sum(u) AS us, sum(u * u) AS uf, sum(u * y) AS uy, sum(f) AS fs, sum(f * f) AS ff, sum(f * y) AS fy
  FROM (SELECT *, (x - xa) / (xb - xa) AS u, CASE WHEN x < xm THEN (x - xa) / (xm - xa) ELSE (xb - x) / (xb - xm) END AS f
        FROM cells JOIN pts ON t >= a AND t < b) GROUP BY s, e),
spread AS (SELECT greatest(sum(y * y), 1e-9) AS d, count(*) AS total FROM pts),
fits AS ({joined}),
singles AS (SELECT s, e, shape, y1 + (SELECT any_value(m) FROM pts) AS y1, y2 + (SELECT any_value(m) FROM pts) AS y2, err, length(text) AS chars, text FROM fits, spread
  QUALIFY row_number() OVER (PARTITION BY s, e, shape ORDER BY round(err / (d * 1e-9)), said, abs(round(y1 + (SELECT any_value(m) FROM pts), 6)), abs(round(y2 + (SELECT any_value(m) FROM pts), 6))) = 1)"""


def _split(template: str) -> list[str]:
    import re

    return [p for p in re.split(r"(\{y[12]\})", template) if p]


def pieces_sql(points: str, grid: Sequence[datetime], unit: str, lattice: Sequence[float], prefs: Preferences) -> str:
    """The best instance of each shape over the whole grid."""
    return f"{_singles(points, grid, unit, lattice, prefs, grid[0], grid[-1])} SELECT shape, round(y1, 6) AS y1, round(y2, 6) AS y2, round(err / total, 6) AS mse FROM singles, spread"


def _speeches(grid: Sequence[datetime], prefs: Preferences) -> str:
    g, limit = len(grid) - 1, prefs.max_chars if prefs.max_chars is not None else 1 << 30
    most = prefs.max_pieces or 3
    parts = [f"SELECT 1 AS pieces, err, chars, text FROM singles WHERE s = 0 AND e = {g}"]
    if most > 1:
        parts.append(f"SELECT 2, a.err + b.err, a.chars + b.chars, a.text || b.text FROM singles a JOIN singles b ON a.e = b.s WHERE a.s = 0 AND b.e = {g}")
    if most > 2:
        parts.append(f"SELECT 3, a.err + b.err + c.err, a.chars + b.chars + c.chars, a.text || b.text || c.text FROM singles a JOIN singles b ON a.e = b.s JOIN singles c ON b.e = c.s WHERE a.s = 0 AND c.e = {g}")
    return f"speeches AS (SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE chars <= {limit})"


def speech_sql(points: str, grid: Sequence[datetime], unit: str, lattice: Sequence[float], prefs: Preferences, lb: datetime, ub: datetime) -> str:
    """The speech of least error within limits."""
    return f"""SELECT * FROM ({_singles(points, grid, unit, lattice, prefs, lb, ub)}, {_speeches(grid, prefs)}
SELECT pieces::INTEGER AS pieces, chars::INTEGER AS chars, text, printf('%.5e', err / total)::DOUBLE AS mse FROM speeches, spread ORDER BY round(err / (d * 1e-9)), pieces, chars, text LIMIT 1)"""


def front_sql(points: str, grid: Sequence[datetime], unit: str, lattice: Sequence[float], prefs: Preferences, lb: datetime, ub: datetime) -> str:
    """Costs of all speeches that no other beats."""
    return f"""{_singles(points, grid, unit, lattice, prefs, lb, ub)}, {_speeches(grid, prefs)},
costs AS (SELECT DISTINCT pieces, chars, round(err / total, 6) AS mse FROM speeches, spread)
SELECT a.pieces::INTEGER AS pieces, a.chars::INTEGER AS chars, a.mse FROM costs a
WHERE NOT EXISTS (SELECT 1 FROM costs b WHERE b.pieces <= a.pieces AND b.chars <= a.chars AND b.mse <= a.mse AND (b.pieces < a.pieces OR b.chars < a.chars OR b.mse < a.mse))"""
