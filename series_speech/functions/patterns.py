"""Shapes on the unit square, and what is said of them."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Pattern:
    """knots: (place in time, share of the way from first to second value),
    both from 0 to 1. rises: sign of the second value less the first, 0 if
    there is one value. least: points needed, at distinct times."""

    name: str
    knots: tuple[tuple[float, float], ...]
    template: str
    rises: int
    least: int


UP = Pattern("up", ((0.0, 0.0), (1.0, 1.0)), "climbs from {y1} to {y2}", 1, 2)
DOWN = Pattern("down", ((0.0, 0.0), (1.0, 1.0)), "drops from {y1} to {y2}", -1, 2)
FLAT = Pattern("flat", ((0.0, 0.0), (1.0, 0.0)), "stays near {y1}", 0, 1)
PEAK = Pattern("peak", ((0.0, 0.0), (0.5, 1.0), (1.0, 0.0)), "peaks at {y2}", 1, 3)
#: In the order in which they are tried.
LIBRARY = (UP, DOWN, FLAT, PEAK)

TROUGH = Pattern("trough", ((0.0, 0.0), (0.5, 1.0), (1.0, 0.0)), "dips to {y2}", -1, 3)
PLATEAU = Pattern("plateau", ((0.0, 0.0), (0.25, 1.0), (0.75, 1.0), (1.0, 0.0)), "holds at {y2} in between", 1, 4)
_JUMP = ((0.0, 0.0), (0.5, 0.0), (0.5, 1.0), (1.0, 1.0))
STEP = Pattern("step", _JUMP, "steps up from {y1} to {y2}", 1, 2)
STEP_DOWN = Pattern("step down", _JUMP, "steps down from {y1} to {y2}", -1, 2)
#: Further shapes, off by default.
EXTENDED = (*LIBRARY, TROUGH, PLATEAU, STEP, STEP_DOWN)

BY_NAME = {p.name: p for p in EXTENDED}


def breaks(library: tuple[Pattern, ...]) -> set[float]:
    """Places inside a range at which a shape of the library bends."""
    return {u for p in library for u, _ in p.knots if 0 < u < 1}
