import random
from datetime import datetime as D
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from series_speech.functions import numbers
from series_speech.functions.patterns import EXTENDED, LIBRARY
from series_speech.model import Config, NoAdmissibleSpeech, Preferences, micros
from series_speech.operators import atoms, planner, skyline
from series_speech.operators.fit import Fitter, Fragment
from series_speech.plans import grid as times


def series(seed, cells=6, points=40):
    r = random.Random(seed)
    grid = times.time_grid(D(1997, 1, 1), times.add_months(D(1997, 1, 1), cells), "month")[0]
    a, b = micros(grid[0]), micros(grid[-1])
    t = np.array(sorted(r.randrange(a, b) for _ in range(points)), float)
    y = np.array([r.choice([5, 20, 70]) + 20 * r.random() for _ in range(points)])
    return grid, t, y


def brute_force(grid, t, y, prefs, config):
    """Least error over all speeches, from single pieces scored on points."""
    m = atoms.from_points(t, y, atoms.cuts(grid))
    singles = Fitter(m, grid, "month", LIBRARY, prefs, config).singles()
    g, best = len(grid) - 1, None
    for k in range(1, (prefs.max_pieces or g) + 1):
        for inner in combinations(range(1, g), k - 1):
            ends = [0, *inner, g]
            parts = [singles[a, b] for a, b in zip(ends, ends[1:])]
            stack = [()]
            for options in parts:
                stack = [(*s, o) for s in stack for o in options]
            for s in stack:
                if prefs.max_chars is None or sum(f.chars for f in s) <= prefs.max_chars:
                    e = sum(f.err for f in s)
                    best = e if best is None else min(best, e)
    return best


@pytest.mark.parametrize("seed", range(12))
def test_planner_is_optimal_under_limits(seed):
    grid, t, y = series(seed, 5, 25)
    prefs = Preferences(max_chars=random.Random(seed).choice([90, 140, 200, None]), max_pieces=random.Random(seed + 1).choice([1, 2, 3]))
    config = Config(lattice=tuple(float(v) for v in range(0, 100, 10)))
    m = atoms.from_points(t, y, atoms.cuts(grid))
    best = brute_force(grid, t, y, prefs, config)
    for method in ("interval", "prefix"):
        c = Config(lattice=config.lattice, method=method)
        if best is None:
            with pytest.raises(NoAdmissibleSpeech):
                planner.plan(m, grid, "month", prefs, c)
        else:
            v = planner.plan(m, grid, "month", prefs, c)
            assert v.sse == pytest.approx(best, rel=1e-9, abs=1e-9)
            assert v.pieces <= prefs.max_pieces and (prefs.max_chars is None or v.chars <= prefs.max_chars)


@pytest.mark.parametrize("seed", range(6))
def test_error_from_moments_is_error_from_points(seed):
    grid, t, y = series(seed)
    m = atoms.from_points(t, y, atoms.cuts(grid))
    v = planner.plan(m, grid, "month", Preferences(), Config())
    assert v.sse == pytest.approx(float(((y - v.predict(t)) ** 2).sum()), rel=1e-7, abs=1e-6)
    assert v.text == "".join(i.text for i in v.instances) and v.chars == len(v.text)
    values = set(numbers.lattice(float(y.min()), float(y.max())))
    assert all(numbers.round_sig(i.y1) == i.y1 for i in v.instances) and values


def test_fit_is_the_least_over_all_pairs_of_values():
    grid, t, y = series(3, 2, 30)
    config = Config(lattice=tuple(float(x) for x in range(0, 101, 10)))
    m = atoms.from_points(t, y, atoms.cuts(grid))
    f = Fitter(m, grid, "month", LIBRARY, Preferences(), config)
    a, b = micros(grid[0]), micros(grid[2])
    u = (t - a) / (b - a)
    for p in LIBRARY:
        shape = np.interp(u, [k[0] for k in p.knots], [k[1] for k in p.knots])
        least = min(
            float(((y - y1 - (y2 - y1) * shape) ** 2).sum()) for y1 in config.lattice for y2 in config.lattice
            if (p.rises > 0 and y2 > y1) or (p.rises < 0 and y2 < y1) or (p.rises == 0 and y1 == y2)
        )
        (found,) = f.instantiate(p, 0, 2)
        assert found.err == pytest.approx(least, rel=1e-9)


costs = st.builds(lambda e, c, p: Fragment(float(e), c, p, ()), st.integers(0, 6), st.integers(1, 6), st.integers(1, 4))


@settings(max_examples=200, deadline=None)
@given(st.lists(costs, max_size=25))
def test_front_is_the_set_of_undominated_costs(items):
    prefs = Preferences(max_chars=5, max_pieces=3)
    front = []
    for f in items:
        planner.prune(prefs, front, f)
    inside = [f for f in items if planner.admissible(prefs, f)]
    key = lambda f: (f.err, f.chars, f.pieces)
    want = {key(f) for f in inside if not any(planner.dominates(o, f) and key(o) != key(f) for o in inside)}
    assert {key(f) for f in front} == want and len(front) == len(want)
    assert len(front) <= prefs.max_chars * prefs.max_pieces


@settings(max_examples=100, deadline=None)
@given(costs, costs)
def test_costs_add_up(a, b):
    c = planner.compose(a, b)
    assert (c.err, c.chars, c.pieces) == (a.err + b.err, a.chars + b.chars, a.pieces + b.pieces)


def test_eight_months_make_36_ranges():
    grid, _ = times.time_grid(D(1997, 2, 1), D(1997, 10, 1))
    g = len(grid) - 1
    assert g == 8 and len([(s, e) for s in range(g) for e in range(s + 1, g + 1)]) == 36


def test_limits_that_nothing_meets():
    grid, t, y = series(1)
    m = atoms.from_points(t, y, atoms.cuts(grid))
    with pytest.raises(NoAdmissibleSpeech):
        planner.plan(m, grid, "month", Preferences(max_chars=5), Config())
    free = planner.plan(m, grid, "month", Preferences(max_chars=None, max_pieces=None), Config())
    assert free.sse <= planner.plan(m, grid, "month", Preferences(), Config()).sse + 1e-9


@pytest.mark.parametrize("values", [[5.0], [5.0, 5.0, 5.0], [-3.0, -40.0, -800.0], [0.001, 0.02, 900.0]])
def test_odd_series(values):
    grid = times.time_grid(D(1997, 1, 1), D(1997, 5, 1), "month")[0]
    t = np.array([micros(grid[0]) + i * 86_400_000_000 * 20 for i in range(len(values))], float)
    m = atoms.from_points(t, np.array(values), atoms.cuts(grid))
    for keep in ("best", "pareto"):
        assert planner.plan(m, grid, "month", Preferences(), Config(keep=keep)).pieces >= 1
    wide = atoms.from_points(t, np.array(values), atoms.cuts(grid, EXTENDED))
    assert planner.plan(wide, grid, "month", Preferences(), Config(), EXTENDED).pieces >= 1


def test_scaling_values_scales_the_speech():
    grid, t, y = series(4)
    at = atoms.cuts(grid)
    a = planner.plan(atoms.from_points(t, y, at), grid, "month", Preferences(max_chars=None), Config())
    b = planner.plan(atoms.from_points(t, y * 1000, at), grid, "month", Preferences(max_chars=None), Config())
    assert [(i.pattern, i.y1 * 1000, i.y2 * 1000) for i in a.instances] == [(i.pattern, i.y1, i.y2) for i in b.instances]


def test_words():
    said = {0.0: "zero", 7.0: "seven", 40.0: "forty", 200000.0: "two hundred thousand", 0.03: "zero point zero three", -5.0: "minus five", 1e9: "one billion", 21.0: "twenty-one"}
    assert {v: numbers.words(v) for v in said} == said
    assert [numbers.round_sig(x) for x in (0.0, 4.4, 95.0, 0.034, -251626.0)] == [0.0, 4.0, 100.0, 0.03, -300000.0]
    assert [numbers.round_sig(x, 2) for x in (251626.0, 0.0345)] == [250000.0, 0.035]


def test_grids():
    months, unit = times.time_grid(D(1997, 1, 1), D(1998, 1, 1))
    assert unit == "month" and len(months) == 13
    assert times.time_grid(D(1997, 1, 1), D(1999, 1, 1))[1] == "quarter"
    assert times.time_grid(D(1995, 1, 1), D(2001, 1, 1))[1] == "year"
    assert times.time_grid(D(2024, 1, 1), D(2024, 1, 2))[1] == "hour"
    assert times.time_grid(D(2024, 1, 1), D(2024, 1, 1, 0, 10))[1] == "minute"
    assert times.spoken(D(2024, 1, 1, 12), "hour") == "noon on January first"
    assert times.spoken(D(1997, 4, 1), "quarter", True) == "the second quarter of nineteen ninety-seven"


@pytest.mark.parametrize("seed", range(5))
def test_moments_of_blocks_are_moments_of_all(seed):
    grid, t, y = series(seed)
    at, k = atoms.cuts(grid), len(t) // 3
    parts = atoms.union(atoms.from_points(t[:k], y[:k], at), atoms.from_points(t[k:], y[k:], at))
    whole = atoms.from_points(t, y, at)
    for c in (*atoms.COLUMNS, "low", "high"):
        assert np.allclose(getattr(parts, c), getattr(whole, c))


@pytest.mark.parametrize("seed", [1, 2])
def test_front_of_two_costs_in_cells(spark, monkeypatch, seed):
    """Ties, repeated rows, missing costs and an anti-correlated front over many cells."""
    monkeypatch.setattr(skyline, "CELLS", 7)
    r = random.Random(seed)
    rows = [(k, x, float(r.choice([40 - x, 60 - x, r.randrange(60)]))) for k, x in enumerate(r.choices(range(40), k=300))]
    rows += [(300, None, 1.0), (301, 3, None), (302, 2, float("nan")), *rows[:20]]
    df = spark.createDataFrame(rows, "k int, a int, b double")
    known = [(k, a, b) for k, a, b in rows if a is not None and b is not None and b == b]
    want = [k for k, a, b in known if not any(c <= a and d <= b and (c < a or d < b) for _, c, d in known)]
    got = sorted(x["k"] for x in skyline.skyline(df, ["a", "b"]).collect())
    assert got == sorted([*want, 300, 301, 302])
    assert skyline.skyline(df.limit(0), ["a", "b"]).count() == 0
