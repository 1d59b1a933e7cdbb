"""Curve growth on arrays: intervals of a cell order that meet all preferences.

Per preference the *excess* of a cell is den * (mass in places) - num * mass; a run of cells meets the preference
exactly if its excesses sum to no more than 0 (with ``strict``: less than 0). With prefix sums G, the interval opened
at i closes at the first j >= i with G[j] <= G[i - 1] for all preferences.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

OK, DEGENERATE, INFEASIBLE, EMPTY = "OK", "DEGENERATE", "INFEASIBLE", "EMPTY"


@dataclass
class CurveMap:
    lo: np.ndarray
    hi: np.ndarray
    status: str


def excess_prefix(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray) -> np.ndarray:
    """G with a leading 0: one row per preference. ``sens``: one row per preference."""
    x = den[:, None] * sens.astype(np.int64) - num[:, None] * mass.astype(np.int64)[None, :]
    return np.concatenate([np.zeros((len(num), 1), np.int64), np.cumsum(x, axis=1)], axis=1)


def over_sensitive(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray, strict: bool) -> np.ndarray:
    """Positions of reachable cells that miss a preference on their own."""
    x = den[:, None] * sens - num[:, None] * mass[None, :]
    bad = (x >= 0) & (sens > 0) if strict else x > 0
    return np.flatnonzero(bad.any(0) & (mass > 0))


def first_close(g: np.ndarray, base: np.ndarray, begin: int, strict: bool) -> int:
    """First j >= begin (prefix position) with g[:, j] within ``base`` for all preferences, or -1."""
    n, step = g.shape[1], 64
    while begin < n:
        part = g[:, begin : begin + step]
        good = ((part < base[:, None]) if strict else (part <= base[:, None])).all(0)
        k = int(good.argmax())
        if good[k]:
            return begin + k
        begin += step
        step *= 2
    return -1


def scan(g: np.ndarray, opens: np.ndarray, strict: bool = False, at: int = 0, before: np.ndarray | None = None) -> tuple[list[tuple[int, int]], int]:
    """Intervals from position ``at`` on, and the start of the one left open (-1: none).

    ``before``: what an interval is closed against, per start; by default the prefix sums themselves.
    """
    before = g if before is None else before
    found = []
    k = int(np.searchsorted(opens, at))
    while k < len(opens):
        i = int(opens[k])
        j = first_close(g, before[:, i], i + 1, strict)
        if j < 0:
            return found, i
        found.append((i, j - 1))
        k = int(np.searchsorted(opens, j))
    return found, -1


def tail_backward(g: np.ndarray, found: list[tuple[int, int]], start: int, strict: bool = False, befores: tuple[np.ndarray, ...] = ()) -> tuple[list[tuple[int, int]], int]:
    """Grow [start, end] backward cell by cell, swallowing whole intervals, until it meets all preferences.

    Returns the intervals left and the start reached (-1: not even the whole curve is enough). ``befores``: as in ``scan``, one
    of them is enough.
    """
    good = np.zeros(start, bool)
    for before in befores or (g,):
        part = g[:, -1:] - before[:, :start]
        good |= ((part < 0) if strict else (part <= 0)).all(0)
    for lo, hi in found:
        good[lo + 1 : hi + 1] = False  # an interval is swallowed whole
    at = np.flatnonzero(good)
    if not len(at):
        return [], -1
    return [f for f in found if f[1] < at[-1]], int(at[-1])


def curve_map(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray, strict: bool = False, other: np.ndarray | None = None) -> CurveMap:
    """The map of one profile. ``mass``: per curve position; ``sens``: (preferences, positions).

    ``other``: the part of ``mass`` that is a second cell's at the same position, part of no place. Two cells of a position are in
    or out together, but an interval that starts at one of them has the other's excess behind it.
    """
    none = np.zeros(0, np.int64)
    own = mass if other is None else mass - other
    opens = over_sensitive(own, sens, num, den, strict)
    if not len(opens):
        return CurveMap(none, none, EMPTY)
    g = excess_prefix(mass, sens, num, den)
    whole = g[:, -1]
    if ((whole >= 0) if strict else (whole > 0)).any():
        return CurveMap(none, none, INFEASIBLE)
    befores = ()
    if other is not None:
        two = (own > 0) & (other > 0)
        x = np.where(two, -num[:, None] * other[None, :], 0), np.where(two, den[:, None] * sens - num[:, None] * own[None, :], 0)
        befores = g[:, :-1] + x[0], g[:, :-1] + x[1]
    found, left = scan(g, opens, strict, 0, *befores[:1])
    if left >= 0:
        found, lo = tail_backward(g, found, left, strict, befores)
        found.append((max(lo, 0), len(mass) - 1))
    lo, hi = (np.array(x, np.int64) for x in zip(*found, strict=True))
    return CurveMap(lo, hi, DEGENERATE if len(lo) == 1 and lo[0] == 0 and hi[0] == len(mass) - 1 else OK)


def walk_trace(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray, strict: bool = False) -> list[tuple[int, int, int, str]]:
    """(step, lo, hi, OK or NO) of the forward walk, one step per cell looked at."""
    g = excess_prefix(mass, sens, num, den)
    lo, out = 0, []
    for hi in range(len(mass)):
        part = g[:, hi + 1] - g[:, lo]
        good = bool(((part < 0) | (mass[lo : hi + 1].sum() == 0) if strict else (part <= 0)).all())
        out.append((hi + 1, lo, hi, "OK" if good else "NO"))
        if good:
            lo = hi + 1
    return out


def optimal_intervals(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray) -> int:
    """Least total number of cells of disjoint valid intervals that cover all over-sensitive cells (small curves)."""
    g = excess_prefix(mass, sens, num, den)
    n = len(mass)
    must = np.zeros(n, bool)
    must[over_sensitive(mass, sens, num, den, False)] = True
    best = np.full(n + 1, np.iinfo(np.int64).max // 2)
    best[0] = 0
    for j in range(1, n + 1):
        if not must[j - 1]:
            best[j] = best[j - 1]
        ok = (g[:, j][:, None] <= g[:, :j]).all(0)
        i = np.flatnonzero(ok)
        if len(i):
            best[j] = min(best[j], int((best[i] + (j - i)).min()))
    return int(best[n])
