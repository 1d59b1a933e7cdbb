"""Rectangle growth on a summed-area table.

Rules where a choice is open: a direction is free if its strip lies in the grid and meets no other rectangle, be
it a waiting input or an emitted region. Of the free directions the one with the lowest score wins (score: the largest
sensitivity / bound over the preferences, or their sum); ties: more added mass, then N, S, W, E. With no free direction
each blocked one gives the smallest box around the region and what its strip meets, enlarged while it meets further
rectangles; the box with the fewest cells wins, ties in the same order. Swallowed inputs leave the list,
swallowed regions leave the map. Inputs without mass are dropped first.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np

OK, DEGENERATE, INFEASIBLE, EMPTY = "OK", "DEGENERATE", "INFEASIBLE", "EMPTY"
Rect = tuple[int, int, int, int]


@dataclass
class RectMap:
    rects: list[Rect]
    status: str
    steps: int = 0
    reach: dict[int, Rect] = field(default_factory=dict)  # per emitted region: hull of all cells it looked at


class Space:
    """Masses of rectangles: total and per preference."""

    def __init__(self, mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray, strict: bool = False):
        self.side_x, self.side_y = mass.shape
        sat = lambda a: np.pad(a.cumsum(0).cumsum(1), ((1, 0), (1, 0))).tolist()
        self.total, self.parts = sat(mass.astype(np.int64)), [sat(s.astype(np.int64)) for s in sens]
        self.num, self.den, self.strict = [int(x) for x in num], [int(x) for x in den], strict

    @staticmethod
    def _sum(t: list[list[int]], r: Rect) -> int:
        return t[r[2] + 1][r[3] + 1] - t[r[0]][r[3] + 1] - t[r[2] + 1][r[1]] + t[r[0]][r[1]]

    def mass(self, r: Rect) -> int:
        return self._sum(self.total, r)

    def good(self, r: Rect) -> bool:
        m = self.mass(r)
        if m == 0:
            return True
        excess = [d * self._sum(p, r) - n * m for p, n, d in zip(self.parts, self.num, self.den, strict=True)]
        return all(x < 0 for x in excess) if self.strict else all(x <= 0 for x in excess)

    def score(self, r: Rect, how: str) -> Fraction:
        m = self.mass(r)
        ratios = [Fraction(d * self._sum(p, r), n * m) if m else Fraction(0) for p, n, d in zip(self.parts, self.num, self.den, strict=True)]
        return max(ratios) if how == "max_ratio" else sum(ratios, Fraction(0))


def _hull(a: Rect, b: Rect) -> Rect:
    return min(a[0], b[0]), min(a[1], b[1]), max(a[2], b[2]), max(a[3], b[3])


class Growth:
    def __init__(self, space: Space, inputs: list[Rect], how: str = "max_ratio"):
        self.space, self.how, self.steps = space, how, 0
        self.whole: Rect = (0, 0, space.side_x - 1, space.side_y - 1)
        self.owner = np.zeros((space.side_x, space.side_y), np.int32)  # which waiting input or region holds a cell
        self.held: dict[int, Rect] = {}
        for k, r in enumerate(inputs, 1):
            self._put(k, r)
        self.waiting = dict(self.held)
        self.map: dict[int, Rect] = {}
        self.reach: dict[int, Rect] = {}

    def _put(self, k: int, r: Rect) -> None:
        self.held[k] = r
        self.owner[r[0] : r[2] + 1, r[1] : r[3] + 1] = k

    def _lift(self, k: int) -> None:
        r = self.held.pop(k)
        part = self.owner[r[0] : r[2] + 1, r[1] : r[3] + 1]
        part[part == k] = 0

    def _met(self, r: Rect) -> set[int]:
        return set(np.unique(self.owner[r[0] : r[2] + 1, r[1] : r[3] + 1]).tolist()) - {0}

    def _strips(self, r: Rect) -> list[Rect]:
        """Strips N, S, W, E of a region, as far as they lie in the grid."""
        out = []
        if r[3] < self.whole[3]:
            out.append((r[0], r[3] + 1, r[2], r[3] + 1))
        if r[1] > 0:
            out.append((r[0], r[1] - 1, r[2], r[1] - 1))
        if r[0] > 0:
            out.append((r[0] - 1, r[1], r[0] - 1, r[3]))
        if r[2] < self.whole[2]:
            out.append((r[2] + 1, r[1], r[2] + 1, r[3]))
        return out

    def _grow(self, r: Rect, k: int) -> Rect:
        self.reach[k] = r
        while not self.space.good(r) and r != self.whole:
            self.steps += 1
            strips = self._strips(r)
            for s in strips:
                self.reach[k] = _hull(self.reach[k], s)
            free = [s for s in strips if not self.owner[s[0] : s[2] + 1, s[1] : s[3] + 1].any()]
            if free:
                r = _hull(r, min(free, key=lambda s: (self.space.score(_hull(r, s), self.how), -self.space.mass(s))))
            else:
                boxes = [self._closed(_hull(r, s)) for s in strips]
                r = min(boxes, key=lambda b: (b[2] - b[0] + 1) * (b[3] - b[1] + 1))
                self.reach[k] = _hull(self.reach[k], r)
            for other in self._met(r):
                self._lift(other)
                self.waiting.pop(other, None)
                if other in self.map:
                    del self.map[other]
                    self.reach[k] = _hull(self.reach[k], self.reach.pop(other))
        return r

    def _closed(self, box: Rect) -> Rect:
        while True:
            bigger = box
            for other in self._met(box):
                bigger = _hull(bigger, self.held[other])
            if bigger == box:
                return box
            box = bigger

    def run(self) -> RectMap:
        while self.waiting:
            k = next(iter(self.waiting))
            r = self.waiting.pop(k)
            self._lift(k)
            r = self._grow(r, k)
            self._put(k, r)
            self.map[k] = r
            if r == self.whole:
                return RectMap([r], DEGENERATE, self.steps, {k: r})
        return RectMap(list(self.map.values()), OK if self.map else EMPTY, self.steps, {k: self.reach[k] for k in self.map})


def rect_map(mass: np.ndarray, sens: np.ndarray, num: np.ndarray, den: np.ndarray, inputs: list[Rect], strict: bool = False, how: str = "max_ratio") -> RectMap:
    """The map of one profile. ``mass``: (gx, gy); ``sens``: (preferences, gx, gy); ``inputs`` in processing order."""
    space = Space(mass, sens, num, den, strict)
    inputs = [r for r in inputs if any(space._sum(p, r) > 0 for p in space.parts)]
    if not inputs:
        return RectMap([], EMPTY)
    whole = (0, 0, mass.shape[0] - 1, mass.shape[1] - 1)
    if not space.good(whole):
        return RectMap([], INFEASIBLE)
    return Growth(space, merge_touching_inputs(inputs), how).run()


def split(rects: list[Rect], depth: int) -> list[Rect]:
    """Every rectangle in four, halves rounded up to the left and below, ``depth`` times; in the order of the rectangles."""
    for _ in range(depth):
        out = []
        for x0, y0, x1, y1 in rects:
            mx, my = x0 + (x1 - x0 + 2) // 2, y0 + (y1 - y0 + 2) // 2
            out += [r for r in ((x0, y0, mx - 1, my - 1), (mx, y0, x1, my - 1), (x0, my, mx - 1, y1), (mx, my, x1, y1)) if r[0] <= r[2] and r[1] <= r[3]]
        rects = out
    return rects


def merge_touching_inputs(inputs: list[Rect]) -> list[Rect]:
    """Inputs that overlap (bounding boxes of arbitrary shapes) become their common box, at the first one's place.

    Rounds over whole groups: boxes that overlap, directly or through others, are united at once, until no two boxes overlap.
    """
    boxes = np.array(inputs, np.int64).reshape(-1, 4)
    while True:
        n = len(boxes)
        group = np.arange(n)
        for i in range(0, n, 512):
            a = boxes[i : i + 512, None]
            meets = (a[..., 0] <= boxes[:, 2]) & (boxes[:, 0] <= a[..., 2]) & (a[..., 1] <= boxes[:, 3]) & (boxes[:, 1] <= a[..., 3])
            for x in np.flatnonzero(meets.sum(1) > 1):
                of = group[meets[x]]
                if (of != of[0]).any():
                    group[np.isin(group, of)] = of.min()
        names, at = np.unique(group, return_inverse=True)
        if len(names) == n:
            return [tuple(r) for r in boxes.tolist()]
        low, high = np.full((len(names), 2), np.iinfo(np.int64).max), np.full((len(names), 2), np.iinfo(np.int64).min)
        np.minimum.at(low, at, boxes[:, :2])
        np.maximum.at(high, at, boxes[:, 2:])
        boxes = np.concatenate([low, high], axis=1)
