"""The privacy model: fixtures with answers worked out by hand, and properties."""

import math
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as hs
from pyspark.sql import functions as F

from semcloak import features as ft
from semcloak import partition as pt
from semcloak import profiles as pf
from semcloak import schemas
from semcloak import sensitivity as se
from semcloak.curve import curve_adjacency, hilbert_cell, hilbert_index
from semcloak.kernels import curve_growth as ck
from semcloak.kernels import rect_growth as rk


def curve(places, num, den, mass=None, strict=False):
    m = np.ones(16, np.int64) if mass is None else np.array(mass, np.int64)
    s = np.zeros((1, len(m)), np.int64)
    s[0, places] = m[places]
    r = ck.curve_map(m, s, np.array([num]), np.array([den]), strict)
    return list(zip(r.lo.tolist(), r.hi.tolist())), r.status


SKEWED = [1, 1, 3, 0, 2, 4, 1, 4] + [1] * 8
LAKE = [1, 1, 0] + [1] * 13


@pytest.mark.parametrize(
    ("places", "mass", "strict", "want"),
    [
        ([2, 9, 10], None, False, ([(2, 5), (8, 15)], "OK")),
        ([2, 9, 10], None, True, ([(2, 6), (7, 15)], "OK")),
        ([2, 3, 9, 10], None, False, ([(0, 15)], "DEGENERATE")),
        ([2, 3, 9, 10], None, True, ([], "INFEASIBLE")),
        ([6, 12, 13], None, False, ([(4, 15)], "OK")),
        ([6, 12, 13], None, True, ([(3, 15)], "OK")),
        ([2], SKEWED, False, ([(2, 7)], "OK")),
        ([2], LAKE, False, ([], "EMPTY")),
        ([], None, False, ([], "EMPTY")),
    ],
)
def test_curve_fixtures(places, mass, strict, want):
    assert curve(places, 1, 4, mass, strict) == want


def test_two_types_close_together():
    s = np.zeros((2, 16), np.int64)
    s[0, 2] = s[1, 4] = 1
    r = ck.curve_map(np.ones(16, np.int64), s, np.array([1, 1]), np.array([4, 5]))
    assert (r.lo.tolist(), r.hi.tolist()) == ([2], [6])


def rect(n, inputs, num, den, **options):
    m, s = np.ones((n, n), np.int64), np.zeros((1, n, n), np.int64)
    for a in inputs:
        s[0, a[0] : a[2] + 1, a[1] : a[3] + 1] = 1
    return rk.rect_map(m, s, [num], [den], inputs, **options)


def test_rect_fixtures():
    assert rect(16, [(7, 7, 8, 8)], 1, 5).rects == [(5, 7, 8, 11)]
    assert rect(8, [(3, 3, 3, 3), (5, 3, 5, 3)], 1, 8).rects == [(1, 3, 3, 5), (4, 3, 6, 5)]
    plus = [(x, y, x, y) for x, y in [(3, 3), (3, 4), (3, 2), (2, 3), (4, 3)]]
    assert rect(8, plus, 1, 5).rects == [(1, 0, 3, 7), (4, 3, 5, 5)]
    assert rect(4, [(0, 0, 1, 1)], 1, 4).status == "DEGENERATE"
    assert rect(4, [(0, 0, 1, 2)], 1, 4).status == "INFEASIBLE"
    assert rect(4, [], 1, 4).status == "EMPTY"


@pytest.mark.parametrize(("den", "whole", "quarter"), [(5, (9, 9), (4, 5)), (10, (13, 13), (6, 7)), (20, (18, 18), (9, 9))])
def test_sizes_of_a_lone_place(den, whole, quarter):
    r = rect(64, [(30, 30, 33, 33)], 1, den).rects[0]
    assert tuple(sorted((r[2] - r[0] + 1, r[3] - r[1] + 1))) == whole
    r = rect(64, [(30, 30, 31, 31)], 1, den).rects[0]
    assert tuple(sorted((r[2] - r[0] + 1, r[3] - r[1] + 1))) == quarter
    mass, s = np.ones(4096, np.int64), np.zeros((1, 4096), np.int64)
    s[0, 1000:1016] = 1
    m = ck.curve_map(mass, s, np.array([1]), np.array([den]))
    assert (m.hi - m.lo + 1).tolist() == [16 * den]
    assert (lambda m: (m.hi - m.lo + 1).tolist())(ck.curve_map(mass, s, np.array([1]), np.array([den]), True)) == [16 * den + 1]


def brute_curve(mass, sens, num, den):
    """The walk, one cell at a time."""
    n = len(mass)
    ok = lambda a, b: den * sum(sens[a : b + 1]) <= num * sum(mass[a : b + 1])
    out, i = [], 0
    while i < n:
        if ok(i, i):
            i += 1
            continue
        j = i
        while j < n and not ok(i, j):
            j += 1
        if j < n:
            out.append((i, j))
            i = j + 1
            continue
        lo = i
        while lo > 0 and not ok(lo, n - 1):
            lo -= 1
            if out and out[-1][0] <= lo <= out[-1][1]:
                lo = out.pop()[0]
        return (out + [(lo, n - 1)]) if ok(lo, n - 1) else []
    return out


@settings(max_examples=200, deadline=None)
@given(hs.lists(hs.tuples(hs.integers(0, 5), hs.booleans()), min_size=1, max_size=40), hs.integers(1, 9))
def test_curve_against_the_walk(cells, tenths):
    mass = np.array([m for m, _ in cells], np.int64)
    sens = np.array([[m if s else 0 for m, s in cells]], np.int64)
    got = ck.curve_map(mass, sens, np.array([tenths]), np.array([10]))
    if got.status == "INFEASIBLE":
        assert 10 * sens.sum() > tenths * mass.sum()
    else:
        assert list(zip(got.lo.tolist(), got.hi.tolist())) == brute_curve(mass.tolist(), sens[0].tolist(), tenths, 10)
        total = sum(b - a + 1 for a, b in zip(got.lo, got.hi))
        assert ck.optimal_intervals(mass, sens, np.array([tenths]), np.array([10])) <= total
        covered = {h for a, b in zip(got.lo, got.hi) for h in range(a, b + 1)}
        assert all(h in covered for h, (m, s) in enumerate(cells) if s and m)


class PlainGrowth:
    """Rectangle growth again, with sets of cells and nothing shared with the kernel."""

    def __init__(self, n, mass, sens, num, den, inputs):
        self.n, self.mass, self.sens, self.num, self.den = n, mass, sens, num, den
        self.todo = [r for r in inputs if self.sums(r)[0] > 0]
        self.done = []

    def cells(self, r):
        return {(x, y) for x in range(r[0], r[2] + 1) for y in range(r[1], r[3] + 1)}

    def sums(self, r):
        return sum(self.sens[c] for c in self.cells(r)), sum(self.mass[c] for c in self.cells(r))

    def ok(self, r):
        s, m = self.sums(r)
        return self.den * s <= self.num * m

    def run(self):
        whole = (0, 0, self.n - 1, self.n - 1)
        if not self.todo:
            return [], "EMPTY"
        if not self.ok(whole):
            return [], "INFEASIBLE"
        while self.todo:
            r = self.todo.pop(0)
            while not self.ok(r):
                others = self.todo + self.done
                steps = [(0, 0, 0, 1), (0, -1, 0, 0), (-1, 0, 0, 0), (0, 0, 1, 0)]
                grown = [tuple(a + b for a, b in zip(r, s)) for s in steps]
                grown = [g for g in grown if min(g) >= 0 and max(g) < self.n]
                free = [g for g in grown if not any(self.cells(g) & self.cells(o) for o in others)]
                if free:

                    def worth(g):
                        s, m = self.sums(g)
                        return (Fraction(s, m) if m else 0, -(m - self.sums(r)[1]))

                    r = min(free, key=worth)
                else:
                    boxes = []
                    for g in grown:
                        while True:
                            hit = [o for o in others if self.cells(o) & self.cells(g)]
                            b = (min([g[0], *(o[0] for o in hit)]), min([g[1], *(o[1] for o in hit)]), max([g[2], *(o[2] for o in hit)]), max([g[3], *(o[3] for o in hit)]))
                            if b == g:
                                break
                            g = b
                        boxes.append(g)
                    r = min(boxes, key=lambda b: len(self.cells(b)))
                self.todo = [o for o in self.todo if not self.cells(o) & self.cells(r)]
                self.done = [o for o in self.done if not self.cells(o) & self.cells(r)]
                if r == whole:
                    return [whole], "DEGENERATE"
            self.done.append(r)
        return self.done, "OK"


@settings(max_examples=80, deadline=None)
@given(hs.lists(hs.tuples(hs.integers(0, 9), hs.integers(0, 9), hs.integers(0, 2), hs.integers(0, 2)), min_size=1, max_size=7), hs.integers(2, 8), hs.integers(0, 50))
def test_rect_against_the_plain_form(raw, den, seed):
    inputs, taken = [], set()
    for x, y, w, h in raw:
        r = (x, y, min(x + w, 11), min(y + h, 11))
        c = {(a, b) for a in range(r[0], r[2] + 1) for b in range(r[1], r[3] + 1)}
        if not c & taken:
            taken |= c
            inputs.append(r)
    mass = np.random.default_rng(seed).integers(0, 4, (12, 12))
    sens = np.zeros((1, 12, 12), np.int64)
    for c in taken:
        sens[0][c] = mass[c]
    got = rk.rect_map(mass, sens, [1], [den], inputs)
    assert (got.rects, got.status) == PlainGrowth(12, mass, sens[0], 1, den, inputs).run()
    seen = np.zeros((12, 12), int)
    for r in got.rects:
        seen[r[0] : r[2] + 1, r[1] : r[3] + 1] += 1
        assert den * sens[0][r[0] : r[2] + 1, r[1] : r[3] + 1].sum() <= mass[r[0] : r[2] + 1, r[1] : r[3] + 1].sum()
    assert seen.max(initial=0) <= 1
    if got.status in ("OK", "DEGENERATE"):
        assert all(seen[c] for c in taken if mass[c] and got.status == "OK") or got.status == "DEGENERATE"


def test_scaling_masses_changes_nothing():
    rng = np.random.default_rng(3)
    m = rng.integers(0, 6, 256)
    s = np.where(rng.random(256) < 0.05, m, 0)[None, :]
    a, b = (ck.curve_map(k * m, k * s, np.array([1]), np.array([10])) for k in (1, 7))
    assert a.lo.tolist() == b.lo.tolist() and a.hi.tolist() == b.hi.tolist()


def test_merging_never_raises_sensitivity():
    rng = np.random.default_rng(4)
    for _ in range(300):
        m = rng.integers(0, 9, 2)
        s = np.array([rng.integers(0, x + 1) for x in m])
        p = lambda a, b: Fraction(int(a), int(b)) if b else Fraction(0)
        assert p(s.sum(), m.sum()) <= max(p(s[0], m[0]), p(s[1], m[1]))


@pytest.mark.parametrize("bound", ["0", "1", "-0.1", "1.2"])
def test_bounds_at_or_beyond_the_ends_are_rejected(spark, bound):
    with pytest.raises(ValueError):
        pf.PrivacyProfile({"x": bound})
    b = Fraction(bound)
    with pytest.raises(Exception, match="strictly between"):
        pf.validate(spark.createDataFrame([(1, "x", b.numerator, b.denominator)], pf.PREF_SCHEMA)).collect()


def test_profiles(spark):
    p = pf.PrivacyProfile({"Hospital": "0.4", "Religious": "0.1"})
    df = pf.profiles_df(spark, [p, pf.PrivacyProfile({"Religious": 0.1}).add("Hospital", Fraction(2, 5))])
    sig = pf.profile_signature(df)
    assert sig.select("profile_sig").distinct().count() == 1
    back = pf.from_map(pf.to_map(df)).where("profile_id = 0")
    assert {(r.ftype, Fraction(r.num, r.den)) for r in back.collect()} == {("Hospital", Fraction(2, 5)), ("Religious", Fraction(1, 10))}
    assert {(r.ftype, r.num, r.den) for r in pf.signature_prefs(sig).collect()} == {("Hospital", 2, 5), ("Religious", 1, 10)}
    with pytest.raises(ValueError):
        pf.PrivacyProfile(types={"a"}).add("b", 0.5)


def test_quarters(spark):
    df = spark.createDataFrame([(0, "t", 0, 0, 4, 3), (1, "t", 9, 9, 9, 9), (2, "t", 0, 9, 0, 11)], "feature_id long, ftype string, x0 long, y0 long, x1 long, y1 long")
    size = lambda r: (r.x1 - r.x0 + 1, r.y1 - r.y0 + 1)
    got = {}
    for r in ft.split_quadrants(df).orderBy("feature_id").collect():
        got.setdefault(r.feature_id // 4, []).append(size(r))
    assert got == {0: [(3, 2), (2, 2), (3, 2), (2, 2)], 1: [(1, 1)], 2: [(1, 2), (1, 1)]}
    assert ft.rasterise(ft.split_quadrants(df, 3)).select("gx", "gy").exceptAll(ft.rasterise(df).select("gx", "gy")).count() == 0
    assert ft.split_quadrants(df, 0).count() == 3


def test_curve_columns(spark):
    first = spark.range(4).select(hilbert_cell(F.col("id"), 1).alias("c")).collect()
    assert [(r.c.gx, r.c.gy) for r in first] == [(0, 0), (0, 1), (1, 1), (1, 0)]
    for order in (1, 3, 5):
        n = 1 << order
        r = spark.range(n * n).select(hilbert_cell(F.col("id"), order).alias("c"), "id").select(hilbert_index(F.col("c.gx"), F.col("c.gy"), order).alias("h"), "id")
        assert r.where("h <> id").count() == 0
        assert tuple(curve_adjacency(spark, n).first()) == (n * n - 1, 0)


def test_steps_of_the_curve_between_given_cells(spark):
    some = spark.createDataFrame([(0, 0), (1, 0), (1, 1), (None, 0), (2, 2), (3, 3), (2, None)], "gx long, gy long")
    assert tuple(curve_adjacency(spark, 4, cells=some).first()) == (2, 0)


def test_sensitivity_cases(spark):
    cells = spark.createDataFrame([(0, 0, 1, "a"), (1, 0, 0, None), (2, 0, 1, None), (3, 0, 0, "a")], "gx long, gy long, mass long, ftype string")
    regions = spark.createDataFrame([(1, 0, 0), (2, 0, 0), (2, 2, 0), (3, 3, 0), (4, 9, 9)], "region_id long, gx long, gy long")
    got = {r.region_id: r.psens for r in se.sensitivity(regions, cells).collect()}
    assert got == {1: 1.0, 2: 0.5, 3: 0.0, 4: 0.0}
    prefs = spark.createDataFrame([("a", 1, 2)], "ftype string, num long, den long")
    check = {r.region_id: (r.sensitive, r.satisfied, r.is_cloak) for r in se.cloak_check(regions, cells, prefs).collect()}
    assert check == {1: (True, False, False), 2: (True, True, True), 3: (True, True, True), 4: (False, True, False)}


def test_prefix_over_blocks_equals_one_window(spark):
    df = spark.range(1000).select(F.col("id").alias("h"), (F.col("id") * 7 % 13).alias("x"))
    got = [r.s for r in se.two_level_prefix(df, "h", F.col("x"), "s", 37).orderBy("h").collect()]
    assert got == np.cumsum([k * 7 % 13 for k in range(1000)]).tolist()


def test_partitions(spark):
    p = spark.createDataFrame([(x, y, 2 * y + x) for x in range(2) for y in range(2)], "gx long, gy long, element long")
    coarse = pt.merge_elements(p, F.lit(0), F.lit(1))
    assert pt.is_derived(coarse, p).first().derived and not pt.is_derived(p, coarse).first().derived
    assert {(r.a, r.b) for r in pt.adjacent_pairs(p).collect()} == {(0, 1), (0, 2), (1, 3), (2, 3)}


def test_schema_check(spark):
    df = spark.range(1).select(F.col("id").alias("gx"), F.col("id").alias("gy"), F.col("id").alias("mass"), F.lit("a").alias("ftype"))
    assert schemas.expect(df, schemas.CELLS) is df
    with pytest.raises(ValueError):
        schemas.expect(df.drop("mass"), schemas.CELLS)
    with pytest.raises(ValueError):
        schemas.expect(df.withColumn("mass", F.lit("x")), schemas.CELLS)


def test_golden_walk(spark):
    """Intervals opened and closed before the backward step on the given events (sf0.01)."""
    from semcloak.generate import PackedCells
    from semcloak.plans import inputs as ip

    for count, opened, closed, mean, longest in ((4, 4, 4, 173.25, 314), (8, 6, 6, 250.1667, 844), (12, 10, 9, 211.5556, 844)):
        c = PackedCells(ip.cells(spark, "/root/testdata/sf0.01", "events", count), 64)
        s = c.sens([ip.PLACE])
        g = ck.excess_prefix(c.mass, s, np.array([1]), np.array([10]))
        found, left = ck.scan(g, ck.over_sensitive(c.mass, s, np.array([1]), np.array([10]), False))
        sizes = [b - a + 1 for a, b in found]
        assert (len(found) + (left >= 0), len(found), max(sizes)) == (opened, closed, longest)
        assert math.isclose(np.mean(sizes), mean, abs_tol=1e-4)


def test_touching_inputs_against_a_plain_form():
    import random

    from semcloak.kernels import rect_growth as rk

    rng = random.Random(3)
    for n in (0, 1, 2, 12, 40):
        for size in (2, 6, 15):
            boxes = [(x, y, x + rng.randrange(size), y + rng.randrange(size)) for x, y in ((rng.randrange(60), rng.randrange(60)) for _ in range(n))]
            want = list(boxes)
            again = True
            while again:
                again = False
                for i in range(len(want)):
                    for j in range(i + 1, len(want)):
                        a, b = want[i], want[j]
                        if a[0] <= b[2] and b[0] <= a[2] and a[1] <= b[3] and b[1] <= a[3]:
                            want[i] = (min(a[0], b[0]), min(a[1], b[1]), max(a[2], b[2]), max(a[3], b[3]))
                            del want[j]
                            again = True
                            break
                    if again:
                        break
            assert rk.merge_touching_inputs(boxes) == want
    assert rk.split([(0, 0, 4, 3), (5, 5, 5, 5), (7, 0, 7, 2)], 1) == [(0, 0, 2, 1), (3, 0, 4, 1), (0, 2, 2, 3), (3, 2, 4, 3), (5, 5, 5, 5), (7, 0, 7, 1), (7, 2, 7, 2)]
