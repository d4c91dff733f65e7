"""Planar kernels and cluster repair on worked examples and random inputs."""

import itertools
import math
import random
from collections import Counter

import numpy as np
import pytest

from evoshape.functions import geometry as G
from evoshape.functions import outline as O
from evoshape.operators import clustering
from evoshape.operators.repair import State
from evoshape.operators.safezone import Zones

L_SHAPE = [(x, y) for y in (0, 1) for x in range(5)] + [(x, y) for y in (2, 3, 4) for x in (0, 1)]
DUMBBELL = [(0, 0), (1, 0), (0, 1), (1, 1), (4, 0), (5, 0), (4, 1), (5, 1), (2, 0.5), (3, 0.5)]


def square(x, y, a=1):
    return [(x, y), (x + a, y), (x + a, y + a), (x, y + a)]


def test_l_shape():
    assert G.area(G.hull(L_SHAPE)) == 11.5
    assert [G.area(O.chi(L_SHAPE, e)) for e in (1, 1.1, 1.5, 4.25)] == [7, 7, 7.5, 11.5]
    assert G.area(O.chi(L_SHAPE, lam=1)) == 11.5


def test_alpha_splits_where_chi_does_not():
    rings, area = O.alpha(DUMBBELL, 1 / 0.75)
    assert len(rings) == 2 and area == pytest.approx(3)
    ring = O.chi(DUMBBELL, 1.2)
    assert G.is_simple(ring) and 3 < G.area(ring) < 5 == G.area(G.hull(DUMBBELL))


def test_boxes_and_circle():
    d = [(1, 0), (0, 1), (-1, 0), (0, -1)]
    assert G.area(O.box(d)) == 4 and G.area(G.rotated_box(d)) == pytest.approx(2)
    assert G.circle(d) == pytest.approx((0, 0, 1)) and G.diameter(d) == 2 and G.area(G.hull(d)) == 2


@pytest.mark.parametrize("points", [[], [(0, 0)], [(0, 0), (1, 1)], [(0, 0), (1, 1), (2, 2)], [(0, 0)] * 3])
def test_degenerate_outlines(points):
    for kind in ("chi", "hull", "bbox", "rotated", "alpha"):
        if points or kind != "circle":
            assert O.by_name(points, kind, 1.0)[1] == 0 or kind == "bbox"


def test_ring_distance():
    a = square(0, 0)
    assert G.ring_distance(a, square(3, 0)) == 2
    assert G.ring_distance(a, square(4, 5)) == 5
    assert G.ring_distance(a, [(2, 0.5), (3, 0), (3, 1)]) == 1
    assert G.ring_distance(a, square(0.5, 0.5)) == 0
    assert G.ring_distance(square(-5, -5, 10), a) == 0
    assert [G.relate(a, r) for r in (square(3, 0), square(1, 0), square(0.5, 0.5), square(-5, -5, 10))] == ["disjoint", "touch", "overlap", "inside"]
    assert G.relate(square(-5, -5, 10), a) == "contain"


def brute_chi(p, limit):
    tris = []
    for t in itertools.combinations(range(len(p)), 3):
        o = G.orient(*(p[k] for k in t))
        if o:
            t = t if o > 0 else (t[0], t[2], t[1])
            if all(G.in_circle(*(p[k] for k in t), p[m]) <= 0 for m in range(len(p)) if m not in t):
                tris.append(t)
    while True:
        count = Counter(frozenset(e) for t in tris for e in ((t[0], t[1]), (t[1], t[2]), (t[2], t[0])))
        rim = {e for e, k in count.items() if k == 1}
        on = {v for e in rim for v in e}
        best = max(((math.dist(p[u], p[v]), t) for t in tris for u, v, w in (t, t[1:] + t[:1], t[2:] + t[:2]) if frozenset((u, v)) in rim and w not in on and math.dist(p[u], p[v]) > limit), default=None)
        if best is None:
            return sum(G.area([p[k] for k in t]) for t in tris)
        tris.remove(best[1])


def test_outlines_are_simple_and_hold_all_points():
    r = random.Random(5)
    for k in range(120):
        n = r.randint(3, 30)
        p = sorted({(r.randint(0, 9), r.randint(0, 9)) if k % 2 else (r.random() * 300, r.random() * 300) for _ in range(n)})
        h = G.hull(p)
        if len(h) < 3:
            continue
        tris = O.Triangulation([tuple(map(float, q)) for q in p]).triangles()
        assert sum(G.area([p[i] for i in t]) for t in tris) == pytest.approx(G.area(h))
        for limit in (1, 60, 1e9):
            c = O.chi(p, limit)
            assert G.is_simple(c) and all(G.contains(c, q) for q in p) and set(c) <= {tuple(map(float, q)) for q in p}
            assert G.area(c) <= G.area(h) + 1e-9
        assert G.area(O.chi(p, 1e9)) == pytest.approx(G.area(h))
        if k % 2 == 0 and n < 16:
            assert G.area(O.chi(p, 60)) == pytest.approx(brute_chi(p, 60))


def test_area_column_matches_kernel(spark):
    from pyspark.sql import functions as F

    rings = [square(0, 0), [(0, 0), (4, 0), (0, 3)], [(0, 0), (1, 1)], []]
    rows = [([{"x": float(x), "y": float(y)} for x, y in r],) for r in rings]
    df = spark.createDataFrame(rows, "ring array<struct<x:double,y:double>>")
    assert [r[0] for r in df.select(G.area_column(F.col("ring"))).collect()] == [G.area(r) for r in rings]


# -- repair ----------------------------------------------------------------------------------------


def state(points, eps=1.0, least=1):
    s = State(eps, least)
    for i, (x, y) in enumerate(points):
        s.insert(i, x, y)
    return s


def test_insert_outcomes():
    assert state([(0, 0)]).insert(9, 5, 0) == "noise"
    assert state([(0, 0)]).insert(9, 1, 0) == "creation"
    assert state([(0, 0)], least=3).insert(9, 1, 0) == "noise"
    assert state([(0, 0), (1, 0)]).insert(9, 2, 0) == "absorption"
    assert state([(0, 0), (1, 0), (3, 0), (4, 0)]).insert(9, 2, 0) == "merge"
    s = state([(0, 0), (1, 0), (3, 0), (4, 0), (2, 1)])
    assert s.insert(9, 2, 0) == "merge" and len(next(iter(s.members.values()))) == 6


def test_remove_outcomes():
    s = state([(0, 0)])
    assert s.remove(0) == "noise" and not s.at
    line = [(k, 0) for k in range(5)]
    assert state(line).remove(4) == "leaf"
    assert state([(0, 0), (0.6, 0), (0, 0.6)]).remove(0) == "reduction"
    s = state(line)
    assert s.remove(2) == "split" and sorted(map(sorted, s.members.values())) == [[0, 1], [3, 4]]
    ring = [(x, y) for x in range(3) for y in range(3) if (x, y) != (1, 1)]
    s = state(ring)
    assert s.remove(0) == "shrink" and len(s.members) == 1
    s = state([(0, 0), (1, 0)])
    s.remove(1)
    assert s.labels() == {0: None}


def test_repair_equals_clustering_anew():
    r = np.random.default_rng(3)
    for _ in range(6):
        xy = r.random((50, 2)) * 1000
        s, hot = State(110.0), set()
        for k in r.integers(0, 50, 150).tolist():
            if k in hot:
                hot.discard(k)
                s.remove(k)
            else:
                hot.add(k)
                s.insert(k, *xy[k])
            ids = np.array(sorted(hot), np.int64)
            want = clustering.labels(ids, xy[ids, 0], xy[ids, 1], 110.0) if len(ids) else np.zeros(0)
            assert s.labels() == {int(i): (None if c < 0 else int(c)) for i, c in zip(ids, want)}


def test_sweep_nests():
    r = np.random.default_rng(4)
    ids, x, y, v = np.arange(120), r.random(120) * 500, r.random(120) * 500, r.random(120) * 100
    by = clustering.sweep(ids, x, y, v, [30.0, 60.0, 80.0], 60.0)
    for g, got in by.items():
        hot = v >= g
        assert (got[hot] == clustering.labels(ids[hot], x[hot], y[hot], 60.0)).all()
    for c in np.unique(by[80.0][by[80.0] >= 0]):
        assert len(np.unique(by[30.0][by[80.0] == c])) == 1


def test_printed_safe_zone_misses_what_the_anchored_one_tests():
    box = lambda right, left: [(left, 0.0), (right, 0.0), (right, 1.0), (left, 1.0)]
    for zone, skipped in (("printed", True), ("anchored", False), ("current", False)):
        z = Zones(zone, 5.0, {1: 10.0})
        z.step({"p": box(0.0, -20.0), "q": box(31.0, 11.0)})
        z.step({"p": box(4.0, -16.0), "q": box(27.0, 7.0)})
        assert G.ring_distance(z.rings["p"], z.rings["q"]) == 3
        assert z.skip(1, "p", "q") is skipped, zone


def test_anchored_zone_never_misses():
    r = np.random.default_rng(6)
    for zone in ("anchored", "current"):
        z, at = Zones(zone, 50.0, {1: 100.0}), r.random((6, 2)) * 1000
        for _ in range(40):
            at += r.normal(0, 25, at.shape)
            z.step({k: square(float(x), float(y), 30.0) for k, (x, y) in enumerate(at)})
            for a, b in itertools.combinations(range(6), 2):
                if z.skip(1, a, b):
                    assert G.ring_distance(z.rings[a], z.rings[b]) > 100
