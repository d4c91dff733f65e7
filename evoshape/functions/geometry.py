"""Planar kernels on lists of points, with exact predicates where doubles cannot decide."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Point = tuple[float, float]

_EPS = 2.0**-53


def orient(a: Point, b: Point, c: Point) -> int:
    """Sign of the turn a, b, c: 1 left, -1 right, 0 straight. Exact."""
    l, r = (a[0] - c[0]) * (b[1] - c[1]), (a[1] - c[1]) * (b[0] - c[0])
    d = l - r
    if abs(d) > 4 * _EPS * (abs(l) + abs(r)):
        return 1 if d > 0 else -1
    ax, ay, bx, by, cx, cy = map(Fraction, (*a, *b, *c))
    e = (ax - cx) * (by - cy) - (ay - cy) * (bx - cx)
    return (e > 0) - (e < 0)


def in_circle(a: Point, b: Point, c: Point, p: Point) -> int:
    """1 if p is inside the circle through the left-turning a, b, c; 0 on it. Exact."""

    def det(ax, ay, bx, by, cx, cy):
        az, bz, cz = ax * ax + ay * ay, bx * bx + by * by, cx * cx + cy * cy
        return ax * (by * cz - bz * cy) - ay * (bx * cz - bz * cx) + az * (bx * cy - by * cx)

    m = [a[0] - p[0], a[1] - p[1], b[0] - p[0], b[1] - p[1], c[0] - p[0], c[1] - p[1]]
    d = det(*m)
    big = max(map(abs, m))
    if abs(d) > 64 * _EPS * big**4:
        return 1 if d > 0 else -1
    px, py = Fraction(p[0]), Fraction(p[1])
    e = det(*(Fraction(v) - w for q in (a, b, c) for v, w in ((q[0], px), (q[1], py))))
    return (e > 0) - (e < 0)


def hull(points: list[Point]) -> list[Point]:
    """Convex hull, counter-clockwise from the least (x, y), corners only; fewer than 3 points if degenerate."""
    ps = sorted(set(points))
    if len(ps) < 3:
        return ps

    def chain(seq):
        out: list[Point] = []
        for p in seq:
            while len(out) > 1 and orient(out[-2], out[-1], p) <= 0:
                out.pop()
            out.append(p)
        return out[:-1]

    out = chain(ps) + chain(reversed(ps))
    return out if len(out) > 2 else [ps[0], ps[-1]]


def area(ring: list[Point]) -> float:
    if len(ring) < 3:
        return 0.0
    x, y = np.array(ring, float).T
    x, y = x - x[0], y - y[0]
    return abs(float((x * np.roll(y, -1) - np.roll(x, -1) * y).sum())) / 2


def perimeter(ring: list[Point]) -> float:
    if len(ring) < 2:
        return 0.0
    p = np.array(ring, float)
    return float(np.hypot(*(np.roll(p, -1, 0) - p).T).sum())


def normal_ring(ring: list[Point]) -> list[Point]:
    """Counter-clockwise, from the least (x, y)."""
    if len(ring) < 3:
        return sorted(ring)
    x, y = np.array(ring, float).T
    x, y = x - x[0], y - y[0]
    if (x * np.roll(y, -1) - np.roll(x, -1) * y).sum() < 0:
        ring = ring[::-1]
    k = ring.index(min(ring))
    return ring[k:] + ring[:k]


def diameter(points: list[Point]) -> float:
    """Greatest distance of two points, by calipers over the hull."""
    h = hull(points)
    n = len(h)
    if n < 2:
        return 0.0
    if n == 2:
        return float(np.hypot(h[0][0] - h[1][0], h[0][1] - h[1][1]))
    best, j = 0.0, 1
    for i in range(n):
        a, b = h[i], h[(i + 1) % n]
        while True:
            c, d = h[j], h[(j + 1) % n]
            best = max(best, (a[0] - c[0]) ** 2 + (a[1] - c[1]) ** 2, (b[0] - c[0]) ** 2 + (b[1] - c[1]) ** 2)
            if (b[0] - a[0]) * (d[1] - c[1]) - (b[1] - a[1]) * (d[0] - c[0]) > 0:
                j = (j + 1) % n
            else:
                break
    return best**0.5


def rotated_box(points: list[Point]) -> list[Point]:
    """The rectangle of least area around the points: one side lies on a hull edge. Ties: the first edge."""
    h = hull(points)
    if len(h) < 3:
        return h
    p = np.array(h, float)
    best = None
    for i in range(len(p)):
        u = p[(i + 1) % len(p)] - p[i]
        u /= np.hypot(*u)
        v = np.array([-u[1], u[0]])
        s, t = p @ u, p @ v
        size = (s.max() - s.min()) * (t.max() - t.min())
        if best is None or size < best[0] * (1 - 1e-12):
            best = (size, [tuple(map(float, a * u + b * v)) for a, b in ((s.min(), t.min()), (s.max(), t.min()), (s.max(), t.max()), (s.min(), t.max()))])
    return normal_ring(best[1])


def circle(points: list[Point]) -> tuple[float, float, float]:
    """Smallest enclosing circle as (x, y, radius), grown over the hull corners in turn."""
    ps = hull(points)
    if not ps:
        return (0.0, 0.0, 0.0)
    tol = 1e-10

    def of(*q):
        if len(q) == 1:
            return (*q[0], 0.0)
        if len(q) == 2:
            return ((q[0][0] + q[1][0]) / 2, (q[0][1] + q[1][1]) / 2, np.hypot(q[0][0] - q[1][0], q[0][1] - q[1][1]) / 2)
        (ax, ay), (bx, by), (cx, cy) = q
        bx, by, cx, cy = bx - ax, by - ay, cx - ax, cy - ay
        d = 2 * (bx * cy - by * cx)
        if d == 0:
            far = max(((q[0], q[1]), (q[0], q[2]), (q[1], q[2])), key=lambda e: np.hypot(e[0][0] - e[1][0], e[0][1] - e[1][1]))
            return of(*far)
        ux, uy = (cy * (bx * bx + by * by) - by * (cx * cx + cy * cy)) / d, (bx * (cx * cx + cy * cy) - cx * (bx * bx + by * by)) / d
        return (ux + ax, uy + ay, np.hypot(ux, uy))

    out = lambda c, p: np.hypot(p[0] - c[0], p[1] - c[1]) > c[2] * (1 + tol) + tol
    c = of(ps[0])
    for i in range(1, len(ps)):
        if out(c, ps[i]):
            c = of(ps[i])
            for j in range(i):
                if out(c, ps[j]):
                    c = of(ps[i], ps[j])
                    for k in range(j):
                        if out(c, ps[k]):
                            c = of(ps[i], ps[j], ps[k])
    return tuple(map(float, c))


def contains(ring: list[Point], p: Point) -> bool:
    """True inside or on the ring."""
    n, odd = len(ring), False
    for i in range(n):
        a, b = ring[i], ring[(i + 1) % n]
        if min(a[0], b[0]) <= p[0] <= max(a[0], b[0]) and min(a[1], b[1]) <= p[1] <= max(a[1], b[1]) and orient(a, b, p) == 0:
            return True
        if (a[1] > p[1]) != (b[1] > p[1]) and (orient(a, b, p) > 0) == (b[1] > a[1]):
            odd = not odd
    return odd


def is_simple(ring: list[Point]) -> bool:
    """No two edges cross or touch except neighbours in their common corner."""
    n = len(ring)
    if n < 3:
        return len(set(ring)) == n
    for i in range(n):
        for j in range(i + 1, n):
            if j == i + 1 or (i == 0 and j == n - 1):
                continue
            a, b, c, d = ring[i], ring[(i + 1) % n], ring[j], ring[(j + 1) % n]
            if orient(a, b, c) * orient(a, b, d) <= 0 and orient(c, d, a) * orient(c, d, b) <= 0 and _boxes_meet(a, b, c, d):
                return False
    return len(set(ring)) == n


def _boxes_meet(a, b, c, d) -> bool:
    return max(min(a[0], b[0]), min(c[0], d[0])) <= min(max(a[0], b[0]), max(c[0], d[0])) and max(min(a[1], b[1]), min(c[1], d[1])) <= min(max(a[1], b[1]), max(c[1], d[1]))


def _edges(ring: list[Point]) -> tuple[np.ndarray, np.ndarray]:
    p = np.array(ring, float).reshape(-1, 2)
    return (p, np.roll(p, -1, 0)) if len(p) > 2 else (p[:1], p[-1:])


def _to_segments(p: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of points to segments, all pairs."""
    d = b - a
    length = np.maximum((d**2).sum(1), 1e-300)
    t = np.clip(((p[:, None] - a[None]) * d[None]).sum(2) / length, 0, 1)
    return np.sqrt((((a[None] + t[..., None] * d[None]) - p[:, None]) ** 2).sum(2))


def ring_distance(r: list[Point], s: list[Point]) -> float:
    """Least distance of two closed regions; 0 if they cross, touch or nest."""
    if not r or not s:
        return float("inf")
    a, b = _edges(r)
    c, d = _edges(s)
    side = lambda p, q, x: (q[:, None, 0] - p[:, None, 0]) * (x[None, :, 1] - p[:, None, 1]) - (q[:, None, 1] - p[:, None, 1]) * (x[None, :, 0] - p[:, None, 0])
    across = (side(a, b, c) * side(a, b, d) < 0) & (side(c, d, a) * side(c, d, b) < 0).T
    if across.any() or (len(s) > 2 and contains(s, r[0])) or (len(r) > 2 and contains(r, s[0])):
        return 0.0
    return float(min(_to_segments(np.array(r, float), c, d).min(), _to_segments(np.array(s, float), a, b).min()))


def hausdorff(r: list[Point], s: list[Point]) -> float:
    """Hausdorff distance of the corner sets."""
    if not r or not s:
        return float("inf")
    p, q = np.array(r, float), np.array(s, float)
    d = np.sqrt(((p[:, None] - q[None]) ** 2).sum(2))
    return float(max(d.min(1).max(), d.min(0).max()))


def relate(r: list[Point], s: list[Point]) -> str:
    """disjoint, touch, overlap, contain (r holds s) or inside."""
    if ring_distance(r, s) > 0:
        return "disjoint"
    if len(r) > 2 and all(contains(r, p) for p in s) and not any(contains(s, p) for p in r):
        return "contain"
    if len(s) > 2 and all(contains(s, p) for p in r):
        return "inside"
    inner = lambda ring, p: contains(ring, p) and _to_segments(np.array([p]), *_edges(ring)).min() > 0
    a, b = _edges(r)
    c, d = _edges(s)
    side = lambda p, q, x: (q[:, None, 0] - p[:, None, 0]) * (x[None, :, 1] - p[:, None, 1]) - (q[:, None, 1] - p[:, None, 1]) * (x[None, :, 0] - p[:, None, 0])
    if ((side(a, b, c) * side(a, b, d) < 0) & (side(c, d, a) * side(c, d, b) < 0).T).any() or any(inner(r, p) for p in s) or any(inner(s, p) for p in r):
        return "overlap"
    return "touch"


# -- the same as column expressions ----------------------------------------------------------------


def area_column(ring: Column) -> Column:
    """Shoelace sum, relative to the first corner."""
    first = ring[0]
    nxt = F.concat(F.slice(ring, 2, F.greatest(F.size(ring) - 1, F.lit(0))), F.slice(ring, 1, 1))
    terms = F.zip_with(ring, nxt, lambda p, q: (p["x"] - first["x"]) * (q["y"] - first["y"]) - (q["x"] - first["x"]) * (p["y"] - first["y"]))
    return F.when(F.size(ring) < 3, F.lit(0.0)).otherwise(F.abs(F.aggregate(terms, F.lit(0.0), lambda s, t: s + t)) / 2)


def centroid_column(ring: Column) -> Column:
    """Mean of the corners."""
    n = F.size(ring)
    return F.struct((F.aggregate(ring, F.lit(0.0), lambda s, p: s + p["x"]) / n).alias("x"), (F.aggregate(ring, F.lit(0.0), lambda s, p: s + p["y"]) / n).alias("y"))


def wkt_column(ring: Column) -> Column:
    """The ring as well-known text; degenerate rings as a point or a line."""
    text = lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))
    corners = F.transform(ring, text)
    return (
        F.when(F.size(ring) == 0, F.lit("POLYGON EMPTY"))
        .when(F.size(ring) == 1, F.concat(F.lit("POINT ("), corners[0], F.lit(")")))
        .when(F.size(ring) == 2, F.concat(F.lit("LINESTRING ("), F.concat_ws(", ", corners), F.lit(")")))
        .otherwise(F.concat(F.lit("POLYGON (("), F.concat_ws(", ", F.concat(corners, F.slice(corners, 1, 1))), F.lit("))")))
    )
