"""Safe zones: which pairs need no distance test while shapes stay near where they were anchored."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.functions import geometry as G

Point = tuple[float, float]


def grow(hull: list[Point], s: float, arc: int = 8) -> list[Point]:
    """The hull widened by s, with arcs of some corners each; for display, tests need only the hull and s."""
    out = []
    for x, y in hull:
        out += [(x + s * np.cos(t), y + s * np.sin(t)) for t in np.linspace(0, 2 * np.pi, 4 * arc, endpoint=False)]
    return G.hull(out)


def inside(ring: list[Point], anchor: list[Point], s: float) -> bool:
    """True if every corner is within s of the convex anchor; as the widened anchor is convex, the whole region is then in it."""
    return all(G.ring_distance([p], anchor) <= s for p in ring)


class Zones:
    """Anchors of a field's shapes, by lifeline.

    ``none``: every pair is tested. ``current``: a pair is skipped if the present hulls are more than d apart.
    ``anchored``: it is skipped if the anchored hulls are more than d + 2 s apart and both shapes are within s of
    their anchors. ``printed``: one radius for all, half the least d; a pair is skipped if the widened anchors are
    apart and both shapes are inside them. The last can miss pairs.
    """

    def __init__(self, zone: str, s: float, d: dict[int, float]):
        self.zone, self.d = zone, d
        self.s = min(d.values(), default=0.0) / 2 if zone == "printed" else s
        self.anchor: dict = {}
        self.far: dict = {}
        self.known: dict = {}
        self.reanchored = 0
        self.tests = 0

    def step(self, rings: dict) -> None:
        """Takes one epoch's rings by lifeline; lifelines that ended lose their anchor, shapes that left their zone get a new one."""
        for k in [k for k in self.anchor if k not in rings]:
            del self.anchor[k]
            for pair in self.known.pop(k, ()):
                self.far.pop(pair, None)
        self.rings = rings
        self.hulls = {k: G.hull(r) for k, r in rings.items()}
        for k, r in rings.items():
            if k not in self.anchor or not inside(r, self.anchor[k], self.s):
                self.anchor[k] = self.hulls[k]
                self.reanchored += 1
                for pair in self.known.pop(k, ()):
                    self.far.pop(pair, None)

    def _anchors_apart(self, a, b) -> float:
        """Distance of two anchors, measured once for as long as both stay."""
        pair = (min(a, b), max(a, b))
        if pair not in self.far:
            self.tests += 1
            self.far[pair] = G.ring_distance(self.anchor[a], self.anchor[b])
            for k in pair:
                self.known.setdefault(k, set()).add(pair)
        return self.far[pair]

    def skip(self, co_id: int, a, b) -> bool:
        d = self.d[co_id]
        if self.zone == "none":
            return False
        if self.zone == "current":
            self.tests += 1
            return G.ring_distance(self.hulls[a], self.hulls[b]) > d
        far = self._anchors_apart(a, b)
        return far > 2 * self.s if self.zone == "printed" else far > d + 2 * self.s


PRUNED = "co_id int, field_id bigint, epoch bigint, l_cluster bigint, r_cluster bigint, skipped boolean, holds boolean, distance double, zone_tests bigint"


def lifelines(shape_rows: DataFrame, lineage_rows: DataFrame) -> DataFrame:
    """Adds ``prev``: the cluster of the epoch before that this one continues (neither merged nor split)."""
    cont = lineage_rows.filter("event = 'continue'").select("query_id", "field_id", (F.col("epoch") + 1).alias("epoch"), F.col("next_id").alias("cluster_id"), F.col("cluster_id").alias("prev"))
    return shape_rows.join(cont, ["query_id", "field_id", "epoch", "cluster_id"], "left")


def prune(shape_rows: DataFrame, co_queries: DataFrame, zone: str = "anchored", s: float = 50.0, verify: bool = False, chunk: int = 24) -> DataFrame:
    """Every same-epoch pair of qualifying shapes and request: skipped, or tested and then with its distance.

    Expects ``prev`` (``lifelines``). A pair that a zone lets go is not measured: its ``holds`` and ``distance`` are
    null; ``verify`` measures it all the same, so that misses can be counted. ``zone_tests`` are the distances of
    anchors or hulls that the zones themselves took, since the row before. Chunks of epochs of a field run in parallel,
    each with anchors of its own; requests are a short list.
    """
    asked = [tuple(r) for r in co_queries.filter("delta = 0").select("co_id", "left_query", "right_query", "d").collect()]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        state, out, lines = Zones(zone, s, {c: d for c, _, _, d in asked}), [], {}
        f, fresh = pdf["field_id"].iloc[0], 0
        for e, g in pdf.sort_values(["epoch", "query_id", "cluster_id"]).groupby("epoch"):
            now = {}
            for r in g.itertuples():
                k = lines.get((r.query_id, int(r.prev))) if r.prev is not None and r.prev == r.prev else None
                if k is None or lines.get("epoch") != e - 1:
                    fresh += 1
                    k = fresh
                now[r.query_id, r.cluster_id] = k
            lines = {**now, "epoch": e}
            rings = {now[r.query_id, r.cluster_id]: [(p["x"], p["y"]) for p in r.ring] for r in g.itertuples()}
            state.step(rings)
            by: dict = {}
            for q, c in now:
                by.setdefault(q, []).append(c)
            for co, lq, rq, d in asked:
                for a in sorted(by.get(lq, [])):
                    for b in sorted(by.get(rq, [])):
                        if (lq == rq and a >= b) or (lq, a) == (rq, b):
                            continue
                        x, y = now[lq, a], now[rq, b]
                        skipped = state.skip(co, x, y)
                        dist = None if skipped and not verify else G.ring_distance(rings[x], rings[y])
                        out.append((co, f, e, a, b, skipped, None if dist is None else dist <= d, dist, state.tests))
                        state.tests = 0
        return pd.DataFrame(out, columns=[c.split()[0] for c in PRUNED.split(", ")]).astype({"holds": "boolean", "distance": "float64"})

    rows = shape_rows.filter("holds").select("query_id", "field_id", "epoch", "cluster_id", "ring", "prev", F.floor(F.col("epoch") / chunk).alias("part"))
    return rows.groupBy("field_id", "part").applyInPandas(run, PRUNED)


def summary(pruned: DataFrame) -> DataFrame:
    """pairs, skipped, tested, zone_tests, co-occurring and, of verified rows, missed (skipped though co-occurring)."""
    return pruned.groupBy("co_id").agg(
        F.count(F.lit(1)).alias("pairs"), F.count_if("skipped").alias("skipped"), F.count_if(~F.col("skipped")).alias("tested"), F.sum("zone_tests").alias("zone_tests"),
        F.count_if("holds").alias("co_occurring"), F.count_if(F.col("skipped") & F.col("holds")).alias("missed"),
    )
