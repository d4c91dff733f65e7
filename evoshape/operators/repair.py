"""Cluster repair: each flip changes the clusters near it and nothing else."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.model import MEMBERSHIP, REPAIR_LOG
from evoshape.operators.clustering import labels


class State:
    """Hot sensors with their clusters, in a grid of eps-wide cells. Cluster 0 is noise.

    A neighbourhood is read from nine cells, so a flip costs what its neighbours cost, whatever the state's size.
    """

    def __init__(self, eps: float, min_new_neighbors: int = 1):
        self.eps, self.least = eps, min_new_neighbors
        self.at: dict[int, tuple[float, float]] = {}
        self.cells: dict[tuple[int, int], set[int]] = {}
        self.cluster: dict[int, int] = {}
        self.members: dict[int, set[int]] = {}
        self.fresh = 1
        self.distance_tests = 0

    def _cell(self, x: float, y: float) -> tuple[int, int]:
        return (math.floor(x / self.eps), math.floor(y / self.eps)) if self.eps > 0 else (0, 0)

    def neighbors(self, x: float, y: float, but: int | None = None) -> list[int]:
        cx, cy = self._cell(x, y)
        out = []
        for i in (cx - 1, cx, cx + 1):
            for j in (cy - 1, cy, cy + 1):
                for s in self.cells.get((i, j), ()):
                    u, v = self.at[s]
                    self.distance_tests += 1
                    if s != but and (u - x) * (u - x) + (v - y) * (v - y) <= self.eps * self.eps:
                        out.append(s)
        return sorted(out)

    def find_cluster(self, s: int) -> int:
        return self.cluster[s]

    def near_clusters(self, x: float, y: float, but: int | None = None) -> set[int]:
        return {self.cluster[s] for s in self.neighbors(x, y, but)} - {0}

    def _new(self, points: set[int]) -> int:
        k = self.fresh
        self.fresh += 1
        self.members[k] = set(points)
        for s in points:
            self.cluster[s] = k
        return k

    def seed(self, ids, xs, ys) -> None:
        """Starts from a full clustering of the given hot sensors."""
        for s, x, y in zip(ids, xs, ys):
            self.at[s] = (x, y)
            self.cells.setdefault(self._cell(x, y), set()).add(s)
            self.cluster[s] = 0
        if len(ids):
            order = np.argsort(ids)
            ids, xs, ys = (np.asarray(v)[order] for v in (ids, xs, ys))
            got = labels(ids, xs, ys, self.eps)
            for c in np.unique(got[got >= 0]):
                self._new(set(ids[got == c].tolist()))

    def insert(self, s: int, x: float, y: float) -> str:
        """noise, creation, absorption or merge."""
        if s in self.at:
            return "repeat"
        close = self.neighbors(x, y)
        self.at[s] = (x, y)
        self.cells.setdefault(self._cell(x, y), set()).add(s)
        self.cluster[s] = 0
        loose = {n for n in close if self.cluster[n] == 0}
        near = {self.cluster[n] for n in close} - {0}
        if not near:
            if len(loose) < self.least:
                return "noise"
            self._new(loose | {s})
            return "creation"
        keep = max(near, key=lambda c: (len(self.members[c]), -c))
        joined = loose | {s}
        for c in near - {keep}:
            joined |= self.members.pop(c)
        self.members[keep] |= joined
        for n in joined:
            self.cluster[n] = keep
        return "absorption" if len(near) == 1 else "merge"

    def remove(self, s: int) -> str:
        """noise, leaf, reduction, shrink or split."""
        if s not in self.at:
            return "repeat"
        x, y = self.at.pop(s)
        cell = self.cells[self._cell(x, y)]
        cell.discard(s)
        c = self.cluster.pop(s)
        if c == 0:
            return "noise"
        rest = self.members[c]
        rest.discard(s)
        close = [n for n in self.neighbors(x, y) if self.cluster[n] == c]
        if len(rest) == 1:
            self.members.pop(c)
            self.cluster[rest.pop()] = 0
            return "leaf"
        if len(close) == 1:
            return "leaf"
        # all neighbours pairwise within eps: they hold together without s
        e2 = self.eps * self.eps
        near = lambda p, q: (self.at[p][0] - self.at[q][0]) ** 2 + (self.at[p][1] - self.at[q][1]) ** 2 <= e2
        if all(near(p, q) for k, p in enumerate(close) for q in close[:k]):
            return "reduction"
        parts = self._parts(rest)
        if len(parts) == 1:
            return "shrink"
        self.members.pop(c)
        for part in parts:
            if len(part) == 1:
                self.cluster[part.pop()] = 0
            else:
                self._new(part)
        return "split"

    def _parts(self, points: set[int]) -> list[set[int]]:
        todo, out = set(points), []
        while todo:
            part, stack = set(), [todo.pop()]
            while stack:
                p = stack.pop()
                part.add(p)
                for n in self.neighbors(*self.at[p], but=p):
                    if n in todo:
                        todo.discard(n)
                        stack.append(n)
            out.append(part)
        return out

    def labels(self) -> dict[int, int | None]:
        """Least sensor of each hot sensor's cluster, None for noise."""
        least = {c: min(m) for c, m in self.members.items()}
        return {s: least.get(c) for s, c in self.cluster.items()}


def run(flip_rows: DataFrame, eps: float, epochs: int, min_new_neighbors: int = 1, emit: str = "membership", hits: DataFrame | None = None, chunk: int | None = None, order: str = "removals") -> DataFrame:
    """Repairs clusters flip by flip; keys run in parallel, epochs of a key in turn.

    ``emit``: ``membership`` (every hot sensor and epoch), ``changes`` (only where the cluster changed) or ``log``
    (outcome of each flip). ``chunk`` cuts time into pieces that run in parallel: each starts from the full clusters
    of ``hits`` at its first epoch, which equal the repaired ones (with ``min_new_neighbors=1``). Within an epoch,
    removals go first (or ``insertions``), then by sensor.
    """
    if chunk and (hits is None or min_new_neighbors != 1):
        raise ValueError("chunks need the hits and min_new_neighbors=1")
    size = chunk or epochs
    part = F.floor(F.col("epoch") / F.lit(size))
    rows = flip_rows.select("query_id", "field_id", "epoch", "sensor_id", "x", "y", F.col("op").cast("int").alias("op"))
    if chunk:
        rows = rows.filter(F.col("epoch") % size != 0).unionByName(hits.filter(F.col("epoch") % size == 0).select("query_id", "field_id", "epoch", "sensor_id", "x", "y", F.lit(0).alias("op")))
    first = 1 if order == "removals" else -1
    names = {"membership": MEMBERSHIP, "changes": MEMBERSHIP, "log": REPAIR_LOG}[emit]

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        q, f, p = key
        state, out = State(eps, min_new_neighbors), []
        seeds = pdf[pdf["op"] == 0]
        state.seed(seeds["sensor_id"].tolist(), seeds["x"].tolist(), seeds["y"].tolist())
        todo = pdf[pdf["op"] != 0].assign(k=lambda d: d["op"] * first).sort_values(["epoch", "k", "sensor_id"])
        by = {e: g for e, g in todo.groupby("epoch")}
        known: dict = {}
        for e in range(int(p) * size, min(epochs, (int(p) + 1) * size)):
            for seq, r in enumerate(by[e].itertuples() if e in by else ()):
                before = len(state.members)
                did = state.insert(r.sensor_id, r.x, r.y) if r.op > 0 else state.remove(r.sensor_id)
                if emit == "log":
                    out.append((q, f, e, seq, r.sensor_id, r.op, did, before, len(state.members), state.distance_tests))
                    state.distance_tests = 0
            if emit != "log":
                now = state.labels()
                for s in sorted(now):
                    if emit == "membership" or s not in known or known[s] != now[s]:
                        out.append((q, f, e, s, *state.at[s], float("nan"), now[s]))
                known = now
        cols = [c.split()[0] for c in names.split(", ")]
        df = pd.DataFrame(out, columns=cols)
        return df if emit == "log" else df.astype({"cluster_id": "Int64"})

    return rows.withColumn("part", part).groupBy("query_id", "field_id", "part").applyInPandas(kernel, names)


def refresh(shape_rows: DataFrame, dirty: DataFrame, outlined: DataFrame) -> DataFrame:
    """Shapes after an epoch: clusters named in ``dirty`` come from ``outlined`` (the new outlines), all others are carried over."""
    key = ["query_id", "field_id", "cluster_id"]
    return shape_rows.join(dirty.select(*key).distinct(), key, "left_anti").unionByName(outlined.join(dirty.select(*key).distinct(), key, "left_semi"))


def outlines(membership: DataFrame, queries: DataFrame, max_edge: float, boundary: str | None = None) -> DataFrame:
    """Shapes of every epoch, with ``carried``: only clusters whose sensors changed are outlined, the others keep the outline of their last change."""
    from evoshape.model import KEY
    from evoshape.operators.detect import shapes
    from pyspark.sql import Window

    key = [*KEY, "cluster_id"]
    fresh = shapes(membership.join(dirty_clusters(membership), key, "left_semi"), queries, max_edge, boundary)
    rest = [c for c in fresh.columns if c not in key]
    every = membership.filter("cluster_id is not null").groupBy(*key).agg(F.min("value").alias("least"))
    w = Window.partitionBy("query_id", "field_id", "cluster_id").orderBy("epoch").rowsBetween(Window.unboundedPreceding, 0)
    joined = every.join(fresh.select(*key, F.struct(*rest).alias("s")), key, "left")
    held = joined.withColumn("carried", F.col("s").isNull()).withColumn("s", F.last("s", ignorenulls=True).over(w))
    return held.select(*key, *[F.col("least").alias(c) if c == "min_value" else F.col(f"s.{c}").alias(c) for c in rest], "carried")


def dirty_clusters(membership: DataFrame) -> DataFrame:
    """(query_id, field_id, epoch, cluster_id) of clusters whose set of sensors differs from that of the epoch before."""
    c = membership.filter("cluster_id is not null").groupBy("query_id", "field_id", "epoch", "cluster_id").agg(F.array_sort(F.collect_set("sensor_id")).alias("now"))
    was = c.select("query_id", "field_id", (F.col("epoch") + 1).alias("epoch"), "cluster_id", F.col("now").alias("was"))
    return c.join(was, ["query_id", "field_id", "epoch", "cluster_id"], "left").filter(F.col("was").isNull() | (F.col("now") != F.col("was"))).select("query_id", "field_id", "epoch", "cluster_id")


def intervals(shape_rows: DataFrame, by: str = "cluster_id") -> DataFrame:
    """Shapes with validity (valid_from, valid_to): runs of epochs in which a ring stays the same are one row.

    ``by``: what a shape is followed by, its ``cluster_id`` or, joined from ``detect.lifelines``, its ``line``.
    """
    from pyspark.sql import Window

    key = ["query_id", "field_id", by]
    w = Window.partitionBy(*key).orderBy("epoch")
    same = (F.lag("ring").over(w) == F.col("ring")) & (F.lag("epoch").over(w) == F.col("epoch") - 1)
    marked = shape_rows.withColumn("run", F.sum(F.when(same, 0).otherwise(1)).over(w))
    rest = [c for c in shape_rows.columns if c not in {*key, "epoch"}]
    return marked.groupBy(*key, "run").agg(F.min("epoch").alias("valid_from"), (F.max("epoch") + 1).alias("valid_to"), *[F.first(c).alias(c) for c in rest]).drop("run")
