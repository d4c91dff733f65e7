"""Density clusters of hot sensors: neighbour graph, in-memory kernel, distributed path, threshold sweep."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.model import KEY, MEMBERSHIP
from evoshape.operators.graph import components

#: Epochs that one call of a kernel takes together, to spread the cost of a call over many small groups.
EPOCHS_PER_CALL = 8
#: Hot sensors of one (query, field, epoch) beyond which the distributed path is taken.
MAX_GROUP = 100_000


# -- kernels ---------------------------------------------------------------------------------------


def eps_graph(x: np.ndarray, y: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j within eps, through a grid of eps-wide cells."""
    n = len(x)
    if n < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    near = lambda a, b: (x[a] - x[b]) * (x[a] - x[b]) + (y[a] - y[b]) * (y[a] - y[b]) <= eps * eps
    if n <= 64 or eps <= 0:
        i, j = np.triu_indices(n, 1)
        k = near(i, j)
        return i[k], j[k]
    cx, cy = np.floor(x / eps).astype(np.int64), np.floor(y / eps).astype(np.int64)
    order = np.lexsort((cy, cx))
    cells: dict[tuple[int, int], np.ndarray] = {}
    at = np.flatnonzero(np.concatenate([[True], (np.diff(cx[order]) != 0) | (np.diff(cy[order]) != 0)]))
    for part in np.split(order, at[1:]):
        cells[int(cx[part[0]]), int(cy[part[0]])] = part
    left, right = [], []
    for (u, v), a in cells.items():
        i, j = np.triu_indices(len(a), 1)
        left.append(a[i])
        right.append(a[j])
        for du, dv in ((1, -1), (1, 0), (1, 1), (0, 1)):
            b = cells.get((u + du, v + dv))
            if b is not None:
                left.append(np.repeat(a, len(b)))
                right.append(np.tile(b, len(a)))
    i, j = np.concatenate(left), np.concatenate(right)
    k = near(i, j)
    i, j = i[k], j[k]
    return np.minimum(i, j), np.maximum(i, j)


class Union:
    """Disjoint sets whose name is their least index."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, a: int) -> int:
        while self.up[a] != a:
            self.up[a] = self.up[self.up[a]]
            a = self.up[a]
        return a

    def join(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)


def labels(ids: np.ndarray, x: np.ndarray, y: np.ndarray, eps: float, min_pts: int = 1, self_counts: bool = False) -> np.ndarray:
    """Least sensor id of each point's cluster, -1 for noise. Points must come sorted by id."""
    n = len(ids)
    i, j = eps_graph(x, y, eps)
    degree = np.bincount(np.concatenate([i, j]), minlength=n)
    core = degree + self_counts >= min_pts
    sets = Union(n)
    for a, b in zip(i[core[i] & core[j]].tolist(), j[core[i] & core[j]].tolist()):
        sets.join(a, b)
    root = np.array([sets.find(k) if c else -1 for k, c in enumerate(core.tolist())], np.int64)
    # a border point goes to the reachable cluster of least id
    for a, b in ((i, j), (j, i)):
        edge = ~core[a] & core[b]
        for p, q in zip(a[edge].tolist(), b[edge].tolist()):
            root[p] = root[q] if root[p] < 0 else min(root[p], root[q])
    # a border point may carry the least id of its cluster
    out = np.full(n, -1, np.int64)
    for k in np.unique(root[root >= 0]):
        inside = root == k
        out[inside] = ids[inside].min()
    return out


def grouped_graph(x: np.ndarray, y: np.ndarray, group: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within eps of each other and of one group (integers from 0), all groups at once."""
    n, side = len(x), abs(eps) or 1.0

    def packed(c: np.ndarray) -> np.ndarray:
        """Cells along one axis, numbered so that only neighbours differ by one."""
        used, at = np.unique(np.floor(c / side), return_inverse=True)
        return np.cumsum(np.concatenate([[1], np.minimum(np.diff(used), 2)])).astype(np.int64)[at]

    if n < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cx, cy = packed(x), packed(y)
    high = int(cy.max()) + 2
    cell = (group * (int(cx.max()) + 2) + cx) * high + cy
    order = np.argsort(cell, kind="stable")
    cell, left, right = cell[order], [], []
    for step in (0, high - 1, high, high + 1, 1):
        first = np.arange(1, n + 1) if step == 0 else np.searchsorted(cell, cell + step, "left")
        many = np.searchsorted(cell, cell + step, "right") - first
        i = np.repeat(np.arange(n), many)
        j = np.arange(len(i)) + np.repeat(first - (np.cumsum(many) - many), many)
        i, j = order[i], order[j]
        near = (x[i] - x[j]) * (x[i] - x[j]) + (y[i] - y[j]) * (y[i] - y[j]) <= eps * eps
        left.append(i[near])
        right.append(j[near])
    return np.concatenate(left), np.concatenate(right)


def roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Least index of each point's component under the pairs i, j."""
    up = np.arange(n)
    while len(i):
        a, b = up[i], up[j]
        apart = a != b
        i, j, a, b = i[apart], j[apart], a[apart], b[apart]
        np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(up, up[up]):
            up = up[up]
    return up


def grouped_labels(ids: np.ndarray, x: np.ndarray, y: np.ndarray, group: np.ndarray, eps: float) -> np.ndarray:
    """``labels`` with one neighbour as density, for many small groups in one pass. Points must come sorted by id."""
    i, j = grouped_graph(x, y, group, eps)
    out = ids[roots(len(ids), i, j)]
    out[np.bincount(np.concatenate([i, j]), minlength=len(ids)) == 0] = -1
    return out


def sweep(ids: np.ndarray, x: np.ndarray, y: np.ndarray, value: np.ndarray, gammas: list[float], eps: float) -> dict[float, np.ndarray]:
    """Labels at every threshold by one pass: neighbour pairs join as the threshold falls below both values. -2: not hot."""
    i, j = eps_graph(x, y, eps)
    weight = np.minimum(value[i], value[j])
    order = np.argsort(-weight, kind="stable")
    i, j, weight = i[order].tolist(), j[order].tolist(), weight[order]
    sets, linked, at, out = Union(len(ids)), np.zeros(len(ids), bool), 0, {}
    for g in sorted(gammas, reverse=True):
        while at < len(i) and weight[at] >= g:
            sets.join(i[at], j[at])
            linked[i[at]] = linked[j[at]] = True
            at += 1
        got = np.array([ids[sets.find(k)] if linked[k] else -1 for k in range(len(ids))], np.int64)
        got[value < g] = -2
        out[g] = got
    return out


# -- operators -------------------------------------------------------------------------------------


def range_join(left: DataFrame, right: DataFrame, eps: float, keys: list[str], half: bool = False) -> DataFrame:
    """Pairs (columns l, r: structs of both rows) with points x, y within eps: equal keys and neighbouring eps-wide cells.

    ``half``: left and right are the same rows; each pair comes once, by sensor_id.
    """
    cell = lambda c: F.floor(F.col(c) / F.lit(eps)).cast("long")
    shifts = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (-1, 0, 1) for b in (-1, 0, 1)])
    names = lambda df: F.struct(*[F.col(c) for c in df.columns])
    l = left.select(*keys, names(left).alias("l"), cell("x").alias("cx"), cell("y").alias("cy"))
    r = right.select(*keys, names(right).alias("r"), cell("x").alias("cx"), cell("y").alias("cy")).withColumn("s", F.explode(shifts))
    r = r.select(*keys, "r", (F.col("cx") + F.col("s.a")).alias("cx"), (F.col("cy") + F.col("s.b")).alias("cy"))
    dx, dy = F.col("l.x") - F.col("r.x"), F.col("l.y") - F.col("r.y")
    near = dx * dx + dy * dy <= F.lit(eps) * F.lit(eps)
    if half:
        near = near & (F.col("l.sensor_id") < F.col("r.sensor_id"))
    return l.join(r, [*keys, "cx", "cy"]).filter(near).select(*keys, "l", "r")


def eps_pairs(hits: DataFrame, eps: float) -> DataFrame:
    """Neighbour graph: (query_id, field_id, epoch, a, b, d2) with a < b within eps."""
    p = range_join(hits, hits, eps, KEY, half=True)
    dx, dy = F.col("l.x") - F.col("r.x"), F.col("l.y") - F.col("r.y")
    return p.select(*KEY, F.col("l.sensor_id").alias("a"), F.col("r.sensor_id").alias("b"), (dx * dx + dy * dy).alias("d2"))


def cluster(hits: DataFrame, eps: float, min_pts: int = 1, self_counts: bool = False, mode: str = "auto", max_group: int = MAX_GROUP) -> DataFrame:
    """membership: every hit with the least sensor id of its cluster, null for noise.

    A sensor is a core if at least ``min_pts`` others (or, with ``self_counts``, itself among them) are within eps.
    ``kernel``: one call holds some epochs of one field. ``distributed``: the neighbour graph as a join and its
    components by rounds; no group ever meets in one task. ``auto`` looks at the largest group.
    """
    if mode == "auto":
        largest = hits.groupBy(*KEY).count().agg(F.max("count")).first()[0] or 0
        mode = "kernel" if largest <= max_group else "distributed"
    if mode == "distributed":
        return _distributed(hits, eps, min_pts, self_counts)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, g in pdf.sort_values(["epoch", "sensor_id"]).groupby("epoch", sort=True):
            got = labels(g["sensor_id"].to_numpy(), g["x"].to_numpy(), g["y"].to_numpy(), eps, min_pts, self_counts)
            out.append(g.drop(columns="part").assign(cluster_id=pd.array(np.where(got < 0, 0, got), "Int64")).assign(cluster_id=lambda d, got=got: d["cluster_id"].mask(got < 0)))
        return pd.concat(out)

    part = hits.select(*KEY, "sensor_id", "x", "y", "value").withColumn("part", F.floor(F.col("epoch") / EPOCHS_PER_CALL))
    return part.groupBy("query_id", "field_id", "part").applyInPandas(run, MEMBERSHIP)


def _distributed(hits: DataFrame, eps: float, min_pts: int, self_counts: bool) -> DataFrame:
    pairs = eps_pairs(hits, eps)
    both = pairs.select(*KEY, "a", "b").unionByName(pairs.select(*KEY, F.col("b").alias("a"), F.col("a").alias("b")))
    degree = both.groupBy(*KEY, "a").count()
    base = hits.select(*KEY, "sensor_id", "x", "y", "value")
    cores = base.join(degree.withColumnRenamed("a", "sensor_id"), [*KEY, "sensor_id"], "left").filter(F.coalesce("count", F.lit(0)) + F.lit(int(self_counts)) >= min_pts).select(*KEY, F.col("sensor_id").alias("node"))
    core_edges = both.join(cores.withColumnRenamed("node", "a"), [*KEY, "a"], "left_semi").join(cores.withColumnRenamed("node", "b"), [*KEY, "b"], "left_semi")
    named = components(core_edges, KEY)
    full = cores.join(named, [*KEY, "node"], "left").select(*KEY, "node", F.coalesce("component", "node").alias("root"))
    border = both.join(full.withColumnRenamed("node", "b"), [*KEY, "b"]).join(cores.withColumnRenamed("node", "a"), [*KEY, "a"], "left_anti").groupBy(*KEY, F.col("a").alias("node")).agg(F.min("root").alias("root"))
    every = full.unionByName(border)
    least = every.groupBy(*KEY, "root").agg(F.min("node").alias("cluster_id"))
    final = every.join(least, [*KEY, "root"]).select(*KEY, F.col("node").alias("sensor_id"), "cluster_id")
    return base.join(final, [*KEY, "sensor_id"], "left").select(*KEY, "sensor_id", "x", "y", "value", "cluster_id")


def sweep_clusters(epoch_readings: DataFrame, sensors: DataFrame, queries: DataFrame, eps: float) -> DataFrame:
    """membership at the thresholds of all requests by one clustering for each field and epoch. Requests are a short literal list."""
    asked = [(r["query_id"], r["gamma"]) for r in queries.select("query_id", "gamma").collect()]
    gammas = sorted({g for _, g in asked})
    hot = epoch_readings.filter(F.col("value") >= (gammas[0] if gammas else float("inf"))).join(sensors, ["field_id", "sensor_id"])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, g in pdf.sort_values(["epoch", "sensor_id"]).groupby("epoch", sort=True):
            by = sweep(g["sensor_id"].to_numpy(), g["x"].to_numpy(), g["y"].to_numpy(), g["value"].to_numpy(), gammas, eps)
            for q, gamma in asked:
                got = by[gamma]
                k = got > -2
                ids = pd.Series(got[k], dtype="Int64").mask(got[k] < 0)
                out.append(g.drop(columns="part")[k].assign(query_id=np.int32(q), cluster_id=ids.to_numpy(dtype=object, na_value=None)))
        return pd.concat(out)[[c.split()[0] for c in MEMBERSHIP.split(", ")]].astype({"cluster_id": "Int64"})

    part = hot.select("field_id", "epoch", "sensor_id", "x", "y", "value").withColumn("part", F.floor(F.col("epoch") / EPOCHS_PER_CALL))
    return part.groupBy("field_id", "part").applyInPandas(run, MEMBERSHIP)


def noise(membership: DataFrame) -> DataFrame:
    """Isolated hits."""
    return membership.filter("cluster_id is null").drop("cluster_id")


def isolated(hits: DataFrame, eps: float) -> DataFrame:
    """Isolated hits without clustering: those in no neighbour pair."""
    p = eps_pairs(hits, eps)
    touched = p.select(*KEY, F.explode(F.array("a", "b")).alias("sensor_id")).distinct()
    return hits.join(touched, [*KEY, "sensor_id"], "left_anti")
