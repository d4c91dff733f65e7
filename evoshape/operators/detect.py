"""Shapes: outline of every cluster, the requests' tests, coverage, purity, lineage and summaries."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evoshape.functions import geometry as G
from evoshape.functions import outline as O
from evoshape.model import KEY, SHAPES
from evoshape.operators import clustering, epochs

CELL = 125.0


def shapes(membership: DataFrame, queries: DataFrame, max_edge: float, boundary: str | None = None, max_points: int | None = None, lam: float | None = None) -> DataFrame:
    """One row for each cluster, qualified or not: outline, area, perimeter, diameter, box, least reading.

    The limit of chi outlines is ``max_edge``, or ``lam`` between each cluster's shortest (0) and longest (1) edge.

    The boundary kind is the request's, or ``boundary`` for all. Requests are a short literal list. Outlines are
    exact at every size; only a caller who gives ``max_points`` has larger clusters thinned first, marked ``approx``.
    """
    kinds = {r["query_id"]: boundary or r["boundary"] or "chi" for r in queries.select("query_id", "boundary").collect()}
    names = [c.split()[0] for c in "query_id field_id epoch cluster_id n_points ring area perimeter diameter bbox min_value approx".split()]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = []
        for (q, f, e, c), g in pdf.groupby(["query_id", "field_id", "epoch", "cluster_id"], sort=True):
            pts = list(zip(g["x"].tolist(), g["y"].tolist()))
            used = O.thin(pts, max_edge) if max_points is not None and len(pts) > max_points else pts
            ring, a = O.by_name(used, kinds.get(q, "chi"), max_edge, lam)
            x, y = g["x"], g["y"]
            rows.append((q, f, e, c, len(pts), [{"x": p, "y": s} for p, s in ring], a, G.perimeter(ring), G.diameter(used), {"x0": x.min(), "y0": y.min(), "x1": x.max(), "y1": y.max()}, g["value"].min(), len(used) < len(pts)))
        return pd.DataFrame(rows, columns=names)

    part = membership.filter("cluster_id is not null").withColumn("part", F.floor(F.col("epoch") / clustering.EPOCHS_PER_CALL))
    return part.groupBy("query_id", "field_id", "part").applyInPandas(run, SHAPES)


def qualify(shape_rows: DataFrame, queries: DataFrame) -> DataFrame:
    """Adds ``holds``; failed shapes stay. Tests: least area, greatest diameter, least coverage where asked for and known."""
    q = F.broadcast(queries.select("query_id", "area_min", "r_max", "theta_min"))
    ok = (F.col("area") >= F.col("area_min")) & (F.col("r_max").isNull() | (F.col("diameter") <= F.col("r_max")))
    if "coverage" in shape_rows.columns:
        ok = ok & (F.col("theta_min").isNull() | (F.col("coverage") >= F.col("theta_min")))
    return shape_rows.join(q, "query_id").withColumn("holds", ok).drop("area_min", "r_max", "theta_min")


def detect_shapes(epoch_readings: DataFrame, sensors: DataFrame, queries: DataFrame, eps: float, max_edge: float | None = None, mode: str = "auto") -> DataFrame:
    """Initial detection: threshold, clusters, outlines, tests."""
    members = clustering.cluster(epochs.hits(epoch_readings, sensors, queries), eps, mode=mode)
    return qualify(shapes(members, queries, max_edge or eps), queries)


# -- what lies inside ------------------------------------------------------------------------------


@F.pandas_udf(T.BooleanType())
def ring_contains(ring: pd.Series, x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([G.contains([(p["x"], p["y"]) for p in r], (a, b)) for r, a, b in zip(ring, x, y)])


def _enclosed(shape_rows: DataFrame, sensors: DataFrame, circle: bool) -> DataFrame:
    """(key, cluster_id, sensor_id) of all sensors inside each shape: cells of the box, then the exact test."""
    key = [*KEY, "cluster_id"]
    cell = lambda c: F.floor(c / F.lit(CELL)).cast("long")
    grow = F.sqrt(F.col("area") / F.lit(np.pi)) if circle else F.lit(0.0)
    centre = G.centroid_column(F.col("ring"))
    s = shape_rows.withColumn("radius", grow).withColumn("centre", centre)
    low_x = F.col("centre.x") - F.col("radius") if circle else F.col("bbox.x0")
    low_y = F.col("centre.y") - F.col("radius") if circle else F.col("bbox.y0")
    high_x = F.col("centre.x") + F.col("radius") if circle else F.col("bbox.x1")
    high_y = F.col("centre.y") + F.col("radius") if circle else F.col("bbox.y1")
    s = s.withColumn("cx", F.explode(F.sequence(cell(low_x), cell(high_x)))).withColumn("cy", F.explode(F.sequence(cell(low_y), cell(high_y))))
    at = sensors.select("field_id", "sensor_id", F.col("x").alias("sx"), F.col("y").alias("sy"), cell(F.col("x")).alias("cx"), cell(F.col("y")).alias("cy"))
    j = s.join(at, ["field_id", "cx", "cy"])
    if circle:
        dx, dy = F.col("sx") - F.col("centre.x"), F.col("sy") - F.col("centre.y")
        inside: Column = dx * dx + dy * dy <= F.col("radius") * F.col("radius") * F.lit(1 + 1e-9)
    else:
        j = j.filter((F.col("sx") >= low_x) & (F.col("sx") <= high_x) & (F.col("sy") >= low_y) & (F.col("sy") <= high_y))
        inside = ring_contains("ring", "sx", "sy")
    return j.filter(inside).select(*key, "sensor_id")


def coverage(shape_rows: DataFrame, sensors: DataFrame, hits: DataFrame, circle: bool = True) -> DataFrame:
    """Adds ``enclosed`` and ``coverage``: the share of enclosed sensors that are hot."""
    key = [*KEY, "cluster_id"]
    inside = _enclosed(shape_rows, sensors, circle).join(hits.select(*KEY, "sensor_id", F.lit(1).alias("hot")), [*KEY, "sensor_id"], "left")
    share = inside.groupBy(*key).agg(F.count(F.lit(1)).alias("enclosed"), (F.count("hot") / F.count(F.lit(1))).alias("coverage"))
    return shape_rows.join(share, key, "left")


def purity(shape_rows: DataFrame, sensors: DataFrame, epoch_readings: DataFrame, queries: DataFrame) -> DataFrame:
    """Adds ``purity`` (share of enclosed sensors that reach the threshold), ``min_inside`` and ``strict`` (no violation)."""
    key = [*KEY, "cluster_id"]
    inside = _enclosed(shape_rows, sensors, circle=False).join(epoch_readings, ["field_id", "epoch", "sensor_id"]).join(F.broadcast(queries.select("query_id", "gamma")), "query_id")
    agg = inside.groupBy(*key).agg(F.avg((F.col("value") >= F.col("gamma")).cast("double")).alias("purity"), F.min("value").alias("min_inside"), F.min(F.col("value") >= F.col("gamma")).alias("strict"))
    return shape_rows.join(agg, key, "left")


def covers(points: DataFrame, hits: DataFrame, eps: float) -> DataFrame:
    """Points (field_id, x, y, any other columns) inside the union of eps-disks of hot sensors, with the requests and epochs for which they are."""
    p = points.withColumn("sensor_id", F.lit(-1).cast("long")) if "sensor_id" not in points.columns else points
    near = clustering.range_join(hits, p, eps, ["field_id"])
    return near.select(F.col("l.query_id").alias("query_id"), "field_id", F.col("l.epoch").alias("epoch"), *[F.col(f"r.{c}").alias(c) for c in points.columns if c != "field_id"]).distinct()


# -- over time -------------------------------------------------------------------------------------


def lineage(membership: DataFrame) -> DataFrame:
    """Links between clusters of consecutive epochs that share sensors, with the event: continue, merge, split, born, died."""
    m = membership.filter("cluster_id is not null").select(*KEY, "sensor_id", "cluster_id")
    nxt = m.select("query_id", "field_id", (F.col("epoch") - 1).alias("epoch"), "sensor_id", F.col("cluster_id").alias("next_id"))
    links = m.join(nxt, [*KEY, "sensor_id"]).groupBy(*KEY, "cluster_id", "next_id").agg(F.count(F.lit(1)).alias("shared"))
    ahead = links.groupBy(*KEY, "cluster_id").agg(F.count(F.lit(1)).alias("ahead"))
    behind = links.groupBy(*KEY, "next_id").agg(F.count(F.lit(1)).alias("behind"))
    event = F.when(F.col("behind") > 1, "merge").when(F.col("ahead") > 1, "split").otherwise("continue")
    linked = links.join(ahead, [*KEY, "cluster_id"]).join(behind, [*KEY, "next_id"]).select(*KEY, "cluster_id", "next_id", "shared", event.alias("event"))
    now = m.select(*KEY, "cluster_id").distinct()
    span = membership.groupBy("query_id", "field_id").agg(F.min("epoch").alias("first"), F.max("epoch").alias("last"))
    died = now.join(links, [*KEY, "cluster_id"], "left_anti").join(span, ["query_id", "field_id"]).filter("epoch < last").select(*KEY, "cluster_id", F.lit(None).cast("long").alias("next_id"), F.lit(0).cast("long").alias("shared"), F.lit("died").alias("event"))
    start = now.select("query_id", "field_id", (F.col("epoch") - 1).alias("epoch"), F.col("cluster_id").alias("next_id"))
    born = start.join(links, [*KEY, "next_id"], "left_anti").join(span, ["query_id", "field_id"]).filter("epoch >= first").select(*KEY, F.lit(None).cast("long").alias("cluster_id"), "next_id", F.lit(0).cast("long").alias("shared"), F.lit("born").alias("event"))
    return linked.unionByName(died).unionByName(born)


def lifelines(membership: DataFrame, lineage_rows: DataFrame | None = None) -> DataFrame:
    """(query_id, field_id, epoch, cluster_id, line): clusters that continue one another have one line, named after its first cluster.

    The name is (epoch, cluster) of the first one in one number: epoch * 2**40 + cluster.
    """
    from evoshape.operators.graph import components

    name = lambda e, c: F.shiftleft(e.cast("long"), 40) + c
    cont = (lineage(membership) if lineage_rows is None else lineage_rows).filter("event = 'continue'")
    links = cont.select("query_id", "field_id", name(F.col("epoch"), F.col("cluster_id")).alias("a"), name(F.col("epoch") + 1, F.col("next_id")).alias("b"))
    named = components(links, ["query_id", "field_id"]).withColumnsRenamed({"component": "line"})
    own = membership.filter("cluster_id is not null").select(*KEY, "cluster_id").distinct().withColumn("node", name(F.col("epoch"), F.col("cluster_id")))
    return own.join(named, ["query_id", "field_id", "node"], "left").select(*KEY, "cluster_id", F.coalesce("line", "node").alias("line"))


def snapshot_summary(membership: DataFrame, qualified: DataFrame) -> DataFrame:
    """Counts by epoch: noise, clusters, shapes that hold and clusters too small."""
    pts = membership.groupBy(*KEY).agg(F.count_if(F.col("cluster_id").isNull()).alias("noise"), F.count(F.lit(1)).alias("hot"))
    sh = qualified.groupBy(*KEY).agg(F.count(F.lit(1)).alias("clusters"), F.count_if("holds").alias("shapes"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return pts.join(sh, KEY, "left").select(*KEY, "hot", "noise", zero("clusters"), zero("shapes"), (F.coalesce("clusters", F.lit(0)) - F.coalesce("shapes", F.lit(0))).alias("too_small"))


def quorum(hits: DataFrame, k: int) -> DataFrame:
    """Cooperative event: epochs in which at least k sensors agree."""
    return hits.groupBy(*KEY).agg(F.countDistinct("sensor_id").alias("sensors")).filter(F.col("sensors") >= k)


def as_of(intervals: DataFrame, epoch: int) -> DataFrame:
    """Shapes valid at an epoch from rows with valid_from and valid_to (null: still valid)."""
    return intervals.filter((F.col("valid_from") <= epoch) & (F.col("valid_to").isNull() | (F.col("valid_to") > epoch)))
