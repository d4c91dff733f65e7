"""Co-occurrence: pairs of shapes whose regions are within d and whose epochs are within delta."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evoshape.functions import geometry as G
from evoshape.operators.zones import FIELD, lca_level

CELL = 250.0


def _points(ring) -> list:
    return [(p["x"], p["y"]) for p in ring]


@F.pandas_udf(T.DoubleType())
def ring_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([G.ring_distance(_points(p), _points(q)) for p, q in zip(a, b)], dtype=float)


@F.pandas_udf(T.DoubleType())
def ring_hausdorff(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([G.hausdorff(_points(p), _points(q)) for p, q in zip(a, b)], dtype=float)


def _centroid_distance(a: str, b: str) -> Column:
    p, q = G.centroid_column(F.col(a)), G.centroid_column(F.col(b))
    return F.sqrt((p["x"] - q["x"]) * (p["x"] - q["x"]) + (p["y"] - q["y"]) * (p["y"] - q["y"]))


def gap2(a: str = "l", b: str = "r") -> Column:
    """Squared gap of two boxes: a lower bound for the distance of what they hold."""
    side = lambda c: F.greatest(F.col(f"{a}.bbox.{c}0") - F.col(f"{b}.bbox.{c}1"), F.col(f"{b}.bbox.{c}0") - F.col(f"{a}.bbox.{c}1"), F.lit(0.0))
    return side("x") * side("x") + side("y") * side("y")


def box_pairs(left: DataFrame, right: DataFrame, keys: list[str], d: float = 0.0, cell: float = CELL) -> DataFrame:
    """Rows (keys, l, r) of two tables (keys, struct with ``bbox``) whose boxes are within d, each pair once: an equi-join on cells, not all pairs of a key."""
    at = lambda c: F.floor(c / F.lit(cell)).cast("long")
    box = lambda s, c, grow=0.0: F.col(f"{s}.bbox.{c}") + F.lit(grow)
    a = left.withColumn("lx", at(box("l", "x0", -d))).withColumn("ly", at(box("l", "y0", -d)))
    a = a.withColumn("cx", F.explode(F.sequence("lx", at(box("l", "x1", d))))).withColumn("cy", F.explode(F.sequence("ly", at(box("l", "y1", d)))))
    b = right.withColumn("rx", at(box("r", "x0"))).withColumn("ry", at(box("r", "y0")))
    b = b.withColumn("cx", F.explode(F.sequence("rx", at(box("r", "x1"))))).withColumn("cy", F.explode(F.sequence("ry", at(box("r", "y1")))))
    p = a.join(b, [*keys, "cx", "cy"]).filter((F.col("cx") == F.greatest("lx", "rx")) & (F.col("cy") == F.greatest("ly", "ry")) & (gap2() <= d * d))
    return p.select(*keys, "l", "r")


def candidates(shape_rows: DataFrame, co_queries: DataFrame, cell: float = CELL) -> DataFrame:
    """Pairs (co_id, d, delta, field_id, l, r) that boxes and epochs allow, each once.

    Both sides go to the cells of their boxes (the left one grown by d) and to blocks of delta + 1 epochs. A pair
    that meets in several cells is kept in the lowest of them. Requests for one predicate pair a shape with later
    ones only.
    """
    cols = ["query_id", "field_id", "epoch", "cluster_id", "ring", "bbox"]
    s = shape_rows.filter("holds").select(*cols)
    q = F.broadcast(co_queries)
    at = lambda c: F.floor(c / F.lit(cell)).cast("long")
    body = F.struct(*[F.col(c) for c in cols])
    left = s.join(q, F.col("query_id") == F.col("left_query")).select("co_id", "d", "delta", "field_id", body.alias("l"), (F.col("left_query") == F.col("right_query")).alias("same"))
    left = left.withColumn("lx", at(F.col("l.bbox.x0") - F.col("d"))).withColumn("ly", at(F.col("l.bbox.y0") - F.col("d")))
    left = left.withColumn("cx", F.explode(F.sequence("lx", at(F.col("l.bbox.x1") + F.col("d"))))).withColumn("cy", F.explode(F.sequence("ly", at(F.col("l.bbox.y1") + F.col("d")))))
    left = left.withColumn("te", F.floor(F.col("l.epoch") / (F.col("delta") + 1)))
    right = s.join(q.select("co_id", "right_query", "delta"), F.col("query_id") == F.col("right_query")).select("co_id", "delta", "field_id", body.alias("r"))
    right = right.withColumn("rx", at(F.col("r.bbox.x0"))).withColumn("ry", at(F.col("r.bbox.y0")))
    right = right.withColumn("cx", F.explode(F.sequence("rx", at(F.col("r.bbox.x1"))))).withColumn("cy", F.explode(F.sequence("ry", at(F.col("r.bbox.y1")))))
    block = F.floor(F.col("r.epoch") / (F.col("delta") + 1))
    right = right.withColumn("te", F.explode(F.when(F.col("delta") == 0, F.array(block)).otherwise(F.array(block - 1, block, block + 1)))).drop("delta")
    p = left.join(right, ["co_id", "field_id", "cx", "cy", "te"])
    p = p.filter((F.col("cx") == F.greatest("lx", "rx")) & (F.col("cy") == F.greatest("ly", "ry")))
    p = p.filter((F.abs(F.col("l.epoch") - F.col("r.epoch")) <= F.col("delta")) & (gap2() <= F.col("d") * F.col("d")))
    own = (F.col("l.epoch") < F.col("r.epoch")) | ((F.col("l.epoch") == F.col("r.epoch")) & (F.col("l.cluster_id") < F.col("r.cluster_id")))
    apart = (F.col("l.query_id") != F.col("r.query_id")) | (F.col("l.epoch") != F.col("r.epoch")) | (F.col("l.cluster_id") != F.col("r.cluster_id"))
    return p.filter(apart & (~F.col("same") | own)).select("co_id", "d", "delta", "field_id", "l", "r")


def measured(pairs: DataFrame, metric: str = "boundary", strict: bool = False) -> DataFrame:
    """co_occurrences of candidate pairs: exact distance, then the request's bound (``strict``: less than d)."""
    dist = {"boundary": lambda: ring_distance("l.ring", "r.ring"), "hausdorff": lambda: ring_hausdorff("l.ring", "r.ring"), "centroid": lambda: _centroid_distance("l.ring", "r.ring")}[metric]()
    m = pairs.withColumn("distance", dist)
    m = m.filter((F.col("distance") < F.col("d")) if strict else (F.col("distance") <= F.col("d")))
    extra = [c for c in pairs.columns if c not in {"co_id", "d", "delta", "field_id", "l", "r"}]
    return m.select("co_id", "field_id", F.col("l.epoch").alias("l_epoch"), F.col("l.cluster_id").alias("l_cluster"), F.col("r.epoch").alias("r_epoch"), F.col("r.cluster_id").alias("r_cluster"), "distance", (F.col("r.epoch") - F.col("l.epoch")).alias("dt"), *extra)


def detect(shape_rows: DataFrame, co_queries: DataFrame, metric: str = "boundary", strict: bool = False) -> DataFrame:
    """All co-occurrences. The box filter is sound for every metric here: none is below the gap of the boxes."""
    return measured(candidates(shape_rows, co_queries), metric, strict)


# -- in the hierarchy ------------------------------------------------------------------------------


def _node(c: Column, level: Column, n: int, size: float) -> Column:
    zone = F.least(F.greatest(F.floor(c * n / F.lit(size)), F.lit(0)), F.lit(n - 1)).cast("int")
    return F.floor(zone / F.pow(F.lit(2.0), level)).cast("int")


def placed(shape_rows: DataFrame, n: int, size: float = FIELD) -> DataFrame:
    """Adds ``own``: the level of the lowest node whose region holds the shape's box."""
    z = lambda c: _node(F.col(f"bbox.{c}"), F.lit(0.0), n, size)
    return shape_rows.withColumn("own", lca_level(z("x0"), z("y0"), z("x1"), z("y1")))


def exported(shape_rows: DataFrame, co_queries: DataFrame, n: int, prune: str = "border", size: float = FIELD) -> DataFrame:
    """Adds ``top``: the highest level that a shape is told to.

    ``none``: the root. ``printed``: a node passes its shapes up only if some pair of its children's shapes is within
    the greatest d. ``border``: a shape goes up while it is within the greatest d of its node's region's border (the
    field's own border does not count), or of the box of a shape kept higher up.
    """
    root = 0
    while (1 << root) < n:
        root += 1
    s = placed(shape_rows.filter("holds"), n, size)
    if prune == "none":
        return s.withColumn("top", F.lit(root))
    most = float(co_queries.agg(F.max("d")).first()[0] or 0.0)
    d = F.lit(most)
    out = s.withColumn("top", F.col("own"))
    side = size / n
    if prune == "border":
        for level in range(root):
            lv = F.lit(float(level))
            low = lambda c, lv=lv: _node(F.col(f"bbox.{c}0"), lv, n, size) * side * F.pow(F.lit(2.0), lv)
            wide = side * (1 << level)
            near = F.lit(False)
            for c in "xy":
                near = near | ((low(c) > 0) & (F.col(f"bbox.{c}0") - low(c) <= d)) | ((low(c) + wide < size) & (low(c) + wide - F.col(f"bbox.{c}1") <= d))
            out = out.withColumn("top", F.when((F.col("top") == level) & near, level + 1).otherwise(F.col("top")))
        # shapes kept at a higher node tell their box downwards
        high = out.filter("own > 0").select("field_id", "epoch", F.struct("cluster_id", "own", "bbox").alias("r"))
        near = box_pairs(out.select("field_id", "epoch", F.struct("query_id", "cluster_id", "bbox").alias("l")), high, ["field_id", "epoch"], most).filter("l.cluster_id <> r.cluster_id")
        up = near.groupBy(F.col("l.query_id").alias("query_id"), "field_id", "epoch", F.col("l.cluster_id").alias("cluster_id")).agg(F.max("r.own").alias("up"))
        return out.join(up, ["query_id", "field_id", "epoch", "cluster_id"], "left").withColumn("top", F.greatest("top", F.coalesce("up", F.lit(0)))).drop("up")
    for level in range(root):
        node = [_node(F.col("bbox.x0"), F.lit(float(level)), n, size), _node(F.col("bbox.y0"), F.lit(float(level)), n, size)]
        here = out.filter(F.col("top") >= level).withColumn("nx", node[0]).withColumn("ny", node[1])
        row = here.select("field_id", "epoch", "nx", "ny", F.struct("query_id", "cluster_id", "ring", "bbox").alias("l"))
        pair = box_pairs(row, row.withColumnRenamed("l", "r"), ["field_id", "epoch", "nx", "ny"], most).filter(F.struct("l.query_id", "l.cluster_id") < F.struct("r.query_id", "r.cluster_id"))
        go = pair.filter(ring_distance("l.ring", "r.ring") <= d).select("field_id", "epoch", "nx", "ny").distinct().withColumn("go", F.lit(True))
        marked = out.withColumn("nx", node[0]).withColumn("ny", node[1]).join(go, ["field_id", "epoch", "nx", "ny"], "left")
        out = marked.withColumn("top", F.when((F.col("top") == level) & F.col("go"), level + 1).otherwise(F.col("top"))).drop("nx", "ny", "go")
    return out


def hierarchical(shape_rows: DataFrame, co_queries: DataFrame, n: int, prune: str = "border", size: float = FIELD) -> DataFrame:
    """co_occurrences with ``level``, zx, zy: each pair is tested once, at the lowest node to which both shapes are told."""
    told = exported(shape_rows, co_queries, n, prune, size).select("query_id", "field_id", "epoch", "cluster_id", "top")
    p = candidates(shape_rows, co_queries)
    z = lambda s, c: _node(F.col(f"{s}.bbox.{c}"), F.lit(0.0), n, size)
    lo = F.least(z("l", "x0"), z("r", "x0")), F.least(z("l", "y0"), z("r", "y0"))
    hi = F.greatest(z("l", "x1"), z("r", "x1")), F.greatest(z("l", "y1"), z("r", "y1"))
    p = p.withColumn("level", lca_level(lo[0], lo[1], hi[0], hi[1]))
    above = lambda c: F.floor(c / F.pow(F.lit(2.0), F.col("level"))).cast("int")
    p = p.withColumn("zx", above(lo[0])).withColumn("zy", above(lo[1]))
    for s in "lr":
        key = [F.col(f"{s}.{c}").alias(f"{s}_{c}") for c in ("query_id", "epoch", "cluster_id")]
        p = p.select("*", *key).join(told.select(F.col("query_id").alias(f"{s}_query_id"), "field_id", F.col("epoch").alias(f"{s}_epoch"), F.col("cluster_id").alias(f"{s}_cluster_id"), F.col("top").alias(f"{s}_top")), [f"{s}_query_id", "field_id", f"{s}_epoch", f"{s}_cluster_id"])
    return measured(p.filter((F.col("level") <= F.col("l_top")) & (F.col("level") <= F.col("r_top"))).select("co_id", "d", "delta", "field_id", "l", "r", "level", "zx", "zy"))


def transitions(co_occ: DataFrame, co_queries: DataFrame, lines: DataFrame) -> DataFrame:
    """(co_id, field_id, l_line, r_line, epoch, change): +1 when a pair becomes valid, -1 the epoch after it was last so, for pairs of one epoch.

    Pairs are of lifelines (``detect.lifelines``), so a cluster that goes on under another name goes on here.
    """
    now = co_occ.filter("dt = 0").join(F.broadcast(co_queries.select("co_id", "left_query", "right_query")), "co_id")
    for s, q in (("l", "left_query"), ("r", "right_query")):
        named = lines.select(F.col("query_id").alias(q), "field_id", F.col("epoch").alias(f"{s}_epoch"), F.col("cluster_id").alias(f"{s}_cluster"), F.col("line").alias(f"{s}_line"))
        now = now.join(named, [q, "field_id", f"{s}_epoch", f"{s}_cluster"])
    now = now.select("co_id", "field_id", "l_line", "r_line", F.col("l_epoch").alias("epoch")).distinct()
    w = Window.partitionBy("co_id", "field_id", "l_line", "r_line").orderBy("epoch")
    on = now.withColumn("p", F.lag("epoch").over(w)).filter(F.col("p").isNull() | (F.col("p") != F.col("epoch") - 1)).drop("p").withColumn("change", F.lit(1))
    off = now.withColumn("p", F.lead("epoch").over(w)).filter(F.col("p").isNull() | (F.col("p") != F.col("epoch") + 1)).drop("p").withColumn("epoch", F.col("epoch") + 1).withColumn("change", F.lit(-1))
    return on.unionByName(off)
