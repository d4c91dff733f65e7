"""Zones, principals, and detection that works in zones first and merges over borders."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from evoshape.model import KEY
from evoshape.operators import clustering
from evoshape.operators.graph import components
from evoshape.storage import settle

FIELD = 1000.0


def assign(points: DataFrame, n: int, size: float = FIELD) -> DataFrame:
    """Adds zx, zy: the cell of an n x n grid. Points on the outer border belong to the last cell."""
    z = lambda c: F.least(F.greatest(F.floor(F.col(c) * n / F.lit(size)), F.lit(0)), F.lit(n - 1)).cast("int")
    return points.withColumn("zx", z("x")).withColumn("zy", z("y"))


def principals(sensors: DataFrame, n: int, size: float = FIELD, level: int = 0) -> DataFrame:
    """One row for each occupied node of a level of the tree: rectangle, principal (the sensor nearest the centre, least id on ties) and parent.

    Level 0 has the n x n zones; a node of the next level covers two by two of them, or what is left at the far borders.
    """
    side, wide = size / n, 1 << level
    s = assign(sensors, n, size)
    s = s.withColumn("zx", F.shiftright("zx", level)).withColumn("zy", F.shiftright("zy", level))
    low = lambda c: F.col(c) * wide * F.lit(side)
    high = lambda c: F.least((F.col(c) + 1) * wide, F.lit(n)) * F.lit(side)
    dx, dy = F.col("x") - (low("zx") + high("zx")) / 2, F.col("y") - (low("zy") + high("zy")) / 2
    best = s.groupBy("field_id", "zx", "zy").agg(F.min_by(F.struct("sensor_id", "x", "y"), F.struct(dx * dx + dy * dy, "sensor_id")).alias("p"), F.count(F.lit(1)).alias("sensors"))
    return best.select(
        "field_id", F.lit(level).alias("level"), "zx", "zy", low("zx").alias("x0"), low("zy").alias("y0"), high("zx").alias("x1"), high("zy").alias("y1"),
        F.col("p.sensor_id").alias("principal"), F.col("p.x").alias("px"), F.col("p.y").alias("py"), F.shiftright("zx", 1).alias("p_zx"), F.shiftright("zy", 1).alias("p_zy"), "sensors",
    )


def tree(sensors: DataFrame, n: int, size: float = FIELD) -> DataFrame:
    """All levels: up to four nodes have one parent that covers them, up to the root."""
    out = principals(sensors, n, size)
    for level in range(1, (n - 1).bit_length() + 1):
        out = out.unionByName(principals(sensors, n, size, level))
    return out


def sink(sensors: DataFrame, size: float = FIELD) -> DataFrame:
    """field_id, sensor_id, x, y of the sensor nearest the field's centre."""
    dx, dy = F.col("x") - size / 2, F.col("y") - size / 2
    best = sensors.groupBy("field_id").agg(F.min_by(F.struct("sensor_id", "x", "y"), F.struct(dx * dx + dy * dy, "sensor_id")).alias("s"))
    return best.select("field_id", F.col("s.sensor_id").alias("sensor_id"), F.col("s.x").alias("x"), F.col("s.y").alias("y"))


def lca_level(zx1: Column, zy1: Column, zx2: Column, zy2: Column) -> Column:
    """Level of the lowest common ancestor of two zones in the tree: bits of the highest difference."""
    d = F.greatest(zx1.bitwiseXOR(zx2), zy1.bitwiseXOR(zy2))
    return F.when(d == 0, 0).otherwise(F.floor(F.log2(d.cast("double")) + 1e-9).cast("int") + 1).cast("int")


def kd(sensors: DataFrame, max_per_zone: int) -> DataFrame:
    """(field_id, sensor_id, x, y, zone): K-d zones by sensor count; halves in turn by x and y, ties by id. The zone is the path of halves as bits behind a leading one."""
    counts = sensors.groupBy("field_id").count().agg(F.max("count")).first()[0] or 0
    depth, k = 0, counts
    while k > max_per_zone:
        k, depth = (k + 1) // 2, depth + 1
    out = sensors.withColumn("zone", F.lit(1).cast("long"))
    for d in range(depth):
        half = F.ntile(2).over(Window.partitionBy("field_id", "zone").orderBy("x" if d % 2 == 0 else "y", "sensor_id"))
        out = out.withColumn("half", half).withColumn("zone", F.col("zone") * 2 + F.col("half") - 1).drop("half")
    return out


def adaptive_quad(sensors: DataFrame, max_per_zone: int, max_level: int = 8, size: float = FIELD) -> DataFrame:
    """(field_id, sensor_id, x, y, level, zx, zy): the coarsest quadrant that holds at most ``max_per_zone`` sensors."""
    out = sensors
    chosen = F.lit(max_level)
    for level in range(max_level, -1, -1):
        cell = lambda c, level=level: F.least(F.floor(F.col(c) * (1 << level) / F.lit(size)), F.lit((1 << level) - 1))
        out = out.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("field_id", cell("x"), cell("y")))).withColumn(f"n{level}", F.col("n")).drop("n")
        chosen = F.when(F.col(f"n{level}") <= max_per_zone, level).otherwise(chosen)
    out = out.withColumn("level", chosen)
    place = lambda c: F.least(F.floor(F.col(c) * F.pow(F.lit(2.0), F.col("level")) / F.lit(size)), F.pow(F.lit(2.0), F.col("level")) - 1).cast("int")
    return out.select("field_id", "sensor_id", "x", "y", "level", place("x").alias("zx"), place("y").alias("zy"))


def local_clusters(hits: DataFrame, eps: float, n: int, size: float = FIELD) -> DataFrame:
    """membership within zones, with zx, zy and ``label`` (the local cluster, or the sensor itself if it is isolated there)."""
    cols = "query_id int, field_id bigint, epoch bigint, zx int, zy int, sensor_id bigint, x double, y double, value double"
    names = [c.split()[0] for c in cols.split(", ")]

    def run(table: pa.Table) -> pa.Table:
        table = table.select(names).sort_by("sensor_id")
        ids, x, y = (table.column(c).to_numpy() for c in ("sensor_id", "x", "y"))
        _, group = np.unique(table.column("epoch").to_numpy(), return_inverse=True)
        got = clustering.grouped_labels(ids, x, y, group, eps)
        return table.append_column("label", pa.array(np.where(got < 0, ids, got))).append_column("alone", pa.array(got < 0))

    # a call takes as many sensors as one over the whole field, so n * n times its epochs
    part = F.floor(F.col("epoch") / (clustering.EPOCHS_PER_CALL * n * n))
    typed = assign(hits, n, size).select(*[F.col(c.split()[0]).cast(c.split()[1]) for c in cols.split(", ")]).withColumn("part", part)
    return typed.groupBy("query_id", "field_id", "zx", "zy", "part").applyInArrow(run, f"{cols}, label bigint, alone boolean")


def contacts(local: DataFrame, eps: float, n: int, size: float = FIELD) -> DataFrame:
    """(key, a, b, level): pairs of local clusters of different zones with sensors within eps. Only sensors near a border take part."""
    side = size / n
    edge = lambda c, z: F.least(F.col(c) - F.col(z) * side, (F.col(z) + 1) * side - F.col(c))
    border = local.filter((edge("x", "zx") <= eps) | (edge("y", "zy") <= eps)).select(*KEY, "sensor_id", "x", "y", "zx", "zy", "label")
    p = clustering.range_join(border, border, eps, KEY, half=True)
    p = p.filter((F.col("l.zx") != F.col("r.zx")) | (F.col("l.zy") != F.col("r.zy")))
    level = lca_level(F.col("l.zx"), F.col("l.zy"), F.col("r.zx"), F.col("r.zy"))
    return p.select(*KEY, F.col("l.label").alias("a"), F.col("r.label").alias("b"), level.alias("level")).groupBy(*KEY, "a", "b").agg(F.min("level").alias("level"))


def joint(links: DataFrame) -> DataFrame:
    """(key, label, component) of the contact graphs. Each lies within one (query, field, epoch): a kernel takes some epochs of a field, rounds take graphs too large for it."""
    e = settle(links.select(*KEY, "a", "b"))
    largest = e.groupBy(*KEY).count().agg(F.max("count")).first()[0] or 0
    if largest > clustering.MAX_GROUP:
        return components(e, KEY).withColumnRenamed("node", "label")

    def run(table: pa.Table) -> pa.Table:
        epoch, a, b = (table.column(c).to_numpy() for c in ("epoch", "a", "b"))
        epochs, at = np.unique(epoch, return_inverse=True)
        names, node = np.unique(np.concatenate([a, b]), return_inverse=True)
        nodes, k = np.unique(np.concatenate([at, at]) * len(names) + node, return_inverse=True)
        least = nodes[clustering.roots(len(nodes), k[: len(a)], k[len(a) :])]
        same = [pa.array([table.column(c)[0].as_py()] * len(nodes), t) for c, t in (("query_id", pa.int32()), ("field_id", pa.int64()))]
        return pa.table([*same, epochs[nodes // len(names)], names[nodes % len(names)], names[least % len(names)]], [*KEY, "label", "component"])

    part = e.withColumn("part", F.floor(F.col("epoch") / clustering.EPOCHS_PER_CALL))
    return part.groupBy("query_id", "field_id", "part").applyInArrow(run, "query_id int, field_id bigint, epoch bigint, label bigint, component bigint")


def merge_labels(local: DataFrame, links: DataFrame) -> DataFrame:
    """membership over zones: labels of linked local clusters become one, by components of the contact graph."""
    joined = local.join(joint(links), [*KEY, "label"], "left")
    whole = F.coalesce("component", F.when(~F.col("alone"), F.col("label")))
    return joined.select(*KEY, "sensor_id", "x", "y", "value", whole.alias("cluster_id"))


def own_clusters(local: DataFrame) -> DataFrame:
    """membership of the local clusters as they are, unmerged."""
    return local.select(*KEY, "sensor_id", "x", "y", "value", F.when(~F.col("alone"), F.col("label")).alias("cluster_id"))


def deficient_links(links: DataFrame, own_shapes: DataFrame) -> DataFrame:
    """Contacts of two local clusters that both fail their request's tests; ``own_shapes``: the qualified shapes of local clusters."""
    fine = own_shapes.filter("holds").select(*KEY, F.col("cluster_id").alias("a"))
    return links.join(fine, [*KEY, "a"], "left_anti").join(fine.withColumnRenamed("a", "b"), [*KEY, "b"], "left_anti")


def detect_distributed(hits: DataFrame, eps: float, n: int, queries: DataFrame, max_edge: float, merge: str = "all", size: float = FIELD) -> DataFrame:
    """membership found zone by zone. ``all`` merges every contact and equals the global clusters; ``deficient`` merges
    only local clusters that fail their request's area test near a border, as a pair in which both are too small."""
    from evoshape.operators.detect import qualify, shapes

    local = settle(local_clusters(hits, eps, n, size))  # contacts, outlines and the merge read it
    links = contacts(local, eps, n, size)
    if merge == "deficient":
        fine = qualify(shapes(own_clusters(local), queries, max_edge), queries).select(*KEY, "cluster_id", "holds")
        links = deficient_links(links, settle(fine))
    return merge_labels(local, links)


def track(flip_rows: DataFrame, hits: DataFrame, eps: float, n: int, epochs: int, size: float = FIELD) -> DataFrame:
    """membership while tracking: repair within zones, then the contacts of each epoch joined over borders.

    Contacts change only where a zone near the border changed, so they are taken from the sensors near borders alone.
    """
    from evoshape.operators import repair

    zoned = assign(flip_rows, n, size)
    code = F.col("zx") * n + F.col("zy")
    # a zone is a field of its own to the repair kernel
    fine = zoned.withColumn("field_id", F.col("field_id") * (n * n) + code)
    got = repair.run(fine.select("query_id", "field_id", "epoch", "sensor_id", "x", "y", "op"), eps, epochs)
    zone = F.pmod(F.col("field_id"), F.lit(n * n)).cast("int")
    local = got.withColumn("zx", F.floor(zone / n).cast("int")).withColumn("zy", F.pmod(zone, F.lit(n)).cast("int")).withColumn("field_id", F.floor(F.col("field_id") / (n * n)))
    local = local.withColumn("alone", F.col("cluster_id").isNull()).withColumn("label", F.coalesce("cluster_id", "sensor_id"))
    return merge_labels(local, contacts(local, eps, n, size))
