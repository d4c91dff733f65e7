"""Message-hop costs and accuracy measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from evoshape.operators import clustering, toggle, zones

ALL = ["scheme", "phase", "field_id", "query_id", "epoch", "n_msgs", "hops"]


def hops(x1: Column, y1: Column, x2: Column, y2: Column, radio: float) -> Column:
    """Hops of a straight route: 0 to itself, else the distance over the radio range, rounded up."""
    d2 = (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)
    return F.when(d2 == 0, F.lit(0)).otherwise(F.greatest(F.lit(1), F.ceil(F.sqrt(d2) / F.lit(radio)))).cast("bigint")


def tree_edges(sensors: DataFrame, n: int, radio: float) -> DataFrame:
    """(field_id, level, zx, zy, h): hops from each node's principal to its parent's."""
    t = zones.tree(sensors, n).select("field_id", "level", "zx", "zy", "px", "py", "p_zx", "p_zy")
    up = t.select("field_id", (F.col("level") - 1).alias("level"), F.col("zx").alias("p_zx"), F.col("zy").alias("p_zy"), F.col("px").alias("ux"), F.col("py").alias("uy"))
    return t.join(up, ["field_id", "level", "p_zx", "p_zy"]).select("field_id", "level", "zx", "zy", hops(F.col("px"), F.col("py"), F.col("ux"), F.col("uy"), radio).alias("h"))


def climbs(sensors: DataFrame, n: int, radio: float) -> DataFrame:
    """(field_id, zx, zy, climb): for each zone the hops up to its ancestor of each level, by level from 0."""
    root = (n - 1).bit_length()
    base = zones.principals(sensors, n).select("field_id", "zx", "zy")
    if not root:
        return base.withColumn("climb", F.array(F.lit(0).cast("long")))
    steps = base.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(root - 1))))
    at = lambda c: F.floor(F.col(c) / F.pow(F.lit(2.0), F.col("level"))).cast("int")
    edges = tree_edges(sensors, n, radio).withColumnsRenamed({"zx": "ex", "zy": "ey"})
    got = steps.withColumn("ex", at("zx")).withColumn("ey", at("zy")).join(edges, ["field_id", "level", "ex", "ey"]).groupBy("field_id", "zx", "zy").agg(F.array_sort(F.collect_list(F.struct("level", "h"))).alias("h"))
    total = lambda k: F.aggregate(F.slice("h", F.lit(1), k), F.lit(0).cast("long"), lambda acc, x: acc + x["h"])
    return got.select("field_id", "zx", "zy", F.transform(F.sequence(F.lit(0), F.lit(root)), total).alias("climb"))


def deployment(sensors: DataFrame, n: int, radio: float) -> DataFrame:
    """Every sensor with zx, zy, its zone's principal and hop counts: to the sink, to the principal, from the principal to the sink and (``climb``) up the tree."""
    z = zones.assign(sensors, n)
    p = zones.principals(sensors, n).select("field_id", "zx", "zy", "principal", "px", "py").join(climbs(sensors, n, radio), ["field_id", "zx", "zy"])
    s = zones.sink(sensors).select("field_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
    j = z.join(p, ["field_id", "zx", "zy"]).join(F.broadcast(s), "field_id")  # a row for each field
    c = F.col
    return j.select(
        "field_id", "sensor_id", "x", "y", "zx", "zy", "principal",
        hops(c("x"), c("y"), c("sx"), c("sy"), radio).alias("to_sink"), hops(c("x"), c("y"), c("px"), c("py"), radio).alias("to_principal"),
        hops(c("px"), c("py"), c("sx"), c("sy"), radio).alias("principal_to_sink"), F.coalesce(F.get("climb", F.lit(1)), F.lit(0)).alias("principal_to_parent"), "climb",
    )


def _rows(df: DataFrame, scheme: str, phase: str, n_msgs: Column, total: Column) -> DataFrame:
    """One row for each key with the number of messages and the hops of all of them."""
    return df.groupBy("field_id", "query_id", "epoch").agg(n_msgs.cast("bigint").alias("n_msgs"), total.cast("bigint").alias("hops")).select(F.lit(scheme).alias("scheme"), F.lit(phase).alias("phase"), "field_id", "query_id", "epoch", "n_msgs", "hops")


def central(hits: DataFrame, place: DataFrame) -> DataFrame:
    """Every hot sensor tells the sink, every epoch."""
    j = hits.select("query_id", "field_id", "epoch", "sensor_id").join(place, ["field_id", "sensor_id"])
    return _rows(j, "central", "sense", F.count(F.lit(1)), F.sum("to_sink"))


def _zone_rows(hits: DataFrame, place: DataFrame) -> DataFrame:
    j = hits.select("query_id", "field_id", "epoch", "sensor_id").join(place, ["field_id", "sensor_id"])
    return j.groupBy("query_id", "field_id", "epoch", "zx", "zy").agg(F.first("principal_to_sink").alias("principal_to_sink"))


def periodic(hits: DataFrame, place: DataFrame) -> DataFrame:
    """Every hot sensor tells its principal every epoch, every principal with a hot sensor tells the sink."""
    j = hits.select("query_id", "field_id", "epoch", "sensor_id").join(place, ["field_id", "sensor_id"])
    sense = _rows(j, "periodic", "sense", F.count(F.lit(1)), F.sum("to_principal"))
    return sense.unionByName(_rows(_zone_rows(hits, place), "periodic", "outline", F.count(F.lit(1)), F.sum("principal_to_sink")))


def changed_zones(flips: DataFrame, place: DataFrame) -> DataFrame:
    """(query_id, field_id, epoch, zx, zy) of the zones with a flip."""
    return flips.select("query_id", "field_id", "epoch", "sensor_id").join(place.select("field_id", "sensor_id", "zx", "zy"), ["field_id", "sensor_id"]).select("query_id", "field_id", "epoch", "zx", "zy").distinct()


def _merge_rows(hits: DataFrame, place: DataFrame, eps: float, n: int, scheme: str, changed: DataFrame | None = None) -> DataFrame:
    """Zones with a contact over their border tell their ancestors, up to the one that all zones they touch have in common; a message for each step."""
    links = clustering_contacts(hits, eps, n)
    level = zones.lca_level(F.col("za.zx"), F.col("za.zy"), F.col("zb.zx"), F.col("zb.zy"))
    sides = links.withColumn("level", level).select("query_id", "field_id", "epoch", F.explode(F.array("za", "zb")).alias("z"), "level")
    named = sides.groupBy("query_id", "field_id", "epoch", F.col("z.zx").alias("zx"), F.col("z.zy").alias("zy")).agg(F.max("level").alias("level"))
    if changed is not None:
        named = named.join(changed, ["query_id", "field_id", "epoch", "zx", "zy"], "left_semi")
    up = place.select("field_id", "zx", "zy", "climb").distinct()
    told = named.join(up, ["field_id", "zx", "zy"]).withColumn("h", F.get("climb", F.col("level")))
    return _rows(told, scheme, "border", F.sum("level"), F.sum("h"))


def clustering_contacts(hits: DataFrame, eps: float, n: int) -> DataFrame:
    """(key, za, zb): pairs of zones with hot sensors within eps of each other, from sensors near borders only."""
    side = zones.FIELD / n
    z = zones.assign(hits.select("query_id", "field_id", "epoch", "sensor_id", "x", "y"), n)
    edge = lambda c, k: F.least(F.col(c) - F.col(k) * side, (F.col(k) + 1) * side - F.col(c))
    border = z.filter((edge("x", "zx") <= eps) | (edge("y", "zy") <= eps))
    p = clustering.range_join(border, border, eps, ["query_id", "field_id", "epoch"], half=True)
    zone = lambda s: F.struct(F.col(f"{s}.zx").alias("zx"), F.col(f"{s}.zy").alias("zy"))
    return p.select("query_id", "field_id", "epoch", zone("l").alias("za"), zone("r").alias("zb")).filter("za <> zb").distinct()


def report(shape_rows: DataFrame, place: DataFrame, n: int, scheme: str, changed: DataFrame | None = None) -> DataFrame:
    """Each qualifying shape is told to the sink by the principal of the zone of its first corner; with ``changed``, only if a zone that its box meets has changed."""
    at = shape_rows.filter("holds").select("query_id", "field_id", "epoch", "cluster_id", F.col("ring")[0]["x"].alias("x"), F.col("ring")[0]["y"].alias("y"), "bbox")
    z = zones.assign(at, n)
    if changed is not None:
        cell = lambda c: F.least(F.greatest(F.floor(F.col(f"bbox.{c}") * n / F.lit(zones.FIELD)), F.lit(0)), F.lit(n - 1))
        meets = F.col("cx").between(cell("x0"), cell("x1")) & F.col("cy").between(cell("y0"), cell("y1"))
        met = z.join(changed.withColumnsRenamed({"zx": "cx", "zy": "cy"}), ["query_id", "field_id", "epoch"]).filter(meets)
        z = z.join(met.select("query_id", "field_id", "epoch", "cluster_id").distinct(), ["query_id", "field_id", "epoch", "cluster_id"], "left_semi")
    return _rows(z.join(place.select("field_id", "zx", "zy", "principal_to_sink").distinct(), ["field_id", "zx", "zy"]), scheme, "report", F.count(F.lit(1)), F.sum("principal_to_sink"))


def distributed(hits: DataFrame, place: DataFrame, eps: float, n: int, flips: DataFrame | None = None, shape_rows: DataFrame | None = None) -> DataFrame:
    """Distributed scheme: sensors tell their principal (hot readings, or flips if given), zones in contact tell their
    ancestors, and shapes, if given, are reported; with flips, zones and shapes speak only where a zone has changed."""
    scheme = "distributed" if flips is None else "toggle"
    said = hits if flips is None else flips
    changed = None if flips is None else changed_zones(flips, place)
    j = said.select("query_id", "field_id", "epoch", "sensor_id").join(place, ["field_id", "sensor_id"])
    out = _rows(j, scheme, "sense", F.count(F.lit(1)), F.sum("to_principal")).unionByName(_merge_rows(hits, place, eps, n, scheme, changed))
    return out if shape_rows is None else out.unionByName(report(shape_rows, place, n, scheme, changed))


def sample_all(epoch_readings: DataFrame, place: DataFrame, query_id: int = 0) -> DataFrame:
    """Periodic sampling: every sensor tells its principal in every epoch, hot or not."""
    j = epoch_readings.join(place, ["field_id", "sensor_id"]).withColumn("query_id", F.lit(query_id))
    return _rows(j, "sample_all", "sense", F.count(F.lit(1)), F.sum("to_principal"))


def disseminate(queries: DataFrame, sensors: DataFrame, n: int, radio: float) -> DataFrame:
    """A request goes from the sink down the tree to every principal, and on to the zone's sensors."""
    place = deployment(sensors, n, radio)
    down = place.groupBy("field_id").agg(F.sum("to_principal").alias("leaf"), F.count(F.lit(1)).alias("n"))
    tree = place.select("field_id", "zx", "zy", "principal_to_sink").distinct().groupBy("field_id").agg(F.sum("principal_to_sink").alias("tree"), F.count(F.lit(1)).alias("zones"))
    return down.join(tree, "field_id").crossJoin(F.broadcast(queries.select("query_id"))).select(
        F.lit("tree").alias("scheme"), F.lit("dissemination").alias("phase"), "field_id", "query_id", F.lit(0).cast("bigint").alias("epoch"), (F.col("n") + F.col("zones")).alias("n_msgs"), (F.col("leaf") + F.col("tree")).alias("hops")
    )


def flood(queries: DataFrame, sensors: DataFrame) -> DataFrame:
    """Flooding: every sensor repeats each request once."""
    n = sensors.groupBy("field_id").agg(F.count(F.lit(1)).alias("n"))
    return n.crossJoin(F.broadcast(queries.select("query_id"))).select(F.lit("flood").alias("scheme"), F.lit("dissemination").alias("phase"), "field_id", "query_id", F.lit(0).cast("bigint").alias("epoch"), F.col("n").alias("n_msgs"), F.col("n").alias("hops"))


def cooccur_central(shape_rows: DataFrame, place: DataFrame, n: int, vertices_per_msg: int = 8) -> DataFrame:
    """Every outline goes from its zone's principal to the sink, some corners in each message."""
    s = shape_rows.filter("holds").select("query_id", "field_id", "epoch", F.ceil(F.size("ring") / vertices_per_msg).alias("k"), F.col("ring")[0]["x"].alias("x"), F.col("ring")[0]["y"].alias("y"))
    z = zones.assign(s, n).join(place.select("field_id", "zx", "zy", "principal_to_sink").distinct(), ["field_id", "zx", "zy"])
    return _rows(z, "central", "outline", F.sum("k"), F.sum(F.col("k") * F.col("principal_to_sink")))


def cooccur_distributed(told: DataFrame, found: DataFrame, sensors: DataFrame, place: DataFrame, n: int, radio: float, vertices_per_msg: int = 8) -> DataFrame:
    """Outlines climb the tree as far as they are told (``told``: own, top), then each new pair is reported to the sink by the principal of the node that found it."""
    s = told.select("query_id", "field_id", "epoch", F.ceil(F.size("ring") / vertices_per_msg).alias("k"), F.col("bbox.x0").alias("x"), F.col("bbox.y0").alias("y"), "own", "top").filter("top > own")
    climb = zones.assign(s, n).withColumn("level", F.explode(F.sequence(F.col("own"), F.col("top") - 1)))
    shift = F.pow(F.lit(2.0), F.col("level"))
    climb = climb.withColumn("zx", F.floor(F.col("zx") / shift).cast("int")).withColumn("zy", F.floor(F.col("zy") / shift).cast("int")).join(tree_edges(sensors, n, radio), ["field_id", "level", "zx", "zy"])
    out = _rows(climb, "distributed", "outline", F.sum("k"), F.sum(F.col("k") * F.col("h")))
    new = found.select("co_id", "field_id", F.col("l_epoch").alias("epoch"), "l_cluster", "r_cluster", "level", "zx", "zy")
    w = Window.partitionBy("co_id", "field_id", "l_cluster", "r_cluster").orderBy("epoch")
    new = new.withColumn("p", F.lag("epoch").over(w)).filter(F.col("p").isNull() | (F.col("p") < F.col("epoch") - 1))
    sink = zones.sink(sensors).select("field_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
    far = zones.tree(sensors, n).join(F.broadcast(sink), "field_id").select("field_id", "level", "zx", "zy", hops(F.col("px"), F.col("py"), F.col("sx"), F.col("sy"), radio).alias("h"))
    told_sink = new.withColumn("query_id", F.col("co_id")).join(far, ["field_id", "level", "zx", "zy"])
    return out.unionByName(_rows(told_sink, "distributed", "report", F.count(F.lit(1)), F.sum("h")))


# -- summaries -------------------------------------------------------------------------------------


def total_hops(messages: DataFrame, by: list[str] | None = None) -> DataFrame:
    return messages.groupBy(*(by or ["scheme"])).agg(F.sum("n_msgs").alias("n_msgs"), F.sum("hops").alias("hops"))


def series(messages: DataFrame) -> DataFrame:
    """Hops by epoch and running totals, for each scheme and request."""
    e = messages.groupBy("scheme", "query_id", "epoch").agg(F.sum("hops").alias("hops"))
    w = Window.partitionBy("scheme", "query_id").orderBy("epoch")
    return e.withColumn("cumulative", F.sum("hops").over(w))


def ratio(messages: DataFrame, over: str, under: str, by: list[str]) -> DataFrame:
    """Hops of one scheme divided by another's."""
    p = messages.groupBy(*by).pivot("scheme", [over, under]).agg(F.sum("hops"))
    return p.select(*by, F.col(over).alias("over_hops"), F.col(under).alias("under_hops"), (F.col(over) / F.col(under)).alias("ratio"))


def breakdown(messages: DataFrame, by: tuple[str, ...] = ("scheme", "phase")) -> DataFrame:
    """Rollup, by scheme and phase if not said otherwise."""
    return messages.rollup(*by).agg(F.sum("n_msgs").alias("n_msgs"), F.sum("hops").alias("hops"))


def transition(flips: DataFrame, hits: DataFrame) -> DataFrame:
    """Messages at each epoch: flips and regular."""
    key = ["query_id", "field_id", "epoch"]
    a = flips.groupBy(*key).agg(F.count(F.lit(1)).alias("toggle_msgs"))
    b = hits.groupBy(*key).agg(F.count(F.lit(1)).alias("regular_msgs"))
    return a.join(b, key, "full_outer").select(*key, F.coalesce("toggle_msgs", F.lit(0)).alias("toggle_msgs"), F.coalesce("regular_msgs", F.lit(0)).alias("regular_msgs"))


def toggle_gain(flag_rows: DataFrame, place: DataFrame, by: list[str]) -> DataFrame:
    """Hops of regular reports divided by those of flips."""
    hot = flag_rows.filter("hot").join(place.select("field_id", "sensor_id", "to_principal"), ["field_id", "sensor_id"]).groupBy(*by).agg(F.count(F.lit(1)).alias("regular_msgs"), F.sum("to_principal").alias("regular_hops"))
    flip = toggle.flips(flag_rows).join(place.select("field_id", "sensor_id", "to_principal"), ["field_id", "sensor_id"]).groupBy(*by).agg(F.count(F.lit(1)).alias("toggle_msgs"), F.sum("to_principal").alias("toggle_hops"))
    return hot.join(flip, by).withColumn("ratio", F.col("regular_hops") / F.col("toggle_hops"))


def energy(messages: DataFrame, unit: float) -> DataFrame:
    return messages.withColumn("energy", F.col("hops") * F.lit(unit))


# -- accuracy --------------------------------------------------------------------------------------


def cluster_agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pair counting: pairs together in both, in a only and in b only; equal memberships have none of the last two."""
    key = ["query_id", "field_id", "epoch"]
    j = a.filter("cluster_id is not null").select(*key, "sensor_id", F.col("cluster_id").alias("ca")).join(b.filter("cluster_id is not null").select(*key, "sensor_id", F.col("cluster_id").alias("cb")), [*key, "sensor_id"], "full_outer")
    two = lambda c: F.col(c) * (F.col(c) - 1) / 2
    both = j.filter("ca is not null and cb is not null").groupBy(*key, "ca", "cb").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(two("n")), F.lit(0.0)).alias("together"))
    own = lambda c: j.filter(f"{c} is not null").groupBy(*key, c).agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(two("n")), F.lit(0.0)).alias(c))
    return both.crossJoin(own("ca")).crossJoin(own("cb")).select("together", (F.col("ca") - F.col("together")).alias("only_a"), (F.col("cb") - F.col("together")).alias("only_b"))


def misses(found: DataFrame, exact: DataFrame, key: list[str]) -> DataFrame:
    """Rows of ``exact`` that were not found, and rows found that are not exact."""
    missed = exact.select(*key).join(found.select(*key), key, "left_anti").agg(F.count(F.lit(1)).alias("missed"))
    return missed.crossJoin(found.select(*key).join(exact.select(*key), key, "left_anti").agg(F.count(F.lit(1)).alias("false")))


def raster(spark, step: float, size: float = zones.FIELD) -> DataFrame:
    """Cell centres as sensors of field 0."""
    n = int(size / step)
    i = spark.range(n * n)
    return i.select(F.lit(0).cast("bigint").alias("field_id"), F.col("id").alias("sensor_id"), ((F.floor(F.col("id") / n) + 0.5) * step).alias("x"), ((F.pmod(F.col("id"), F.lit(n)) + 0.5) * step).alias("y"))


def raster_iou(shape_rows: DataFrame, raster_readings: DataFrame, cells: DataFrame, queries: DataFrame) -> DataFrame:
    """By request and epoch: cells that are hot, inside a qualifying outline, both, and intersection over union."""
    from evoshape.operators.detect import _enclosed

    key = ["query_id", "field_id", "epoch"]
    inside = _enclosed(shape_rows.filter("holds"), cells, circle=False).select(*key, "sensor_id").distinct().withColumn("inside", F.lit(1))
    hot = raster_readings.crossJoin(F.broadcast(queries.select("query_id", "gamma"))).filter("value >= gamma").select(*key, "sensor_id", F.lit(1).alias("hot"))
    j = hot.join(inside, [*key, "sensor_id"], "full_outer")
    agg = j.groupBy(*key).agg(F.count("hot").alias("hot"), F.count("inside").alias("inside"), F.count_if(F.col("hot").isNotNull() & F.col("inside").isNotNull()).alias("both"), F.count(F.lit(1)).alias("either"))
    return agg.withColumn("iou", F.round(F.col("both") / F.col("either"), 6))


def routing(sensors: DataFrame, radio: float) -> DataFrame:
    """(field_id, sensor_id, model, hops, stuck) of routes to the sink: ``ceil`` straight, ``bfs`` through the disk graph, ``greedy`` always to the neighbour nearest the sink (``stuck`` where none is nearer). One call holds a field's sensors."""
    import numpy as np
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("sensor_id")
        x, y = pdf["x"].to_numpy(), pdf["y"].to_numpy()
        n = len(x)
        sink = int(np.lexsort((pdf["sensor_id"].to_numpy(), (x - zones.FIELD / 2) ** 2 + (y - zones.FIELD / 2) ** 2))[0])
        i, j = clustering.eps_graph(x, y, radio)
        near: list[list[int]] = [[] for _ in range(n)]
        for a, b in zip(i.tolist(), j.tolist()):
            near[a].append(b)
            near[b].append(a)
        far = np.hypot(x - x[sink], y - y[sink])
        straight = np.where(far == 0, 0, np.maximum(1, np.ceil(far / radio)))
        hop = np.full(n, -1)
        hop[sink], todo = 0, [sink]
        for a in todo:
            for b in near[a]:
                if hop[b] < 0:
                    hop[b] = hop[a] + 1
                    todo.append(b)
        greedy, stuck = np.zeros(n, int), np.zeros(n, bool)
        for k in range(n):
            at = k
            while at != sink:
                nxt = min(near[at], key=lambda b: (far[b], b), default=at)
                if far[nxt] >= far[at]:
                    stuck[k] = True
                    break
                at = nxt
                greedy[k] += 1
        base = pdf[["field_id", "sensor_id"]]
        return pd.concat([base.assign(model=m, hops=h, stuck=s) for m, h, s in (("ceil", straight.astype(int), False), ("bfs", hop, hop < 0), ("greedy", greedy, stuck))])

    return sensors.groupBy("field_id").applyInPandas(run, "field_id bigint, sensor_id bigint, model string, hops bigint, stuck boolean")
