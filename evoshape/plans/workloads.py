"""Experiment workloads on the given tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evoshape import model
from evoshape.model import KEY
from evoshape.operators import clustering, cooccur, detect, epochs, repair, safezone, toggle, zones
from evoshape.plans import cost
from evoshape.sources import tables

EPS, RADIO, GRID, PERIOD = 60.0, 100.0, 4, 24


class Run:
    """A simulated run: sensors, epoch readings and what follows from them. All fields of the customers, or those asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str, gammas: list[int], epochs_: int = 48, period: int = PERIOD, start_frame: int = 0, n: int = GRID, fields: list[int] | None = None, eps: float = EPS, per_field: int = 800):
        self.spark, self.epochs, self.n, self.eps = spark, epochs_, n, eps
        self.sensors = tables.lattice_sensors(spark, sf_dir, per_field=per_field, fields=fields)
        self.n_frames = tables.whole_frames(spark, sf_dir)
        self.readings = tables.simulate(self.sensors, tables.keyframes(spark, sf_dir), epochs_, period, start_frame, self.n_frames)
        self.queries = model.shape_queries(spark, gammas)

    @property
    def hits(self) -> DataFrame:
        return epochs.hits(self.readings, self.sensors, self.queries)

    @property
    def membership(self) -> DataFrame:
        return clustering.cluster(self.hits, self.eps, mode="kernel")

    def shapes(self, boundary: str | None = None, max_edge: float | None = None) -> DataFrame:
        return detect.qualify(detect.shapes(self.membership, self.queries, max_edge or self.eps, boundary), self.queries)

    @property
    def flags(self) -> DataFrame:
        return toggle.flags(self.readings, self.sensors, self.queries)

    @property
    def flips(self) -> DataFrame:
        return toggle.flips(self.flags)

    @property
    def place(self) -> DataFrame:
        return cost.deployment(self.sensors, self.n, RADIO)

    @property
    def epoch_list(self) -> DataFrame:
        return self.spark.range(self.epochs).select(F.col("id").alias("epoch"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Initial detection on the smallest tables: 150 sensors, threshold 70."""
    return Run(spark, sf_dir, [5], epochs_=96, eps=115.0, per_field=150).shapes()


def central_against_distributed(spark: SparkSession, sf_dir: str, n: int = GRID) -> DataFrame:
    """Hops of both schemes by threshold, no toggle on either side, and their ratio."""
    r = Run(spark, sf_dir, [1, 2, 3, 4, 5], n=n)
    m = cost.central(r.hits, r.place).unionByName(cost.distributed(r.hits, r.place, r.eps, n))
    return cost.ratio(m, "central", "distributed", ["query_id"])


def hops_over_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hops of three schemes by epoch, with running totals, for the thresholds 80, 93 and 70."""
    r = Run(spark, sf_dir, [1, 4, 5])
    m = cost.central(r.hits, r.place).unionByName(cost.distributed(r.hits, r.place, r.eps, r.n)).unionByName(cost.periodic(r.hits, r.place))
    return cost.series(m)


def toggle_by_gamma(spark: SparkSession, sf_dir: str, epochs_: int = 96, starts: tuple[int, ...] = (0, 3, 6)) -> DataFrame:
    """Mean over three runs of regular and toggle hops by threshold, and their ratio."""
    runs = [Run(spark, sf_dir, [1, 2, 3, 4, 5], epochs_=epochs_, start_frame=s) for s in starts]
    each = reduce(DataFrame.unionByName, [cost.toggle_gain(r.flags, r.place, ["query_id"]) for r in runs])
    return mean_of_runs(each, ["query_id"])


def mean_of_runs(each: DataFrame, by: list[str]) -> DataFrame:
    return each.groupBy(*by).agg(F.count(F.lit(1)).alias("runs"), F.avg("regular_hops").alias("regular_hops"), F.avg("toggle_hops").alias("toggle_hops"), F.round(F.avg("ratio"), 6).alias("ratio"))


def toggle_by_period(spark: SparkSession, sf_dir: str, periods: tuple[int, ...] = (6, 12, 24, 48, 96), epochs_: int = 96, fields: list[int] | None = None) -> DataFrame:
    """Regular against toggle hops by morph period, threshold 80."""
    parts = []
    for p in periods:
        r = Run(spark, sf_dir, [1], epochs_=epochs_, period=p, fields=fields)
        parts.append(cost.toggle_gain(r.flags, r.place, ["query_id"]).withColumn("period", F.lit(p)))
    return reduce(DataFrame.unionByName, parts)


def cooccur_costs(spark: SparkSession, sf_dir: str, epochs_: int = 200, prune: str = "border", gammas: tuple[int, ...] = (1, 2, 3), boundary: str = "hull", by: tuple[str, ...] = ("scheme", "phase")) -> DataFrame:
    """Co-occurrence traffic within each threshold (80, 85, 90), central against distributed, without the detection of single shapes."""
    from evoshape.storage import settle

    r = Run(spark, sf_dir, list(gammas), epochs_=epochs_)
    s = settle(r.shapes(boundary))
    q = model.co_queries(spark, rows=[(g, g, g, 100.0, 0) for g in gammas])
    told = cooccur.exported(s, q, r.n, prune)
    found = cooccur.hierarchical(s, q, r.n, prune)
    m = cost.cooccur_central(s, r.place, r.n).unionByName(cost.cooccur_distributed(told, found, r.sensors, r.place, r.n, RADIO))
    return cost.breakdown(m, by)


def ablations(spark: SparkSession, sf_dir: str, epochs_: int = 96) -> DataFrame:
    """Variants against the exhaustive answer: pairs found and missed by each pruning of the hierarchy."""
    from evoshape.storage import settle

    r = Run(spark, sf_dir, [5], epochs_=epochs_)
    s = settle(r.shapes())
    q = model.co_queries(spark, [2, 3])
    key = ["co_id", "field_id", "l_epoch", "l_cluster", "r_epoch", "r_cluster"]
    exact = settle(cooccur.detect(s, q))
    parts = [cost.misses(cooccur.hierarchical(s, q, n, p), exact, key).select(F.lit(n).alias("n"), F.lit(p).alias("prune"), "missed", "false") for n in (2, 4, 8) for p in ("none", "printed", "border")]
    return reduce(DataFrame.unionByName, parts)


def zone_ablation(spark: SparkSession, sf_dir: str, epochs_: int = 96, s: float = 50.0) -> DataFrame:
    """Pairs skipped and missed by each safe-zone mode."""
    from evoshape.storage import settle

    r = Run(spark, sf_dir, [5], epochs_=epochs_)
    m = settle(r.membership)
    shapes = settle(detect.qualify(detect.shapes(m, r.queries, r.eps), r.queries))
    rows = safezone.lifelines(shapes, detect.lineage(m))
    q = model.co_queries(spark, [2, 3])
    return reduce(DataFrame.unionByName, [safezone.summary(safezone.prune(rows, q, z, s, verify=True)).withColumn("zone", F.lit(z)) for z in ("none", "current", "anchored", "printed")])


def merge_ablation(spark: SparkSession, sf_dir: str, epochs_: int = 48) -> DataFrame:
    """Shapes that hold, by zone count and merge rule."""
    from evoshape.storage import settle

    r = Run(spark, sf_dir, [1, 5], epochs_=epochs_)
    hits, counts = settle(r.hits), (2, 4, 8)
    local = {n: settle(zones.local_clusters(hits, r.eps, n)) for n in counts}
    links = {n: settle(zones.contacts(local[n], r.eps, n)) for n in counts}
    own = outlined_once({(n, "own"): zones.own_clusters(local[n]) for n in counts}, r.queries, r.eps)
    members = {}
    for n in counts:
        members[n, "all"] = zones.merge_labels(local[n], links[n])
        members[n, "deficient"] = zones.merge_labels(local[n], zones.deficient_links(links[n], own.filter(F.col("n") == n)))
    s = outlined_once(members, r.queries, r.eps, own)
    return s.groupBy("n", "merge", "query_id").agg(F.count_if("holds").alias("shapes"), F.count(F.lit(1)).alias("clusters"))


def outlined_once(members: dict[tuple[int, str], DataFrame], queries: DataFrame, max_edge: float, known: DataFrame | None = None) -> DataFrame:
    """(n, merge, key, cluster_id, ids, holds) for each cluster of some memberships, named (n, merge). The same set of sensors is outlined once, also over the memberships, and not again if ``known``, an earlier result, has it."""
    from evoshape.storage import settle

    cluster = [*KEY, "cluster_id"]
    rows = settle(reduce(DataFrame.unionByName, [m.filter("cluster_id is not null").withColumns({"at": F.lit(k), "n": F.lit(n), "merge": F.lit(merge)}) for k, ((n, merge), m) in enumerate(members.items())]))
    sets = settle(rows.groupBy("at", "n", "merge", *cluster).agg(F.sort_array(F.collect_list("sensor_id")).alias("ids")))
    new = sets.groupBy(*cluster, "ids").agg(F.min("at").alias("at"))
    if known is not None:
        new = new.join(known, [*cluster, "ids"], "left_anti")
    new = settle(new)
    # sets of one least sensor differ by where they stand first
    name = (F.col("cluster_id") * len(members) + F.col("at")).alias("cluster_id")
    shapes = detect.qualify(detect.shapes(rows.join(new.select(*cluster, "at"), [*cluster, "at"]).select(*KEY, "sensor_id", "x", "y", "value", name), queries, max_edge), queries)
    held = shapes.select(*KEY, F.floor(F.col("cluster_id") / len(members)).alias("cluster_id"), F.pmod("cluster_id", F.lit(len(members))).cast("int").alias("at"), "holds")
    found = new.join(held, [*cluster, "at"]).select(*cluster, "ids", "holds")
    if known is not None:
        found = found.unionByName(known.select(*cluster, "ids", "holds").distinct())
    return settle(sets.join(found, [*cluster, "ids"]).select("n", "merge", *cluster, "ids", "holds"))


def scale(spark: SparkSession, sf_dir: str, epochs_: int = 200) -> DataFrame:
    """All fields of the customers, four thresholds: shapes by threshold."""
    r = Run(spark, sf_dir, [1, 2, 3, 5], epochs_=epochs_)
    return r.shapes("hull").groupBy("query_id").agg(F.count(F.lit(1)).alias("clusters"), F.count_if("holds").alias("shapes"), F.round(F.sum("area"), 3).alias("area"))


def events_run(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, float]:
    """(epoch readings, sensors, eps) of ``events``: one-day epochs, last value."""
    sensors, eps = tables.user_sensors(spark, sf_dir)
    return epochs.bucketize(tables.event_readings(spark, sf_dir)), sensors, eps


def repaired(spark: SparkSession, sf_dir: str, gammas: list[int], epochs_: int = 48, fields: list[int] | None = None, **options) -> DataFrame:
    r = Run(spark, sf_dir, gammas, epochs_=epochs_, fields=fields)
    return repair.run(r.flips, r.eps, epochs_, **options)
