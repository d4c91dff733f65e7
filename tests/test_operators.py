"""Operators on small literal tables: worked examples, edge cases, variants."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from evoshape import model, sqlapi
from evoshape.operators import clustering, cooccur, detect, epochs, extras, repair, toggle, zones
from evoshape.plans import baselines, cost


def hits(spark, points, epoch=0, query=1):
    return spark.createDataFrame([(query, 0, epoch, k, float(x), float(y), 90.0) for k, (x, y) in enumerate(points)], model.HITS)


def test_snapshot(spark):
    """Two lone sensors, a cluster that is too small and two shapes."""
    pts = [(0, 0), (900, 900), (300, 0), (310, 0), (305, 5)] + [(x, y) for x in (500, 540) for y in (500, 540)] + [(x, y) for x in (100, 140) for y in (600, 640)]
    h, q = hits(spark, pts), model.shape_queries(spark, [1])
    m = clustering.cluster(h, 60.0)
    s = detect.qualify(detect.shapes(m, q, 60.0), q)
    r = detect.snapshot_summary(m, s).first()
    assert (r["noise"], r["clusters"], r["shapes"], r["too_small"]) == (2, 3, 2, 1)
    assert s.count() == 3 and clustering.noise(m).count() == 2


def test_flips_and_messages(spark):
    """Seven hot sensors, then eight of which two are new and one is gone: 3 messages against 8."""
    first, second = {1, 2, 3, 5, 6, 7, 8}, {1, 2, 3, 4, 5, 6, 8, 11}
    rows = [(1, 0, e, s, 0.0, 0.0, s in hot) for e, hot in ((1, first), (2, second)) for s in range(1, 12)]
    flags = spark.createDataFrame(rows, "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, hot boolean")
    f = toggle.flips(flags)
    assert {(r["sensor_id"], r["op"]) for r in f.filter("epoch = 2").collect()} == {(4, 1), (11, 1), (7, -1)}
    t = cost.transition(f, flags.filter("hot")).filter("epoch = 2").first()
    assert (t["toggle_msgs"], t["regular_msgs"]) == (3, 8)
    back = toggle.replay(f, spark.createDataFrame([(1,), (2,)], "epoch bigint"))
    assert {(r["epoch"], r["sensor_id"]) for r in back.collect()} == {(1, s) for s in first} | {(2, s) for s in second}


def test_silent_sensor_keeps_its_state(spark):
    flags = spark.createDataFrame([(1, 0, 0, 5, 0.0, 0.0, True)], "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, hot boolean")
    sensors = spark.createDataFrame([(0, 5, 0.0, 0.0), (0, 6, 1.0, 1.0)], model.SENSORS)
    d = toggle.densify(flags, spark.range(3).select(F.col("id").alias("epoch")), sensors)
    assert {(r["sensor_id"], r["epoch"], r["hot"]) for r in d.collect()} == {(5, e, True) for e in range(3)} | {(6, e, False) for e in range(3)}


def test_no_hits_and_bad_readings(spark):
    sensors = spark.createDataFrame([(0, 1, 0.0, 0.0)], model.SENSORS)
    r = spark.createDataFrame([(0, 0, 1, None), (0, 1, 1, float("nan")), (0, 2, 1, 10.0)], model.EPOCH_READINGS)
    q = model.shape_queries(spark, [1])
    assert detect.detect_shapes(r, sensors, q, 60.0).count() == 0
    assert clustering.cluster(epochs.hits(r, sensors, q), 60.0, mode="distributed").count() == 0
    assert toggle.flags(r, sensors, q).count() == 1


def test_isolated_points_by_rule(spark):
    h = hits(spark, [(0, 0), (500, 500)])
    assert clustering.cluster(h, 60.0).filter("cluster_id is not null").count() == 0
    assert clustering.cluster(h, 60.0, self_counts=True).filter("cluster_id is not null").count() == 2
    same = hits(spark, [(1, 1), (1, 1)])
    assert {r["cluster_id"] for r in clustering.cluster(same, 0.5).collect()} == {0}


def test_kernel_equals_distributed(spark):
    pts = [(13 * k % 97 * 9.0, 29 * k % 89 * 9.0) for k in range(60)]
    for k in (1, 2):
        a = clustering.cluster(hits(spark, pts), 90.0, min_pts=k, mode="kernel")
        b = clustering.cluster(hits(spark, pts), 90.0, min_pts=k, mode="distributed")
        assert {tuple(r) for r in a.select("sensor_id", "cluster_id").collect()} == {tuple(r) for r in b.select("sensor_id", "cluster_id").collect()}


def test_shape_over_borders(spark):
    """Cut by a border into two parts that are too small apart, and over a corner of four zones."""
    pts = [(240, 100), (245, 112), (240, 124), (256, 100), (258, 112), (256, 124)] + [(490, 490), (510, 490), (490, 510), (510, 510)]
    h, q = hits(spark, pts), model.shape_queries(spark, rows=[(1, 80.0, 300.0, None, "hull", None)])
    m = zones.detect_distributed(h, 30.0, 4, q, 30.0, "all")
    want = clustering.cluster(h, 30.0)
    assert {tuple(r) for r in m.select("sensor_id", "cluster_id").collect()} == {tuple(r) for r in want.select("sensor_id", "cluster_id").collect()}
    low = zones.detect_distributed(h, 30.0, 4, q, 30.0, "deficient")
    assert {tuple(r) for r in low.select("sensor_id", "cluster_id").collect()} == {tuple(r) for r in want.select("sensor_id", "cluster_id").collect()}
    levels = {r[0] for r in zones.contacts(zones.local_clusters(h, 30.0, 4), 30.0, 4).select("level").collect()}
    assert levels == {1, 2}


@pytest.mark.parametrize("merge", ["all", "deficient"])
def test_zones_cluster_each_hit_once(spark, merge):
    """Contacts, outlines and merge share one pass of the local kernel."""
    h, q = hits(spark, [(13 * k % 97 * 9.0, 29 * k % 89 * 9.0) for k in range(60)]), model.shape_queries(spark, [1])
    read = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            read.add(len(b))
            yield b

    zones.detect_distributed(h.mapInPandas(count, model.HITS), 90.0, 4, q, 90.0, merge).collect()
    assert read.value == 60


def test_labels_of_many_groups_equal_single_ones():
    r = np.random.default_rng(1)
    for n, eps in ((0, 5.0), (1, 5.0), (40, 0.0), (150, 5.0), (150, 20.0), (150, 300.0)):
        x, y, g, ids = np.round(r.uniform(-100, 100, n)), np.round(r.uniform(-100, 100, n), 1), r.integers(0, 4, n), np.sort(r.choice(10_000, n, replace=False))
        got = clustering.grouped_labels(ids, x, y, g, eps)
        for k in range(4):
            assert clustering.labels(ids[g == k], x[g == k], y[g == k], eps).tolist() == got[g == k].tolist()


def test_contact_graphs_too_large_for_a_kernel_go_by_rounds(spark, monkeypatch):
    links = spark.createDataFrame([(1, 0, e, a, a + 7) for e in (0, 1, 9) for a in range(20 - e)], "query_id int, field_id long, epoch long, a long, b long")
    small = {tuple(r) for r in zones.joint(links).collect()}
    monkeypatch.setattr(clustering, "MAX_GROUP", 3)
    large = {tuple(r) for r in zones.joint(links).select("query_id", "field_id", "epoch", "label", "component").collect()}
    assert small == large and {r[4] for r in small if r[2] == 0} == set(range(7))


def test_merge_ablation_outlines_each_set_of_sensors_once(spark, monkeypatch):
    """Over two memberships: one cluster in common, one that grew and kept its least sensor."""
    from evoshape.plans import workloads as W

    square = [(x, y) for x in (0, 40) for y in (0, 40)]
    pts = square + [(500 + x, 500 + y) for x, y in square] + [(560, 500)]
    name = F.when(F.col("sensor_id") < 4, 0).otherwise(4).cast("long")
    one = hits(spark, pts).withColumn("cluster_id", name)
    two = one.withColumn("cluster_id", F.when(F.col("sensor_id") < 8, name))
    asked, q = [], model.shape_queries(spark, [1])
    shapes = detect.shapes
    monkeypatch.setattr(detect, "shapes", lambda m, *a: asked.append(m.count()) or shapes(m, *a))
    low = W.outlined_once({(2, "own"): two}, q, 60.0)
    got = W.outlined_once({(2, "all"): one, (4, "all"): two, (8, "all"): one}, q, 60.0, low)
    assert asked == [8, 5]
    assert sorted((r["n"], r["cluster_id"], len(r["ids"]), r["holds"]) for r in got.collect()) == [(n, c, k, True) for n, c, k in ((2, 0, 4), (2, 4, 5), (4, 0, 4), (4, 4, 4), (8, 0, 4), (8, 4, 5))]


def shape_rows(spark, boxes, query=1):
    """boxes: (epoch, cluster, x0, y0, x1, y1)"""
    rows = [(query, 0, e, c, 4, [(x0, y0), (x1, y0), (x1, y1), (x0, y1)], (x1 - x0) * (y1 - y0), 0.0, 0.0, (x0, y0, x1, y1), 90.0, False, True) for e, c, x0, y0, x1, y1 in boxes]
    return spark.createDataFrame(rows, model.SHAPES + ", holds boolean")


def test_time_bound(spark):
    s = shape_rows(spark, [(0, 1, 0.0, 0.0, 10.0, 10.0), (2, 2, 0.0, 0.0, 10.0, 10.0), (0, 3, 15.0, 0.0, 20.0, 10.0)])
    for delta, want in ((0, {(1, 3)}), (1, {(1, 3)}), (2, {(1, 3), (1, 2), (3, 2)})):
        got = cooccur.detect(s, model.co_queries(spark, rows=[(1, 1, 1, 5.0, delta)]))
        assert {(r["l_cluster"], r["r_cluster"]) for r in got.collect()} == want
    assert cooccur.detect(s, model.co_queries(spark, rows=[(1, 1, 1, 5.0, 0)]), strict=True).count() == 0


def test_hierarchy_counterexample(spark):
    """Two shapes far apart under one parent, a third one just over the border."""
    s = shape_rows(spark, [(0, 1, 10.0, 10.0, 40.0, 40.0), (0, 2, 460.0, 10.0, 490.0, 40.0), (0, 3, 510.0, 10.0, 540.0, 40.0)])
    q = model.co_queries(spark, rows=[(1, 1, 1, 100.0, 0)])
    pairs = lambda df: {(r["l_cluster"], r["r_cluster"]) for r in df.collect()}
    assert pairs(baselines.all_pairs(s, q)) == pairs(cooccur.hierarchical(s, q, 4, "border")) == {(2, 3)}
    assert pairs(cooccur.hierarchical(s, q, 4, "printed")) == set()


def test_lca(spark):
    rows = spark.createDataFrame([(0, 0, 0, 0), (0, 0, 1, 0), (1, 1, 2, 2), (0, 0, 0, 3)], "a int, b int, c int, d int")
    assert [r[0] for r in rows.select(zones.lca_level(F.col("a"), F.col("b"), F.col("c"), F.col("d"))).collect()] == [0, 1, 2, 2]


def test_dirty_only(spark):
    key = "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, value double, cluster_id bigint"
    m = spark.createDataFrame([(1, 0, e, s, 0.0, 0.0, 0.0, c) for e, s, c in ((0, 1, 1), (0, 2, 1), (1, 1, 1), (1, 2, 1), (1, 3, 3), (1, 4, 3))], key)
    assert {(r["epoch"], r["cluster_id"]) for r in repair.dirty_clusters(m).collect()} == {(0, 1), (1, 3)}


def test_extras(spark):
    a, b = spark.createDataFrame([(0, 1), (0, 9)], "field_id bigint, epoch bigint"), spark.createDataFrame([(0, 3)], "field_id bigint, epoch bigint")
    assert [tuple(r) for r in extras.compose(a, b, "then", 2).collect()] == [(0, 1, 3)]
    assert extras.compose(a, b, "or", 2).count() == 3
    from datetime import datetime as D

    r = spark.createDataFrame([(0, 1, D(2024, 1, 2), 5.0)], model.READINGS)
    p = spark.createDataFrame([(0, 1, D(2024, 1, 1), 1.0, 2.0), (0, 1, D(2024, 1, 3), 9.0, 9.0)], "field_id bigint, sensor_id bigint, ts timestamp, x double, y double")
    assert tuple(extras.locate(r, p).select("x", "y").first()) == (1.0, 2.0)


def test_sql_functions(spark):
    sqlapi.register(spark)
    ring = "array(named_struct('x', 0D, 'y', 0D), named_struct('x', 4D, 'y', 0D), named_struct('x', 0D, 'y', 3D))"
    r = spark.sql(f"SELECT ring_area({ring}), ring_perimeter({ring}), ring_is_simple({ring}), size(hull_ring({ring})), size(chi_ring({ring}, 1D))").first()
    assert tuple(r) == (6.0, 12.0, True, 3, 3)
    assert spark.sql("SELECT * FROM zone_ancestors(3, 2, 2)").count() == 3
    assert spark.sql(f"SELECT * FROM ring_edges({ring})").count() == 3


def test_field_source(spark):
    from evoshape.sources.field_source import register

    register(spark)
    df = spark.read.format("morphing_field").option("epochs", 5).option("sensors", 9).option("epochsPerPartition", 2).load()
    assert df.count() == 45 and df.filter("value < 0 or value > 100").count() == 0


def test_logs_and_sinks(spark, tmp_path):
    from evoshape.sources import sinks

    rows = spark.createDataFrame([(1, 0, 3, 7, 1.0, 1.0, 1)], "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, op int")
    sinks.write_partitioned(rows, f"file://{tmp_path}/flips")
    assert spark.read.parquet(f"file://{tmp_path}/flips").filter("epoch_bucket = 0").count() == 1
    s = shape_rows(spark, [(0, 1, 0.0, 0.0, 10.0, 10.0)])
    r = sinks.reports(s).first()
    assert r["wkt"].startswith("POLYGON ((0.0 0.0") and '"Polygon"' in r["geojson"]
    log = spark.createDataFrame([(1, 2, "view", None, 3.5, "{}")], sinks.LOG)
    for kind in ("json", "orc", "csv"):
        (log.write.option("header", True).csv if kind == "csv" else log.write.format(kind).save)(f"file://{tmp_path}/{kind}")
        assert sinks.read_log(spark, f"file://{tmp_path}/{kind}", kind).first()["value"] == 3.5


@pytest.mark.parametrize("values", [[], [None], [3.0], [1.0, 2.0], [5.0] * 50 + [7.0] * 3, [k * k % 101 / 7 for k in range(400)], [1e-300, 1.0, 1e300, -1e300, 1.7e308, -1.7e308] * 5 + [0.1], [float("inf"), 1.0, float("nan"), -float("inf"), 2.0, None]])
def test_exact_quantile_is_the_aggregate(spark, values):
    """No aggregate holds all values: counts by bin alone."""
    rows = spark.createDataFrame([(v,) for v in values], "value double")
    for p in (0.0, 0.2, 0.5, 0.8, 0.93, 1.0):
        assert repr(extras.exact_quantile(rows, "value", p, bins=8)) == repr(rows.agg(F.expr(f"percentile(value, {p}D)")).first()[0])


def test_no_query_has_one_task_hold_all_values(spark):
    """``percentile`` keeps every distinct value in one buffer."""
    from evoshape.plans import catalogue as C

    assert " percentile(" not in C.QUERIES["op_approximate"](spark, "/root/testdata/sf0.01")._jdf.queryExecution().analyzed().toString().replace("[", " ").replace(",", " ")
