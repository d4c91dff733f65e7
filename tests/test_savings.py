"""The tree for any number of zones, and the work that safe zones and changed clusters save."""

import os

import pytest
from pyspark.sql import functions as F

from evoshape import model
from evoshape.operators import cooccur, detect, extras, repair, safezone, zones
from evoshape.plans import cost
from evoshape.plans import workloads as W
from evoshape.storage import settle

SF = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


@pytest.mark.parametrize("n", range(1, 9))
def test_costs_lose_no_sensor(spark, n):
    """Parents cover their children, every zone climbs to the root, every sensor has its costs."""
    sensors = W.Run(spark, SF, [1], fields=[0]).sensors
    root = (n - 1).bit_length()
    place = cost.deployment(sensors, n, 100.0).collect()
    assert len(place) == 800 and all(len(r["climb"]) == root + 1 and list(r["climb"]) == sorted(r["climb"]) and r["climb"][0] == 0 for r in place)
    nodes = {(r["level"], r["zx"], r["zy"]): r for r in zones.tree(sensors, n).collect()}
    assert {k[0] for k in nodes} == set(range(root + 1)) and (root, 0, 0) in nodes
    for (level, _, _), r in nodes.items():
        if level < root:
            up = nodes[level + 1, r["p_zx"], r["p_zy"]]
            assert up["x0"] <= r["x0"] and up["y0"] <= r["y0"] and up["x1"] >= r["x1"] - 1e-9 and up["y1"] >= r["y1"] - 1e-9
    assert nodes[root, 0, 0]["sensors"] == 800 and nodes[root, 0, 0]["x1"] == 1000.0


@pytest.fixture(scope="module")
def shapes(spark):
    r = W.Run(spark, SF, [5], epochs_=48)
    m = settle(r.membership)
    s = settle(detect.qualify(detect.shapes(m, r.queries, r.eps, "hull"), r.queries))
    return r, m, s


def test_safe_zones_save_tests(spark, shapes):
    """A skipped pair is not measured; the sound zones miss nothing and test fewer pairs than there are."""
    _, m, s = shapes
    rows, q = safezone.lifelines(s, detect.lineage(m)), model.co_queries(spark, [2, 3])
    exact = {tuple(r) for r in cooccur.detect(s, q).select("co_id", "field_id", "l_epoch", "l_cluster", "r_cluster").collect()}
    for zone in ("none", "current", "anchored"):
        got = settle(safezone.prune(rows, q, zone))
        assert {tuple(r) for r in got.filter("holds").select("co_id", "field_id", "epoch", "l_cluster", "r_cluster").collect()} == exact
        assert got.filter("skipped AND distance IS NOT NULL").count() == 0
        total = {r["co_id"]: r for r in safezone.summary(got).collect()}
        assert all((r["tested"] < r["pairs"]) == (zone != "none") for r in total.values())
        if zone == "anchored":
            assert sum(r["zone_tests"] for r in total.values()) < sum(r["pairs"] for r in total.values()) / 2
    seen = {r["co_id"]: r["missed"] for r in safezone.summary(safezone.prune(rows, q, "anchored", verify=True)).collect()}
    assert set(seen.values()) == {0}


def test_changed_clusters_are_enough(spark, shapes):
    """Outlines of changed clusters, carried over, equal those of all clusters; fewer are made."""
    r, m, s = shapes
    key = ["query_id", "field_id", "epoch", "cluster_id"]
    got = settle(repair.outlines(m, r.queries, r.eps, "hull"))
    same = lambda df: {tuple(x[:4]) + (str(x["ring"]), x["area"], x["n_points"], x["min_value"]) for x in df.select(*key, "ring", "area", "n_points", "min_value").collect()}
    assert same(got) == same(s) and 0 < got.filter("carried").count() < got.count()


def test_boxes_meet_in_cells(spark, shapes):
    """Box pairs by cells equal those of all pairs."""
    _, _, s = shapes
    row = s.select("field_id", "epoch", F.struct("cluster_id", "bbox").alias("l"))
    got = {(x["epoch"], x["l"]["cluster_id"], x["r"]["cluster_id"]) for x in cooccur.box_pairs(row, row.withColumnRenamed("l", "r"), ["field_id", "epoch"], 90.0).collect()}
    boxes = [(x["field_id"], x["epoch"], x["cluster_id"], x["bbox"]) for x in s.select("field_id", "epoch", "cluster_id", "bbox").collect()]
    gap = lambda a, b, c: max(a[f"{c}0"] - b[f"{c}1"], b[f"{c}0"] - a[f"{c}1"], 0.0)
    want = {(e, i, j) for f, e, i, a in boxes for g, h, j, b in boxes if (f, e) == (g, h) and gap(a, b, "x") ** 2 + gap(a, b, "y") ** 2 <= 8100}
    assert got == want
    assert extras.topology(s).filter("relation <> 'disjoint'").count() <= len(want)


def test_lifelines_outlive_names(spark):
    """A cluster whose least sensor cools keeps its line: one start, one end."""
    rows = [(1, 0, e, s, float(s), 0.0, 90.0, c) for e, (c, ids) in enumerate([(1, (1, 2, 3)), (2, (2, 3)), (2, (2, 3))]) for s in ids] + [(1, 0, e, s, 9.0 + s, 0.0, 90.0, 7) for e in range(3) for s in (7, 8)]
    m = spark.createDataFrame(rows, model.MEMBERSHIP)
    lines = detect.lifelines(m)
    assert {(r["epoch"], r["cluster_id"], r["line"]) for r in lines.collect()} == {(0, 1, 1), (1, 2, 1), (2, 2, 1), (0, 7, 7), (1, 7, 7), (2, 7, 7)}
    co = spark.createDataFrame([(9, 0, e, c, e, 7, 1.0, 0) for e, c in ((0, 1), (1, 2), (2, 2))], "co_id int, field_id long, l_epoch long, l_cluster long, r_epoch long, r_cluster long, distance double, dt long")
    q = model.co_queries(spark, rows=[(9, 1, 1, 5.0, 0)])
    assert {(r["l_line"], r["r_line"], r["epoch"], r["change"]) for r in cooccur.transitions(co, q, lines).collect()} == {(1, 7, 0, 1), (1, 7, 3, -1)}
