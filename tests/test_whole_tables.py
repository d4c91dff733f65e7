"""Queries read their whole tables: every field, every period and epoch of a workload, clusters of any size."""

import os

import numpy as np
import pandas as pd
import pytest

from evoshape.plans import catalogue as C

SF = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def brute_clusters(field: int, epochs: int, gamma: float, eps: float = 60.0) -> set:
    """(epoch, sensor, cluster or None) from the tables alone."""
    key = np.sort(pd.read_parquet(f"{SF}/customer.parquet", columns=["c_custkey"])["c_custkey"].to_numpy())
    key = key[key // 800 == field]
    x = (key % 800 % 29 + (key * 7919 + 13) % 1009 / 1009.0) * 1000.0 / 29
    y = (key % 800 // 29 + (key * 104729 + 29) % 1013 / 1013.0) * 1000.0 / 29
    o = pd.read_parquet(f"{SF}/orders.parquet", columns=["o_orderkey", "o_totalprice"]).sort_values("o_orderkey")
    v = 100.0 * (o["o_totalprice"].to_numpy() - 1000.0) / 499000.0
    frames = v[: len(v) // 64 * 64].reshape(-1, 8, 8)
    fx, fy = np.clip(x / 125 - 0.5, 0, 7), np.clip(y / 125 - 0.5, 0, 7)
    i, j = np.minimum(fx.astype(int), 6), np.minimum(fy.astype(int), 6)
    out = set()
    for e in range(epochs):
        at, w = 7 * field + e // 24, e % 24 / 24
        m = frames[at % len(frames)] * (1 - w) + frames[(at + 1) % len(frames)] * w
        low = m[i, j] * (1 - (fx - i)) + m[i + 1, j] * (fx - i)
        high = m[i, j + 1] * (1 - (fx - i)) + m[i + 1, j + 1] * (fx - i)
        hot = np.flatnonzero(low * (1 - (fy - j)) + high * (fy - j) >= gamma)
        near = np.hypot(x[hot, None] - x[hot], y[hot, None] - y[hot]) <= eps
        name = key[hot].copy()
        while True:
            new = np.where(near, name, np.iinfo(np.int64).max).min(1) if len(hot) else name
            if (new == name).all():
                break
            name = new
        out |= {(e, int(s), int(c) if n > 1 else None) for s, c, n in zip(key[hot], name, near.sum(1))}
    return out


def test_every_field_is_read(spark):
    sensors = len(pd.read_parquet(f"{SF}/customer.parquet", columns=["c_custkey"]))
    assert C.QUERIES["sim_sensors"](spark, SF).count() == sensors > 800
    assert C.QUERIES["sim_field"](spark, SF).count() == sensors * C.T
    assert sum(r["sensors"] for r in C.QUERIES["zones_kd"](spark, SF).collect()) == sensors
    assert {r["field_id"] for r in C.QUERIES["hops_distributed"](spark, SF).select("field_id").distinct().collect()} == {0, 1}


def test_clusters_of_every_field_equal_brute_force(spark):
    got = C.QUERIES["clusters_sim"](spark, SF).filter("query_id = 1").collect()
    for field in (0, 1):
        assert {(r["epoch"], r["sensor_id"], r["cluster_id"]) for r in got if r["field_id"] == field} == brute_clusters(field, C.T, 80.0) != set()


def test_no_query_or_sql_keeps_to_one_field(spark):
    assert not [n for n, sql in C.ORACLE.items() if "c_custkey // 800 = " in sql]
    for name in ("clusters_sim", "hull_area", "toggle_flips"):
        rows = C.QUERIES[name](spark, SF)
        ids = rows.select("cluster_id" if "cluster_id" in rows.columns else "sensor_id").toPandas().iloc[:, 0].dropna()
        assert (ids < 800).any() and (ids >= 800).any()


@pytest.mark.parametrize(
    ("name", "workload", "want"),
    [
        ("scale_fields", "scale", {"epochs_": 200}),
        ("hops_cooccur", "cooccur_costs", {"epochs_": 200}),
        ("hierarchy_ablation", "ablations", {"epochs_": 96}),
        ("merge_ablation", "merge_ablation", {"epochs_": 48}),
        ("toggle_ratio_period", "toggle_by_period", {"epochs_": 96, "periods": (6, 12, 24, 48, 96)}),
    ],
)
def test_workloads_are_registered_whole(spark, monkeypatch, name, workload, want):
    import inspect

    asked, sig = {}, inspect.signature(getattr(C.W, workload))

    def seen(*args, **kwargs):
        call = sig.bind(*args, **kwargs)
        call.apply_defaults()
        asked.update(call.arguments)
        return spark.range(0).withColumnRenamed("id", "ratio")

    monkeypatch.setattr(C.W, workload, seen)
    C.QUERIES[name](spark, SF)
    assert {k: asked[k] for k in want} == want and asked.get("fields") is None


def test_outline_of_a_large_cluster_is_exact(spark):
    """A block of 451 x 451 points, more than were once outlined without thinning."""
    from pyspark.sql import functions as F

    from evoshape import model
    from evoshape.operators import detect

    n = 451
    at = spark.range(n * n, numPartitions=2)
    m = at.select(F.lit(1).alias("query_id"), F.lit(0).cast("long").alias("field_id"), F.lit(0).cast("long").alias("epoch"), F.col("id").alias("sensor_id"), F.floor(F.col("id") / n).cast("double").alias("x"), F.pmod("id", F.lit(n)).cast("double").alias("y"), F.lit(90.0).alias("value"), F.lit(0).cast("long").alias("cluster_id"))
    r = detect.shapes(m, model.shape_queries(spark, [1]), 2.0, "hull").collect()
    assert [(x["n_points"], x["area"], x["approx"]) for x in r] == [(n * n, 450.0 * 450.0, False)]


def test_streamed_windows_are_all_there(spark):
    """The last day's windows too, which no later row closes."""
    got = {(r["sensor_id"], str(r["start"])[:10]) for r in C.QUERIES["stream_windows"](spark, SF).collect()}
    ev = pd.read_parquet(f"{SF}/events.parquet", columns=["user_id", "ts"])
    assert got == set(zip(ev["user_id"].tolist(), ev["ts"].astype(str).str[:10].tolist()))


def test_sliding_max_rounds_seconds_as_its_sql(spark, tmp_path):
    """Readings within half a second of a window's border, before and after 1970, and one at night before a new last slot."""
    import duckdb

    at = ["2024-01-01 05:59:59.499999", "2024-01-01 05:59:59.5", "2024-01-01 05:59:58.5", "2024-01-01 06:00:00.5", "2024-01-02 23:59:59.75", "1969-12-31 22:00:00.25", "1969-12-30 11:59:59.5", None, "2024-03-01 00:00:00.0"]
    rows = pd.DataFrame({"event_id": range(9), "ts": pd.to_datetime(at).astype("datetime64[us]"), "user_id": 1, "event_type": "view", "value": [10.0, 20.0, 12.25, 15.5, 30.0, 40.0, 45.0, 99.0, None], "props": "{}"})
    rows.to_parquet(tmp_path / "events.parquet")
    c = duckdb.connect()
    c.execute(f"create view events as from '{tmp_path}/events.parquet'")
    want = c.sql(C.ORACLE["op_sliding_max"]).fetchall()
    assert sorted(map(repr, want)) == sorted(repr((r["slot"], r["top"])) for r in C.QUERIES["op_sliding_max"](spark, str(tmp_path)).select("slot", "top").collect())


def test_each_l_of_the_lattice_is_outlined(spark):
    """From ``customer``: hull and box fill the corner of every L, chi does not."""
    rows = C.QUERIES["outlines_of_an_l"](spark, SF).toPandas()
    key = pd.read_parquet(f"{SF}/customer.parquet", columns=["c_custkey"])["c_custkey"]
    at = key % 800
    l = key[(at % 29 % 5 < 2) | (at // 29 % 5 < 2)]
    size = l.groupby([l // 800, l % 800 % 29 // 5, l % 800 // 29 // 5]).size()
    area = rows.pivot(index=["field_id", "cluster_id"], columns="kind", values="area") / (1000 / 29) ** 2
    assert len(area) == (size == 16).sum() > 25 and set(rows["field_id"]) == {0, 1}
    for kind, want in (("hull", 11.5), ("bbox", 16.0), ("chi", 7.0)):
        assert (area[kind] - want).abs().max() < 0.6
