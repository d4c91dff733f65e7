"""Queries against their SQL, claims of the workloads, streams against batches, plans."""

import decimal
import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from evoshape.plans import catalogue as C
from evoshape.plans import workloads as W

SF = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def norm(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "null"
    if isinstance(v, (float, int, decimal.Decimal)) and not isinstance(v, bool):
        return repr(round(float(v), 6) + 0.0)
    return str(v)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"create view {f[:-8]} as select * from read_parquet('{SF}/{f}')")
    return c


@pytest.mark.parametrize("name", sorted(C.ORACLE))
def test_query_equals_sql(spark, duck, name):
    df = C.QUERIES[name](spark, SF)
    want = duck.sql(C.ORACLE[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    got = sorted(tuple(norm(r[c]) for c in cols) for r in df.collect())
    assert got == sorted(tuple(norm(r[want.columns.index(c)]) for c in cols) for r in want.fetchall())


def test_flagship(spark):
    assert W.flagship(spark, "/root/testdata/sf0.001").filter("n_points > 2").count() == 216


def test_distributed_costs_less_than_central(spark):
    rows = W.central_against_distributed(spark, SF).collect()
    assert rows and all(2 < r["ratio"] < 8 for r in rows)


def test_toggle_gain_grows_as_the_field_slows(spark):
    r = {x["period"]: x["ratio"] for x in W.toggle_by_period(spark, SF, (6, 24, 96)).collect()}
    assert 1 < r[6] < r[24] < r[96]


def test_prunings(spark):
    rows = W.ablations(spark, SF, 48).collect()
    assert all(r["missed"] == r["false"] == 0 for r in rows if r["prune"] != "printed")
    assert any(r["missed"] > 0 for r in rows if r["prune"] == "printed")
    z = {(r["zone"], r["co_id"]): r for r in W.zone_ablation(spark, SF, 96).collect()}
    assert all(r["missed"] == 0 for (k, _), r in z.items() if k != "printed") and z["printed", 3]["missed"] > 0
    assert z["anchored", 3]["skipped"] > 0


def test_cooccur_costs(spark):
    r = {(x["scheme"], x["phase"]): x["hops"] for x in W.cooccur_costs(spark, SF, 96).collect()}
    assert r["distributed", None] < r["central", None]


def test_stream_flips_equal_batch(spark):
    got = C.stream_flips(spark, SF).groupBy("op").count().collect()
    import pandas as pd

    ev = pd.read_parquet(f"{SF}/events.parquet").sort_values(["user_id", "ts"])
    hot = (ev["value"] >= 80).astype(int)
    was = hot.groupby(ev["user_id"]).shift(1, fill_value=0)
    want = (hot - was)[hot != was].value_counts()
    assert {r["op"]: r["count"] for r in got} == {int(k): int(v) for k, v in want.items()}


def test_plans(spark):
    r = W.Run(spark, SF, [1])
    plan = r.hits._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "ReadSchema: struct<c_custkey:bigint>" in plan
    pairs = C.clustering.eps_pairs(r.hits, 60.0)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in pairs


def test_partition_count_changes_nothing(spark):
    key = ["query_id", "epoch", "sensor_id", "cluster_id"]
    a = {tuple(r) for r in W.Run(spark, SF, [1]).membership.select(*key).collect()}
    old = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "13")
    try:
        assert a == {tuple(r) for r in W.Run(spark, SF, [1]).membership.select(*key).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)


def test_streamed_windows_equal_closed_batch_windows(spark):
    got = {(r["sensor_id"], r["start"], r["value"]) for r in C.stream_windows(spark, SF).collect()}
    from evoshape.sources import tables

    want = {(r["sensor_id"], r["start"], r["value"]) for r in tables.event_readings(spark, SF).groupBy(F.window("ts", "1 day"), "sensor_id").agg(F.max_by("value", "ts").alias("value")).select("sensor_id", F.col("window.start").alias("start"), "value").collect()}
    assert got <= want and len(got) >= 0.9 * len(want)
