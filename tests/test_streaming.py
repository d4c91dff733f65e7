"""Streams over files, with state."""

import os
import uuid

import pytest
from pyspark.sql import functions as F

from evoshape import model
from evoshape.streaming import continuous as C

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def name() -> str:
    return "t_" + uuid.uuid4().hex


def test_repair_chain(spark):
    """Flips of the event stream repaired with state equal the hot sensors at the end."""
    flips = C.flips(C.event_stream(spark, SF), model.shape_queries(spark, [1]))
    rows = C.drain(flips, name())
    folder = C_folder(spark)
    rows.withColumn("x", F.col("sensor_id") * 10.0).withColumn("y", F.lit(0.0)).write.parquet(folder)
    again = spark.readStream.schema("query_id int, field_id bigint, sensor_id bigint, ts timestamp, op int, x double, y double").parquet(folder)
    log = C.drain(C.repaired(again, 15.0), name()).collect()
    assert len(log) == rows.count() and {r["outcome"] for r in log} >= {"noise", "creation"}


def C_folder(spark) -> str:
    from evoshape.storage import shared_folder

    return f"{shared_folder(spark)}/{uuid.uuid4().hex}"


def test_windows_and_sessions(spark):
    s = C.event_stream(spark, SF)
    assert C.drain(C.sliding_maximum(s), name()).count() > 100
    assert C.drain(C.hot_sessions(s, 80.0), name()).count() > 10
    twice = s.union(s)
    batch = spark.read.parquet(f"{SF}/events.parquet").select("user_id", "ts").distinct().count()
    assert C.drain(C.without_repeats(twice), name()).count() == batch


def test_interval_join(spark):
    s = C.event_stream(spark, SF).withColumnRenamed("sensor_id", "id")
    hot, cold = s.filter("value >= 120"), s.filter("value < 8")
    got = C.drain(C.within(hot, cold, "2 HOURS"), name()).count()
    b = spark.read.parquet(f"{SF}/events.parquet")
    a, c = b.filter("value >= 120").select(F.col("ts").alias("l")), b.filter("value < 8").select(F.col("ts").alias("r"))
    assert got == a.join(c, F.expr("r BETWEEN l - INTERVAL 2 HOURS AND l + INTERVAL 2 HOURS")).count() > 0


def test_rate(spark):
    assert C.heartbeat(spark).isStreaming
