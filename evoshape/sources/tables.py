"""Sensors and readings derived from the given tables, in pure column arithmetic: the same in any SQL engine, bit for bit."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

FIELD = 1000.0


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lattice(key: Column, per_field: int, g: int, disc: float) -> list[Column]:
    i = F.pmod(key, F.lit(per_field))
    j = lambda a, b, m: F.lit(0.5) + F.lit(disc) * (F.pmod(key * a + b, F.lit(m)) / F.lit(float(m)) - F.lit(0.5)) if disc != 1.0 else F.pmod(key * a + b, F.lit(m)) / F.lit(float(m))
    x = (F.pmod(i, F.lit(g)) + j(7919, 13, 1009)) * F.lit(FIELD) / F.lit(g)
    y = (F.floor(i / g) + j(104729, 29, 1013)) * F.lit(FIELD) / F.lit(g)
    return [x.alias("x"), y.alias("y")]


def lattice_sensors(spark: SparkSession, sf_dir: str, per_field: int = 800, disc: float = 1.0, fields: list[int] | None = None) -> DataFrame:
    """Semi-random deployment: one sensor in each lattice cell, jittered; ``disc`` in [0, 1] is the discrepancy."""
    key = F.col("c_custkey")
    out = read(spark, sf_dir, "customer").select(F.floor(key / per_field).alias("field_id"), key.alias("sensor_id"), *_lattice(key, per_field, math.ceil(math.sqrt(per_field)), disc))
    return out if fields is None else out.filter(F.col("field_id").isin(fields))


def user_sensors(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, float]:
    """The users of ``events`` as a small lattice, and the neighbour distance that suits it."""
    events = read(spark, sf_dir, "events")
    n = (events.agg(F.max("user_id")).first()[0] or 0) + 1
    g = math.ceil(math.sqrt(n))
    users = events.select("user_id").distinct().select(F.lit(0).cast("long").alias("field_id"), F.col("user_id").alias("sensor_id"), *_lattice(F.col("user_id"), n, g, 1.0))
    return users, 1.5 * FIELD / g


def skewed_sensors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Non-uniform deployment from the first two coordinates of ``embeddings``."""
    at = lambda k: F.least(F.greatest(F.lit(500.0) + F.lit(1250.0) * F.col("embedding")[k].cast("double"), F.lit(0.0)), F.lit(FIELD))
    return read(spark, sf_dir, "embeddings").select(F.lit(0).cast("long").alias("field_id"), F.col("vec_id").alias("sensor_id"), at(0).alias("x"), at(1).alias("y"))


def keyframes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(frame, gx, gy, v): 8 x 8 matrices of values 0..100 from ``orders``."""
    k = F.col("o_orderkey")
    return read(spark, sf_dir, "orders").select(
        F.floor(k / 64).alias("frame"), F.floor(F.pmod(k, F.lit(64)) / 8).alias("gx"), F.pmod(k, F.lit(8)).alias("gy"), (F.lit(100.0) * (F.col("o_totalprice") - F.lit(1000.0)) / F.lit(499000.0)).alias("v")
    )


def whole_frames(spark: SparkSession, sf_dir: str) -> int:
    """Number of whole key frames; fields that start later go on from the first one."""
    whole = keyframes(spark, sf_dir).groupBy("frame").count().filter("count = 64")
    return (whole.agg(F.max("frame")).first()[0] or 0) + 1


def frame_arrays(frames: DataFrame, last_frame: int) -> DataFrame:
    """(frame, cells): 64 values each. Only whole frames below ``last_frame`` count; that many rows at most."""
    cell = F.col("gx") * 8 + F.col("gy")
    whole = frames.filter(F.col("frame") < last_frame).groupBy("frame").agg(F.transform(F.array_sort(F.collect_list(F.struct(cell.alias("c"), "v"))), lambda s: s["v"]).alias("cells"))
    return whole.filter(F.size("cells") == 64)


def simulate(sensors: DataFrame, frames: DataFrame, epochs: int, period: int = 24, start_frame: int = 0, n_frames: int | None = None, field_step: int = 7) -> DataFrame:
    """Epoch readings of the morphing field: linear in time between key frames, bilinear between cell centres.

    Field f starts ``field_step * f`` frames later, modulo ``n_frames`` (default: only field 0 is shifted by none).
    """
    spark = sensors.sparkSession
    need = start_frame + epochs // period + 2
    top = need if n_frames is None else n_frames
    cells = frame_arrays(frames, top)
    time = spark.range(epochs).select(F.col("id").alias("epoch"), F.floor(F.col("id") / period).alias("step"), (F.pmod(F.col("id"), F.lit(period)) / F.lit(float(period))).alias("w"))
    shift = F.lit(start_frame) if n_frames is None else None
    places = sensors.select("field_id").distinct().crossJoin(F.broadcast(time))
    if shift is not None:
        places = places.withColumn("fa", F.col("step") + shift).withColumn("fb", F.col("step") + shift + 1)
    else:
        first = F.lit(start_frame) + F.lit(field_step) * F.col("field_id") + F.col("step")
        places = places.withColumn("fa", F.pmod(first, F.lit(n_frames))).withColumn("fb", F.pmod(first + 1, F.lit(n_frames)))
    a, b = cells.select(F.col("frame").alias("fa"), F.col("cells").alias("ca")), cells.select(F.col("frame").alias("fb"), F.col("cells").alias("cb"))
    # a matrix for each field and epoch, 64 values: far fewer rows than sensor readings
    grid = places.join(a, "fa").join(b, "fb").select("field_id", "epoch", F.zip_with("ca", "cb", lambda p, q: p * (F.lit(1.0) - F.col("w")) + q * F.col("w")).alias("m"))
    clamp = lambda c: F.least(F.greatest(c / F.lit(125.0) - F.lit(0.5), F.lit(0.0)), F.lit(7.0))
    placed = sensors.withColumn("fx", clamp(F.col("x"))).withColumn("fy", clamp(F.col("y")))
    placed = placed.withColumn("i", F.least(F.floor("fx"), F.lit(6)).cast("int")).withColumn("j", F.least(F.floor("fy"), F.lit(6)).cast("int"))
    placed = placed.withColumn("tx", F.col("fx") - F.col("i")).withColumn("ty", F.col("fy") - F.col("j"))
    joined = placed.join(grid, "field_id")
    at = lambda di, dj: F.get("m", (F.col("i") + di) * 8 + F.col("j") + dj)
    mixed = lambda p, q, t: p * (F.lit(1.0) - t) + q * t
    value = mixed(mixed(at(0, 0), at(1, 0), F.col("tx")), mixed(at(0, 1), at(1, 1), F.col("tx")), F.col("ty"))
    return joined.select("field_id", "epoch", "sensor_id", value.alias("value"))


def event_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """readings of ``events``: the sensor is the user."""
    return read(spark, sf_dir, "events").select(F.lit(0).cast("long").alias("field_id"), F.col("user_id").alias("sensor_id"), F.col("ts").cast("timestamp").alias("ts"), "value")


def order_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """readings of ``orders``: sensor o_custkey, price scaled to 0..100."""
    return read(spark, sf_dir, "orders").select(
        F.floor(F.col("o_custkey") / 800).alias("field_id"), F.col("o_custkey").alias("sensor_id"), F.col("o_orderdate").cast("timestamp").alias("ts"), (F.lit(100.0) * (F.col("o_totalprice") - 1000.0) / 499000.0).alias("value")
    )


def lineitem_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """readings of ``lineitem``: sensor l_suppkey, twice the quantity."""
    return read(spark, sf_dir, "lineitem").select(F.lit(0).cast("long").alias("field_id"), F.col("l_suppkey").alias("sensor_id"), F.col("l_shipdate").cast("timestamp").alias("ts"), (F.lit(2.0) * F.col("l_quantity")).alias("value"))
