"""Epochs and threshold selection."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.model import KEY


def bucketize(readings: DataFrame, width_s: int = 86_400, origin: str = "2024-01-01", how: str = "last") -> DataFrame:
    """One value for each (field, epoch, sensor): the last one, the maximum or the mean. Null and NaN readings are dropped.

    The threshold must not be pushed below ``last``: a later cold reading cancels an earlier hot one.
    """
    micros = F.unix_micros("ts") - F.unix_micros(F.lit(origin).cast("timestamp"))
    clean = readings.filter(F.col("value").isNotNull() & ~F.isnan("value") & F.col("ts").isNotNull())
    value = {"last": F.max_by("value", F.struct("ts", "value")), "max": F.max("value"), "mean": F.avg("value")}[how]
    return clean.withColumn("epoch", F.floor(micros / (width_s * 1_000_000))).groupBy("field_id", "epoch", "sensor_id").agg(value.alias("value"))


def hits(epoch_readings: DataFrame, sensors: DataFrame, queries: DataFrame) -> DataFrame:
    """Readings that reach the threshold, for each request, with the sensor's place.

    Requests are a literal table and are broadcast; the smallest threshold goes to the scan as a literal, so that
    row groups without a hot reading are skipped. Sensors join on (field, sensor); Spark picks the strategy by size.
    """
    least = queries.agg(F.min("gamma")).first()[0]
    hot = epoch_readings.filter(F.col("value").isNotNull() & ~F.isnan("value") & (F.col("value") >= F.lit(float("inf") if least is None else least)))
    asked = hot.join(F.broadcast(queries.select("query_id", "gamma")), hot["value"] >= F.col("gamma"))
    return asked.join(sensors, ["field_id", "sensor_id"]).select(*KEY, "sensor_id", "x", "y", "value")
