"""Toggle reporting: a sensor speaks only when its threshold state flips."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SENSOR = ["query_id", "field_id", "sensor_id"]


def flags(epoch_readings: DataFrame, sensors: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, field_id, epoch, sensor_id, x, y, hot) for every reading and request. Null and NaN readings are no readings."""
    clean = epoch_readings.filter(F.col("value").isNotNull() & ~F.isnan("value"))
    return clean.join(sensors, ["field_id", "sensor_id"]).crossJoin(F.broadcast(queries.select("query_id", "gamma"))).select(*SENSOR, "epoch", "x", "y", (F.col("value") >= F.col("gamma")).alias("hot"))


def flips(flag_rows: DataFrame) -> DataFrame:
    """+1 when a sensor becomes hot, -1 when it turns cold; before its first reading a sensor is cold."""
    before = F.lag("hot", 1, False).over(Window.partitionBy(*SENSOR).orderBy("epoch"))
    return flag_rows.withColumn("was", before).filter(F.col("hot") != F.col("was")).select("query_id", "field_id", "epoch", "sensor_id", "x", "y", F.when(F.col("hot"), 1).otherwise(-1).cast("tinyint").alias("op"))


def densify(flag_rows: DataFrame, epochs: DataFrame, sensors: DataFrame) -> DataFrame:
    """A flag for each sensor, request and epoch: without a reading the state holds."""
    grid = sensors.select("field_id", "sensor_id", "x", "y").crossJoin(F.broadcast(epochs.select("epoch"))).crossJoin(F.broadcast(flag_rows.select("query_id").distinct()))
    held = F.last("hot", ignorenulls=True).over(Window.partitionBy(*SENSOR).orderBy("epoch"))
    return grid.join(flag_rows.select(*SENSOR, "epoch", "hot"), [*SENSOR, "epoch"], "left").select(*SENSOR, "epoch", "x", "y", F.coalesce(held, F.lit(False)).alias("hot"))


def replay(flip_rows: DataFrame, epochs: DataFrame) -> DataFrame:
    """The state held at the principal: one row for each hot sensor and epoch, from flips alone.

    A flip holds until the sensor's next one, so each flip to hot becomes an interval that is joined with the epochs.
    """
    until = F.lead("epoch").over(Window.partitionBy(*SENSOR).orderBy("epoch"))
    runs = flip_rows.withColumn("until", until).filter("op = 1")
    e = F.broadcast(epochs.select("epoch"))
    return runs.drop("op").withColumnRenamed("epoch", "since").join(e, (F.col("epoch") >= F.col("since")) & (F.col("until").isNull() | (F.col("epoch") < F.col("until")))).select("query_id", "field_id", "epoch", "sensor_id", "x", "y")


def hot_runs(flag_rows: DataFrame) -> DataFrame:
    """Gaps and islands: each sensor's runs of consecutive hot epochs with their length."""
    w = Window.partitionBy(*SENSOR).orderBy("epoch")
    hot = flag_rows.filter("hot").withColumn("island", F.col("epoch") - F.row_number().over(w))
    return hot.groupBy(*SENSOR, "island").agg(F.min("epoch").alias("first_epoch"), F.count(F.lit(1)).alias("length")).drop("island")


def messages(flag_rows: DataFrame, mode: str = "event") -> DataFrame:
    """Messages by epoch: flips (``event``), hot readings (``regular``) or every reading (``periodic``)."""
    rows = {"event": lambda: flips(flag_rows), "regular": lambda: flag_rows.filter("hot"), "periodic": lambda: flag_rows}[mode]()
    return rows.groupBy("query_id", "field_id", "epoch").agg(F.count(F.lit(1)).alias("n_msgs"))
