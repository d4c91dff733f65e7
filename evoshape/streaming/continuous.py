"""Continuous queries: epochs as windows, flips and repair with state on the executors."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from evoshape.operators.repair import State

EVENTS = "event_id bigint, user_id bigint, event_type string, ts timestamp_ntz, value double, props string"


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", files: int = 1) -> DataFrame:
    """``events`` as a file stream of readings, time as UTC."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", files).parquet(folder)
    return raw.select(F.lit(0).cast("bigint").alias("field_id"), F.col("user_id").alias("sensor_id"), F.col("ts").cast("timestamp").alias("ts"), "value")


def epoch_values(stream: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """One value for each closed epoch and sensor: the last in time. Later rows than the watermark allows are dropped."""
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", width), "field_id", "sensor_id").agg(F.max_by("value", "ts").alias("value"))
    return w.select("field_id", "sensor_id", F.window_time("window").alias("ts"), F.col("window.start").alias("start"), "value")


def sliding_maximum(stream: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 hour") -> DataFrame:
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", width, step), "field_id").agg(F.max("value").alias("top"))
    return w.select("field_id", F.col("window.start").alias("start"), "top")


def hot_sessions(stream: DataFrame, gamma: float, gap: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Episodes of hot readings of a sensor with gaps below the given one."""
    w = stream.filter(F.col("value") >= gamma).withWatermark("ts", late).groupBy(F.session_window("ts", gap), "field_id", "sensor_id").agg(F.count(F.lit(1)).alias("readings"))
    return w.select("field_id", "sensor_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "readings")


def flips(stream: DataFrame, queries: DataFrame) -> DataFrame:
    """Flips of a stream of readings (field_id, sensor_id, ts, value). One boolean of state for each request and sensor, which never expires: a silent sensor keeps its state."""
    asked = stream.crossJoin(F.broadcast(queries.select("query_id", "gamma"))).withColumn("hot", F.col("value") >= F.col("gamma"))

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        hot = state.get[0] if state.exists else False
        rows = pd.concat(list(batches)).sort_values("ts")
        out = []
        for ts, now in zip(rows["ts"], rows["hot"]):
            if bool(now) != hot:
                hot = bool(now)
                out.append((*key, ts, 1 if hot else -1))
        state.update((hot,))
        yield pd.DataFrame(out, columns=["query_id", "field_id", "sensor_id", "ts", "op"])

    return asked.groupBy("query_id", "field_id", "sensor_id").applyInPandasWithState(step, "query_id int, field_id bigint, sensor_id bigint, ts timestamp, op int", "hot boolean", "append", GroupStateTimeout.NoTimeout)


def repaired(flip_stream: DataFrame, eps: float) -> DataFrame:
    """Clusters after each micro-batch of flips (query_id, field_id, sensor_id, x, y, ts, op): outcome of every flip.

    The state of a field is its hot sensors; clusters follow from them, so that is all that is kept.
    """

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s = State(eps)
        if state.exists:
            ids, xs, ys = state.get
            s.seed(list(ids), list(xs), list(ys))
        rows = pd.concat(list(batches)).sort_values(["ts", "op", "sensor_id"])
        out = []
        for r in rows.itertuples():
            did = s.insert(r.sensor_id, r.x, r.y) if r.op > 0 else s.remove(r.sensor_id)
            out.append((*key, r.ts, r.sensor_id, r.op, did, len(s.members)))
        ids = sorted(s.at)
        state.update((ids, [s.at[k][0] for k in ids], [s.at[k][1] for k in ids]))
        yield pd.DataFrame(out, columns=["query_id", "field_id", "ts", "sensor_id", "op", "outcome", "clusters"])

    return flip_stream.groupBy("query_id", "field_id").applyInPandasWithState(
        step, "query_id int, field_id bigint, ts timestamp, sensor_id bigint, op int, outcome string, clusters int", "ids array<bigint>, xs array<double>, ys array<double>", "append", GroupStateTimeout.NoTimeout
    )


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now, into Parquet in the shared folder; ``complete`` keeps the last result.

    Each micro-batch overwrites its own folder, so a batch that is run again after a failure does not count twice.
    """
    spark = stream.sparkSession
    from evoshape.storage import shared_folder

    import uuid

    folder, last = f"{shared_folder(spark)}/stream/{name}_{uuid.uuid4().hex}", [-1]

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={number if mode == 'append' else 0}")
        last[0] = number

    q = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    if last[0] < 0:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).option("basePath", f"{folder}/out").parquet(f"{folder}/out").select(*stream.columns)


def without_repeats(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Readings without repeats of (sensor, time) inside the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["field_id", "sensor_id", "ts"])


def within(left: DataFrame, right: DataFrame, delta: str, late: str = "1 hour") -> DataFrame:
    """Interval join of two streams (field_id, ts, id): pairs at most ``delta`` apart. History is kept as long as the watermark and delta need it."""
    l = left.withWatermark("ts", late).select("field_id", F.col("ts").alias("l_ts"), F.col("id").alias("l_id"))
    r = right.withWatermark("ts", late).select(F.col("field_id").alias("r_field"), F.col("ts").alias("r_ts"), F.col("id").alias("r_id"))
    near = F.expr(f"field_id = r_field AND r_ts BETWEEN l_ts - INTERVAL {delta} AND l_ts + INTERVAL {delta}")
    return l.join(r, near).drop("r_field")


def heartbeat(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """A rate stream shaped like readings, for soak tests."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return r.select(F.lit(0).cast("bigint").alias("field_id"), F.pmod(F.col("value"), F.lit(100)).alias("sensor_id"), F.col("timestamp").alias("ts"), (F.pmod(F.hash("value"), F.lit(10_000)) / 100.0).alias("value"))
