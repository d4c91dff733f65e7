"""Sinks: partitioned tables, GeoJSON and well-known text, stream upserts; and sensor logs in other formats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evoshape.functions.geometry import wkt_column

LOG = "event_id bigint, user_id bigint, event_type string, ts timestamp, value double, props string"


def read_log(spark: SparkSession, path: str, kind: str, schema: str = LOG) -> DataFrame:
    """A sensor log as csv, json, orc or parquet with a declared schema; nothing is inferred."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_partitioned(rows: DataFrame, path: str, fields_per_bucket: int = 64, epochs_per_bucket: int = 24) -> None:
    """Flips or shapes by buckets of fields and epochs, so that later scans prune."""
    out = rows.withColumn("field_bucket", F.floor(F.col("field_id") / fields_per_bucket)).withColumn("epoch_bucket", F.floor(F.col("epoch") / epochs_per_bucket))
    out.repartition("field_bucket", "epoch_bucket").sortWithinPartitions("query_id", "field_id", "epoch").write.mode("overwrite").partitionBy("field_bucket", "epoch_bucket").parquet(path)


def geojson(ring: Column) -> Column:
    """A ring as a GeoJSON polygon."""
    pair = F.transform(ring, lambda p: F.array(p["x"], p["y"]))
    return F.to_json(F.struct(F.lit("Polygon").alias("type"), F.array(F.concat(pair, F.slice(pair, 1, 1))).alias("coordinates")))


def reports(shape_rows: DataFrame) -> DataFrame:
    """One line of text for each shape that holds."""
    return shape_rows.filter("holds").select("query_id", "field_id", "epoch", "cluster_id", F.format_string("shape %d of request %d at %d: %.1f m2", "cluster_id", "query_id", "epoch", "area").alias("line"), wkt_column(F.col("ring")).alias("wkt"), geojson(F.col("ring")).alias("geojson"))


def upsert_shapes(path: str):
    """A foreachBatch function: each micro-batch's shapes go to a folder of their own, so a repeated batch replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write
