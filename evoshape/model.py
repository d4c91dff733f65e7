"""Relations and requests. Every relation has a declared schema; key order is query_id, field_id, epoch, cluster_id."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

KEY = ["query_id", "field_id", "epoch"]

SENSORS = "field_id bigint, sensor_id bigint, x double, y double"
READINGS = "field_id bigint, sensor_id bigint, ts timestamp, value double"
EPOCH_READINGS = "field_id bigint, epoch bigint, sensor_id bigint, value double"
SHAPE_QUERIES = "query_id int, gamma double, area_min double, r_max double, boundary string, theta_min double"
CO_QUERIES = "co_id int, left_query int, right_query int, d double, delta bigint"
HITS = "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, value double"
FLIPS = "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, op tinyint"
MEMBERSHIP = "query_id int, field_id bigint, epoch bigint, sensor_id bigint, x double, y double, value double, cluster_id bigint"
REPAIR_LOG = "query_id int, field_id bigint, epoch bigint, seq int, sensor_id bigint, op tinyint, outcome string, clusters_before int, clusters_after int, distance_tests bigint"
RING = "array<struct<x:double,y:double>>"
SHAPES = f"query_id int, field_id bigint, epoch bigint, cluster_id bigint, n_points bigint, ring {RING}, area double, perimeter double, diameter double, bbox struct<x0:double,y0:double,x1:double,y1:double>, min_value double, approx boolean"
MESSAGES = "scheme string, phase string, field_id bigint, query_id int, epoch bigint, src bigint, dst bigint, n_msgs bigint, hops bigint"

#: Requests used by the workloads: threshold, least area, greatest diameter, boundary, least coverage.
DEFAULT_SHAPE_QUERIES = [
    (1, 80.0, 300.0, None, "chi", None),
    (2, 85.0, 300.0, None, "chi", None),
    (3, 90.0, 300.0, None, "chi", None),
    (4, 93.0, 300.0, None, "chi", None),
    (5, 70.0, 300.0, None, "chi", None),
    (6, 80.0, 300.0, 250.0, "chi", None),
    (7, 80.0, 300.0, None, "circle", 0.5),
]
DEFAULT_CO_QUERIES = [(1, 1, 1, 100.0, 0), (2, 5, 5, 100.0, 0), (3, 5, 5, 200.0, 0), (4, 5, 5, 100.0, 2), (5, 5, 1, 150.0, 0)]


def shape_queries(spark: SparkSession, ids: list[int] | None = None, rows: list[tuple] | None = None) -> DataFrame:
    """Requests as a literal table; ids picks from the default ones."""
    rows = DEFAULT_SHAPE_QUERIES if rows is None else rows
    return spark.createDataFrame([r for r in rows if ids is None or r[0] in ids], SHAPE_QUERIES)


def co_queries(spark: SparkSession, ids: list[int] | None = None, rows: list[tuple] | None = None) -> DataFrame:
    rows = DEFAULT_CO_QUERIES if rows is None else rows
    return spark.createDataFrame([r for r in rows if ids is None or r[0] in ids], CO_QUERIES)
