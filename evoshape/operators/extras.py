"""Extensions: topology, nested thresholds, Z-order, mobile sensors, event composition."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evoshape.functions import geometry as G
from evoshape.operators.cooccur import box_pairs


@F.pandas_udf(T.StringType())
def relate(a: pd.Series, b: pd.Series) -> pd.Series:
    """disjoint, touch, overlap, contain or inside."""
    pts = lambda r: [(p["x"], p["y"]) for p in r]
    return pd.Series([G.relate(pts(p), pts(q)) for p, q in zip(a, b)])


def topology(shape_rows: DataFrame) -> DataFrame:
    """Relations of all pairs of shapes of one field and epoch whose boxes meet."""
    row = F.struct("query_id", "cluster_id", "ring", "bbox")
    s = shape_rows.select("field_id", "epoch", row.alias("l"))
    p = box_pairs(s, s.withColumnRenamed("l", "r"), ["field_id", "epoch"]).filter(F.struct("l.query_id", "l.cluster_id") < F.struct("r.query_id", "r.cluster_id"))
    return p.select("field_id", "epoch", F.col("l.query_id").alias("l_query"), F.col("l.cluster_id").alias("l_cluster"), F.col("r.query_id").alias("r_query"), F.col("r.cluster_id").alias("r_cluster"), relate("l.ring", "r.ring").alias("relation"))


def subsume(membership: DataFrame, queries: DataFrame) -> DataFrame:
    """Parent links between thresholds: each cluster with the one of the next lower threshold that holds its sensors."""
    g = F.broadcast(queries.select("query_id", "gamma"))
    m = membership.filter("cluster_id is not null").join(g, "query_id").select("field_id", "epoch", "sensor_id", "query_id", "gamma", "cluster_id")
    low = m.select("field_id", "epoch", "sensor_id", F.col("query_id").alias("parent_query"), F.col("gamma").alias("parent_gamma"), F.col("cluster_id").alias("parent_cluster"))
    pairs = m.join(low, ["field_id", "epoch", "sensor_id"]).filter("parent_gamma < gamma")
    agg = pairs.groupBy("field_id", "epoch", "query_id", "cluster_id", "parent_query", "parent_gamma", "parent_cluster").agg(F.count(F.lit(1)).alias("shared"))
    w = Window.partitionBy("field_id", "epoch", "query_id", "cluster_id").orderBy(F.desc("parent_gamma"), "parent_query")
    return agg.withColumn("k", F.row_number().over(w)).filter("k = 1").drop("k", "parent_gamma")


def zkey(x: Column, y: Column, bits: int = 16, size: float = 1000.0) -> Column:
    """Z-order key: bits of both cell numbers interleaved."""
    cell = lambda c: F.least(F.greatest(F.floor(c * F.lit(float(1 << bits)) / F.lit(size)), F.lit(0)), F.lit((1 << bits) - 1)).cast("bigint")
    key = F.lit(0).cast("bigint")
    cx, cy = cell(x), cell(y)
    for b in range(bits):
        key = key.bitwiseOR(F.shiftleft(F.shiftright(cx, b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(cy, b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return key


def locate(readings: DataFrame, positions: DataFrame) -> DataFrame:
    """Mobile sensors: each reading with the sensor's last position at or before it (union and last, one shuffle)."""
    r = readings.select("field_id", "sensor_id", "ts", "value", F.lit(None).cast("double").alias("x"), F.lit(None).cast("double").alias("y"), F.lit(1).alias("kind"))
    p = positions.select("field_id", "sensor_id", "ts", F.lit(None).cast("double").alias("value"), "x", "y", F.lit(0).alias("kind"))
    w = Window.partitionBy("field_id", "sensor_id").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    at = F.last(F.when(F.col("kind") == 0, F.struct("x", "y")), ignorenulls=True).over(w)
    return r.unionByName(p).withColumn("p", at).filter("kind = 1").select("field_id", "sensor_id", "ts", "value", F.col("p.x").alias("x"), F.col("p.y").alias("y"))


def compose(a: DataFrame, b: DataFrame, op: str, within: int) -> DataFrame:
    """Composite events of two tables (field_id, epoch): ``and`` (within some epochs), ``or``, ``then`` (b after a)."""
    ea, eb = a.select("field_id", F.col("epoch").alias("a_epoch")).distinct(), b.select("field_id", F.col("epoch").alias("b_epoch")).distinct()
    if op == "or":
        return ea.select("field_id", F.col("a_epoch").alias("epoch")).union(eb.select("field_id", F.col("b_epoch").alias("epoch"))).distinct()
    block = lambda c: F.floor(F.col(c) / (within + 1))
    ea = ea.withColumn("t", block("a_epoch"))
    eb = eb.withColumn("t", F.explode(F.array(block("b_epoch") - 1, block("b_epoch"), block("b_epoch") + 1)))
    near = F.col("b_epoch").between(F.col("a_epoch") + (1 if op == "then" else -within), F.col("a_epoch") + within)
    return ea.join(eb, ["field_id", "t"]).filter(near).select("field_id", "a_epoch", "b_epoch")


def contours(epoch_readings: DataFrame, sensors: DataFrame, queries: DataFrame, eps: float) -> DataFrame:
    """A stack of outlines, one for each threshold, from one clustering sweep."""
    from evoshape.operators import clustering, detect

    return detect.qualify(detect.shapes(clustering.sweep_clusters(epoch_readings, sensors, queries, eps), queries, eps), queries)


def exact_quantile(rows: DataFrame, column: str, p: float, bins: int = 16_384) -> float | None:
    """The aggregate ``percentile`` of all rows, without a task that holds all values: counts by bin, then by bin of the bin that holds the wanted rank. NaN counts as greatest, nulls do not count."""
    v = F.col(column)
    odd = F.isnan(v) | (F.abs(v) == F.lit(math.inf))
    s = rows.agg(F.count(v).alias("n"), F.count_if(v == F.lit(-math.inf)).alias("below"), F.count_if(~odd).alias("finite"), F.count_if(F.isnan(v)).alias("nan"), F.min(F.when(~odd, v)).alias("lo"), F.max(F.when(~odd, v)).alias("hi")).first()
    if not s["n"]:
        return None
    counted: dict[tuple[float, float], list] = {}

    def counts(lo: float, hi: float) -> list:
        if (lo, hi) not in counted:
            half = 0.5 if math.isinf(hi - lo) else 1.0
            at = F.least(F.floor((v * half - lo * half) / (hi * half - lo * half) * bins), F.lit(bins - 1))
            by = rows.filter((v >= lo) & (v <= hi)).groupBy(at.alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.min(v).alias("lo"), F.max(v).alias("hi"))
            counted[lo, hi] = sorted(tuple(r) for r in by.collect())  # a row for each bin at most
        return counted[lo, hi]

    def ranked(k: int) -> float:
        if k < s["below"]:
            return -math.inf
        if k >= s["below"] + s["finite"]:
            return math.nan if k >= s["n"] - s["nan"] else math.inf
        k, n, lo, hi = k - s["below"], s["finite"], s["lo"], s["hi"]
        while lo != hi and 0 < k < n - 1:
            for _, n, lo_, hi_ in counts(lo, hi):
                if k < n:
                    break
                k -= n
            lo, hi = lo_, hi_
        return lo if k == 0 else hi

    at = (s["n"] - 1) * p
    low, high = ranked(math.floor(at)), ranked(math.ceil(at))
    return low if low == high or at == math.floor(at) else (math.ceil(at) - at) * low + (at - math.floor(at)) * high
