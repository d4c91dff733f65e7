"""Baselines: all at the sink, rebuilt every epoch, every pair tested."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.operators import clustering, cooccur
from evoshape.operators.detect import qualify, shapes
from evoshape.plans import cost


def central(hits: DataFrame, queries: DataFrame, place: DataFrame, eps: float) -> tuple[DataFrame, DataFrame]:
    """(messages, shapes): every hot reading goes to the sink, which sees one global group."""
    return cost.central(hits, place), qualify(shapes(clustering.cluster(hits, eps), queries, eps), queries)


def periodic(hits: DataFrame, queries: DataFrame, place: DataFrame, eps: float) -> tuple[DataFrame, DataFrame]:
    """(messages, shapes): the whole contour is rebuilt from fresh data every epoch along the tree."""
    return cost.periodic(hits, place), qualify(shapes(recluster(hits, eps), queries, eps), queries)


def recluster(hits: DataFrame, eps: float) -> DataFrame:
    """Full clustering of every epoch; what cluster repair replaces."""
    return clustering.cluster(hits, eps, mode="kernel")


def cooccur_central(shape_rows: DataFrame, co_queries: DataFrame, place: DataFrame, n: int, vertices_per_msg: int = 8) -> tuple[DataFrame, DataFrame]:
    """(messages, co_occurrences): all outlines go to the sink."""
    return cost.cooccur_central(shape_rows, place, n, vertices_per_msg), cooccur.detect(shape_rows, co_queries)


def all_pairs(shape_rows: DataFrame, co_queries: DataFrame) -> DataFrame:
    """Exhaustive pair test within each field and epoch, no filter: the yardstick for every pruning (delta = 0)."""
    cols = F.struct("query_id", "epoch", "cluster_id", "ring", "bbox")
    s = shape_rows.filter("holds").select("field_id", "epoch", cols.alias("l"))
    q = F.broadcast(co_queries.filter("delta = 0"))
    p = s.join(s.withColumnRenamed("l", "r"), ["field_id", "epoch"]).join(q, (F.col("l.query_id") == F.col("left_query")) & (F.col("r.query_id") == F.col("right_query")))
    p = p.filter(((F.col("left_query") != F.col("right_query")) | (F.col("l.cluster_id") < F.col("r.cluster_id"))) & (F.struct("l.query_id", "l.cluster_id") != F.struct("r.query_id", "r.cluster_id")))
    return cooccur.measured(p.select("co_id", "d", "delta", "field_id", "l", "r"))


def sample_all(epoch_readings: DataFrame, place: DataFrame) -> DataFrame:
    """Every sensor sends every epoch."""
    return cost.sample_all(epoch_readings, place)
