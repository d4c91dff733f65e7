"""SQL: functions, table functions and views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evoshape.functions import geometry as G
from evoshape.functions import outline as O
from evoshape.operators.cooccur import ring_distance
from evoshape.operators.detect import ring_contains

RING_TYPE = T.ArrayType(T.StructType([T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())]))
_pts = lambda r: [(p["x"], p["y"]) for p in r]
_ring = lambda r: [{"x": x, "y": y} for x, y in r]


@F.pandas_udf(T.DoubleType())
def ring_area(r: pd.Series) -> pd.Series:
    return pd.Series([G.area(_pts(p)) for p in r], dtype=float)


@F.pandas_udf(T.DoubleType())
def ring_perimeter(r: pd.Series) -> pd.Series:
    return pd.Series([G.perimeter(_pts(p)) for p in r], dtype=float)


@F.pandas_udf(T.BooleanType())
def ring_is_simple(r: pd.Series) -> pd.Series:
    return pd.Series([G.is_simple(_pts(p)) for p in r], dtype=bool)


@F.pandas_udf(RING_TYPE)
def hull_ring(r: pd.Series) -> pd.Series:
    return pd.Series([_ring(G.hull(_pts(p))) for p in r])


@F.pandas_udf(RING_TYPE)
def chi_ring(r: pd.Series, max_edge: pd.Series) -> pd.Series:
    return pd.Series([_ring(O.chi(_pts(p), float(m))) for p, m in zip(r, max_edge)])


@F.pandas_udf(T.DoubleType())
def chi_area_agg(x: pd.Series, y: pd.Series, max_edge: pd.Series) -> float:
    """Area of the chi-shape of a group of points."""
    return G.area(O.chi(list(zip(x, y)), float(max_edge.iloc[0])))


@F.pandas_udf(T.DoubleType())
def hull_area_agg(x: pd.Series, y: pd.Series) -> float:
    return G.area(G.hull(list(zip(x, y))))


@F.udtf(returnType=T.StructType([T.StructField("k", T.IntegerType()), *(T.StructField(c, T.DoubleType()) for c in ("x0", "y0", "x1", "y1"))]))
class RingEdges:
    """The edges of a ring."""

    def eval(self, ring):
        p = _pts(ring)
        for k in range(len(p) if len(p) > 2 else len(p) - 1):
            yield (k, *p[k], *p[(k + 1) % len(p)])


@F.udtf(returnType=T.StructType([T.StructField(c, T.IntegerType()) for c in ("level", "zx", "zy")]))
class ZoneAncestors:
    """A zone's ancestors up to the given level."""

    def eval(self, zx: int, zy: int, levels: int):
        for level in range(levels + 1):
            yield level, zx >> level, zy >> level


def register(spark: SparkSession) -> None:
    for name, f in (("ring_area", ring_area), ("ring_perimeter", ring_perimeter), ("ring_is_simple", ring_is_simple), ("hull_ring", hull_ring), ("chi_ring", chi_ring), ("chi_area_agg", chi_area_agg), ("hull_area_agg", hull_area_agg), ("ring_distance", ring_distance), ("ring_contains", ring_contains)):
        spark.udf.register(name, f)
    spark.udtf.register("ring_edges", RingEdges)
    spark.udtf.register("zone_ancestors", ZoneAncestors)


def views(**frames: DataFrame) -> None:
    """Each DataFrame as a view of its name: sensors, readings, hits, flips, membership, shapes, co_occurrences, messages."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)
