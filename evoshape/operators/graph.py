"""Connected components of an edge table: labels fall to the least id by alternating stars, rounds grow with the logarithm of the longest path."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.storage import discard, settle


def _summary(rows: DataFrame) -> tuple:
    """Number of rows and XOR of their hashes: equal for equal sets of rows, and no shuffle of them."""
    return tuple(rows.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64(*rows.columns))).first())


def components(edges: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(keys, node, component) for each node of the edges (keys, a, b); graphs of different keys are apart."""
    keys = keys or []
    e = settle(edges.filter("a <> b").select(*keys, F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    now = _summary(e)
    while True:
        both = e.unionByName(e.select(*keys, F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy(*keys, "a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(low, [*keys, "a"]).filter("b > a").select(*keys, F.col("m").alias("a"), "b").filter("a <> b").distinct()
        least = large.groupBy(*keys, "b").agg(F.min("a").alias("m"))
        ends = large.join(least, [*keys, "b"]).select(*keys, F.col("m").alias("lo"), F.explode(F.array("a", "b")).alias("hi"))
        small = settle(ends.filter("lo <> hi").select(*keys, F.col("lo").alias("a"), F.col("hi").alias("b")).distinct())
        e, old, before, now = small, e, now, _summary(small)
        discard(old)
        if now == before:
            break
    member = e.groupBy(*keys, "b").agg(F.min("a").alias("component")).select(*keys, F.col("b").alias("node"), "component")
    return member.unionByName(e.select(*keys, F.col("a").alias("node"), F.col("a").alias("component")).distinct())
