"""Sharding by longest processing time: the largest group first, always to the least loaded shard.

Law: ``bytes``.  Groups of equal texts stay together.  Groups of one size are interchangeable, so the schedule is
exact on the histogram of sizes: for each size, from the largest down, its groups go one by one to the least loaded
shard (ties by number).  The heap deals them singly while they are few; for many of one size it first fills up whole
rounds, which gives the same counts.  Groups of a size then take their shards by rank.

The driver sees the histogram: sizes that differ, of which a corpus of B bytes has fewer than the square root of 2 B,
and in practice no more than its longest text has bytes.
"""

from __future__ import annotations

import heapq

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from evoshape.llm.shared import settle

#: Ranges of rows that are numbered apart within a shard, and of groups within a size.
RANGES = 512


def deal(loads: list[int], size: int, count: int) -> list[int]:
    """How many of ``count`` items of one size each shard gets, each going to the least loaded (ties by number); adds to the loads."""
    n = len(loads)
    got = [0] * n
    if count > 4 * n:
        # shards below a level are filled until one item more would reach it; every such item comes before all others
        low, high = min(loads), max(loads) + size * (count // n + 1)
        items = lambda level: sum(max(0, -(-(level - x) // size)) for x in loads)
        while low < high:
            mid = (low + high + 1) // 2
            low, high = (mid, high) if items(mid) <= count else (low, mid - 1)
        for s in range(n):
            got[s] = max(0, -(-(low - loads[s]) // size))
            loads[s] += got[s] * size
        count -= sum(got)
    heap = [(x, s) for s, x in enumerate(loads)]
    heapq.heapify(heap)
    for _ in range(count):
        x, s = heap[0]
        got[s] += 1
        heapq.heapreplace(heap, (x + size, s))
    for x, s in heap:
        loads[s] = x
    return got


def longest_first(items: list[tuple[int, int]], n_shards: int) -> dict[int, int]:
    """Shard of each (size, key) of a short list: sizes descending, ties by key; the least loaded shard, ties by number, from a heap."""
    heap = [(0, s) for s in range(n_shards)]
    out = {}
    for size, key in sorted(items, key=lambda x: (-x[0], x[1])):
        load, s = heap[0]
        out[key] = s
        heapq.heapreplace(heap, (load + size, s))
    return out


def schedule(histogram: list[tuple[int, int]], n_shards: int) -> dict[int, list[tuple[int, int]]]:
    """The same for (size, count): per size, (shard, items) of the shards that get some, by number."""
    loads = [0] * n_shards
    return {size: [(s, c) for s, c in enumerate(deal(loads, size, count)) if c] for size, count in sorted(histogram, reverse=True)}


def _ranked(rows: DataFrame, group: str, order: list[str]) -> DataFrame:
    """rows with ``rank``, gapless from 0 within each value of ``group``: hash ranges of rows are counted, then numbered apart."""
    parted = rows.withColumn("part", F.pmod(F.xxhash64(*order), F.lit(RANGES)).cast("int"))
    counts = parted.groupBy(group, "part").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select(group, "part", (F.sum("n").over(Window.partitionBy(group).orderBy("part")) - F.col("n")).alias("before"))
    within = Window.partitionBy(group, "part").orderBy(*order)
    return parted.join(before, [group, "part"]).withColumn("rank", F.col("before") + F.row_number().over(within) - 1).drop("part", "before")


def _placed(spark: SparkSession, groups: DataFrame, n_shards: int) -> DataFrame:
    """(digest, shard) of each group (digest, bytes)."""
    sizes = groups.groupBy("bytes").agg(F.count(F.lit(1)).alias("n")).toArrow()
    dealt = schedule(list(zip(sizes.column("bytes").to_pylist(), sizes.column("n").to_pylist())), n_shards)
    rows = [(size, s, c) for size, shares in dealt.items() for s, c in shares]
    ends, at = [], {}
    for size, _, c in rows:
        at[size] = at.get(size, 0) + c
        ends.append(at[size])
    cols = list(zip(*rows)) or [()] * 3
    table = spark.createDataFrame(pa.table({"bytes": pa.array(cols[0], pa.int64()), "shard": pa.array(cols[1], pa.int32()), "low": pa.array([e - c for e, c in zip(ends, cols[2])], pa.int64()), "high": pa.array(ends, pa.int64())}))
    ranked = _ranked(groups, "bytes", ["digest"]).withColumnRenamed("rank", "nth")
    # at most n_shards rows of a size; written, so that its size is known to the planner
    return ranked.join(settle(table), "bytes").filter("nth >= low AND nth < high").select("digest", "shard")


def shard_rows(docs: DataFrame, n_shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, size, text_crc32, law, shard, slot, grown_shard.

    size: UTF-8 bytes plus 8; a null text has none and counts as equal to an empty text. Rows with the same id and
    text are separate rows of one group and get different slots. A group larger than a shard's share is a shard of its
    own size. An empty table gives no rows.
    """
    raw = F.coalesce(docs[text_col].cast("string"), F.lit(""))
    rows = settle(
        docs.select(docs[id_col].cast("long").alias("doc_id"), raw.alias("text")).select(
            "doc_id",
            (F.octet_length("text") + 8).cast("long").alias("size"),
            F.crc32(F.col("text").cast("binary")).alias("text_crc32"),
            F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("digest"),
        )
    )
    groups = settle(rows.groupBy("digest").agg(F.sum("size").alias("bytes")))
    placed = settle(_placed(docs.sparkSession, groups, n_shards))
    dealt = rows.join(placed, "digest")
    return _ranked(dealt, "shard", ["doc_id", "text_crc32", "digest"]).select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("rank").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, n_shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Writes each row of ``docs`` with its ``slot`` into one folder per shard; slot order within files.

    Columns that are named shard or slot themselves are written as docs_shard and docs_slot. Rows that repeat id and text are told apart by their JSON form, and equal rows by their number: each has a slot of
    its own. Null texts are empty ones; an empty table writes no shard.
    """
    key = ["doc_id", "text_crc32", "size"]
    nth = lambda order: F.row_number().over(Window.partitionBy(*key).orderBy(order)).alias("nth")
    plan = shard_rows(docs, n_shards, id_col, text_col).select(*key, "shard", "slot", nth("slot"))
    text = F.coalesce(docs[text_col].cast("string"), F.lit(""))
    whole = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs[id_col].cast("long").alias("doc_id"), F.crc32(text.cast("binary")).alias("text_crc32"), (F.octet_length(text) + 8).cast("long").alias("size"))
    whole = whole.select("row", *key, nth(F.to_json("row")))
    p, w = plan.alias("p"), whole.alias("w")
    same = F.col("w.doc_id").eqNullSafe(F.col("p.doc_id")) & (F.col("w.text_crc32") == F.col("p.text_crc32")) & (F.col("w.size") == F.col("p.size")) & (F.col("w.nth") == F.col("p.nth"))
    named = [F.col("row")[c].alias(f"docs_{c}" if c in ("shard", "slot") else c) for c in docs.columns]
    out = w.join(p, same).select("row", "shard", "slot").select(*named, "shard", "slot")
    out.repartition("shard", F.pmod(F.col("slot"), F.lit(16))).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
