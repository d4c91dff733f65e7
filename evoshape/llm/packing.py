"""Packing by multiway differencing.

Every document's ids, with the separator behind them, are cut into full windows and a tail; the tail is cut into
pieces of at most ``PIECE`` ids.  Full pieces are sequences by themselves and go nowhere.  The others are dealt by
row into blocks, whatever they hold, and in each block a Karmarkar-Karp differencing over W windows merges the two partial partitions of
largest imbalance, heaviest windows of one against lightest of the other, until one partition is left.  W starts
at the least number that could hold the block and rises whenever a window exceeds the capacity.
"""

from __future__ import annotations

import heapq
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.llm.bpe import ordinary_ids, text_blocks
from evoshape.llm.shared import settle
from evoshape.llm.textops import released

CAPACITY = 1024
PIECE = 256
#: Mean number of pieces that are packed together.
BLOCK = 1024

PIECE_FIELDS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def differencing(sizes: np.ndarray, windows: int) -> np.ndarray:
    """Window of each item, by Karmarkar-Karp differencing over the given number of windows. A partial partition holds only the windows that it uses."""
    n = len(sizes)
    if n == 0 or windows <= 1:
        return np.zeros(n, np.int64)
    left, right = np.full(2 * n * 1, -1, np.int64), np.full(2 * n * 1, -1, np.int64)
    joined = n
    heap = [(-int(size), k, np.array([size], np.int64), np.array([k], np.int64)) for k, size in enumerate(sizes)]
    heapq.heapify(heap)
    tick = n
    while len(heap) > 1:
        _, _, a, ta = heapq.heappop(heap)
        _, _, b, tb = heapq.heappop(heap)
        # windows stand by falling sum; the heaviest of one meet the lightest of the other, unused ones first of all
        over = len(a) + len(b) - windows
        if over <= 0:
            sums, tree = np.concatenate([a, b]), np.concatenate([ta, tb])
        else:
            ids = np.arange(joined, joined + over)
            if joined + over > len(left):
                left = np.concatenate([left, np.full(max(len(left), over), -1, np.int64)])
                right = np.concatenate([right, np.full(max(len(right), over), -1, np.int64)])
            alone, met = len(a) - over, len(b) - over  # a's last windows meet b's last, in opposite orders
            left[ids], right[ids] = ta[alone:], tb[met:][::-1]
            joined += over
            sums = np.concatenate([a[:alone], b[:met], a[alone:] + b[met:][::-1]])
            tree = np.concatenate([ta[:alone], tb[:met], ids])
        order = np.argsort(-sums, kind="stable")
        sums, tree = sums[order], tree[order]
        low = int(sums[-1]) if len(sums) == windows else 0
        heapq.heappush(heap, (low - int(sums[0]), tick, sums, tree))
        tick += 1
    tree = heap[0][3]
    out = np.zeros(n, np.int64)
    for w in range(len(tree)):
        todo = [int(tree[w])]
        while todo:
            x = todo.pop()
            if x < n:
                out[x] = w
            else:
                todo += (int(left[x]), int(right[x]))
    return out


def pack(sizes: np.ndarray, capacity: int = CAPACITY) -> np.ndarray:
    """Window of each item; no window exceeds the capacity. Items are 1..capacity long."""
    sizes = np.asarray(sizes, np.int64)
    if len(sizes) == 0:
        return np.zeros(0, np.int64)
    windows = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        out = differencing(sizes, windows)
        most = int(np.bincount(out, sizes, windows).max())
        if most <= capacity:
            return out
        windows += max(1, windows * (most - capacity) // (4 * capacity))


def cuts(n: int, capacity: int = CAPACITY, piece: int = PIECE) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n ids."""
    whole = n // capacity * capacity
    out = [(s, capacity) for s in range(0, whole, capacity)]
    return out + [(s, min(piece, n - s)) for s in range(whole, n, piece)]


def token_pieces(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", separator: int = 0, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens and, if asked for, the ids as little-endian bytes."""
    tail = np.array([separator], "<u4").tobytes()

    def run(batches):
        for b in batches:
            keys = b.column(0).to_pylist()
            for at, texts in text_blocks(b, "text"):
                rows: list[tuple] = []
                for key, ids in zip(keys[at : at + len(texts)], ordinary_ids(path, texts)):
                    ids += tail
                    n = len(ids) // 4
                    view = memoryview(ids)
                    for s, m in cuts(n):
                        part = view[4 * s : 4 * (s + m)]
                        rows.append((key, s, m, zlib.crc32(part), n, bytes(part)) if with_ids else (key, s, m, zlib.crc32(part), n))
                cols = list(zip(*rows))
                arrays = [pa.array(c, pa.int64()) for c in cols[:5]] + ([pa.array(cols[5], pa.binary())] if with_ids else [])
                yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "start", "length", "ids_crc32", "doc_tokens"] + ["ids"] * with_ids)

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), PIECE_FIELDS + ", ids binary" * with_ids)


def pack_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """One row per piece, with sequence_id and offset (gapless from 0 in its sequence).

    A null text is an empty one: its document is the separator alone. Rows that repeat a doc_id are packed as
    separate documents with equal ids. sequence_id is unique, not gapless: the number of the block, then a number
    in it; sequences of one full piece are numbered apart. An empty table gives no rows.
    """
    pieces = settle(token_pieces(docs, path, id_col, text_col, with_ids=with_ids))
    loose = pieces.filter(F.col("length") < CAPACITY)
    n_blocks = max(1, -(-loose.count() // BLOCK))
    names = [*pieces.columns, "sequence_id", "offset"]

    def run(table: pa.Table) -> pa.Table:
        block = table.column("block")[0].as_py()
        table = table.drop_columns(["block"]).sort_by([("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")])
        size = table.column("length").to_numpy()
        window, off = pack(size), np.zeros(len(size), np.int64)
        order = np.argsort(window, kind="stable")
        run_sum = np.cumsum(size[order]) - size[order]
        first = np.concatenate([[True], np.diff(window[order]) > 0])
        off[order] = run_sum - np.maximum.accumulate(np.where(first, run_sum, 0))
        return pa.Table.from_arrays([*table.columns, pa.array((block << 32) | window), pa.array(off)], names=names)

    schema = PIECE_FIELDS + ", ids binary" * with_ids + ", sequence_id long, offset long"
    row = F.monotonically_increasing_id()  # of written rows
    packed = loose.withColumn("block", F.pmod(F.xxhash64(row), F.lit(n_blocks))).groupBy("block").applyInArrow(run, schema)
    full = pieces.filter(F.col("length") == CAPACITY).select("*", (F.lit(1 << 62) + row).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionByName(full)


def sequences(docs: DataFrame, path: str, pad: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The packed sequences themselves: sequence_id, ids (array<int>), n_tokens. Shorter ones are padded to the capacity unless their length is a power of two.

    Null texts, repeated rows and empty tables are as in ``pack_documents``.
    """
    rows = pack_documents(docs, path, id_col, text_col, with_ids=True).select("sequence_id", "offset", "ids")

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("offset")
        ids = np.frombuffer(b"".join(table.column("ids").to_pylist()), "<u4").astype(np.int32)
        n = len(ids)
        if n & (n - 1):
            ids = np.concatenate([ids, np.full(CAPACITY - n, pad, np.int32)])
        return pa.table({"sequence_id": table.column("sequence_id").slice(0, 1), "ids": pa.array([ids], pa.list_(pa.int32())), "n_tokens": pa.array([n], pa.int64())})

    return rows.groupBy("sequence_id").applyInArrow(run, "sequence_id long, ids array<int>, n_tokens long")
