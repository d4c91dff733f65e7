"""Exact deduplication by composable polynomial fingerprints.

1. A text's bytes, A-Z lowered, are cut into chunks.  Each chunk has a polynomial hash; two neighbours combine
   as  h(ab) = h(a) + h(b) * base**len(a)  modulo a prime, so chunks are hashed apart, in any order and in slices of
   bounded size, however long the document is.
2. Rows that agree in fingerprint (two bases) and length are a group.
3. The texts of each group of two rows or more are compared.  A block of documents compares its own rows and sends one
   text of each kind, so a group of copies that a third of all rows belong to sends one text a block; these stream by,
   chunk after chunk, and a group is split where a chunk differs.  Only chunks that are alike keep texts together:
   a collision of fingerprints joins no two texts.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.llm.shared import settle
from evoshape.llm.textops import LOWER, blocks, released, utf8

PRIME = (1 << 31) - 1
BASES = (1_000_003, 1_315_423_911)
CHUNK = 4096
#: Chunks that are hashed at once.
SLICE = 256
#: Bytes that one step of the comparison reads of a text.
COMPARE = 1 << 16
#: Bits of the fixed table of fingerprints whose texts are compared; others that share a bit are sent in vain.
TABLE_BITS = 1 << 25


def _chunk_powers() -> np.ndarray:
    out = np.ones((len(BASES), CHUNK), np.uint64)
    for r, base in enumerate(BASES):
        for i in range(1, CHUNK):
            out[r, i] = int(out[r, i - 1]) * base % PRIME
    return out


_POWERS = _chunk_powers()


def combine(left: tuple[int, int], right: tuple[int, int], base: int) -> tuple[int, int]:
    """(hash, length) of two runs of bytes, one behind the other."""
    return (left[0] + right[0] * pow(base, left[1], PRIME)) % PRIME, left[1] + right[1]


def fingerprints(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A 62-bit fingerprint of each text: chunk hashes, vectorised over a slice of chunks, combined by shifts of length."""
    n = len(offsets) - 1
    lengths = np.diff(offsets)
    per = np.maximum(1, -(-lengths // CHUNK))
    owner = np.repeat(np.arange(n), per)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(per) - per, per)
    start = offsets[owner] + nth * CHUNK
    size = np.minimum(offsets[owner + 1] - start, CHUNK)
    hashes = np.zeros((len(BASES), len(owner)), np.uint64)
    full = np.flatnonzero(size > 0)
    for at in range(0, len(full), SLICE):
        part = full[at : at + SLICE]
        first, length = start[part], size[part]
        low, high = int(first[0]), int(first[-1] + length[-1])  # empty texts apart, chunks lie side by side
        within = np.arange(low, high) - np.repeat(first, length)
        values = raw[low:high].astype(np.uint64) + np.uint64(1)
        for r in range(len(BASES)):
            hashes[r, part] = np.add.reduceat(values * _POWERS[r][within], first - low) % np.uint64(PRIME)
    out = np.zeros((len(BASES), n), np.uint64)
    for r, base in enumerate(BASES):
        step, shift = pow(base, CHUNK, PRIME), [1]
        for _ in range(int(nth.max(initial=0))):
            shift.append(shift[-1] * step % PRIME)
        if n:
            shifted = hashes[r] * np.array(shift, np.uint64)[nth] % np.uint64(PRIME)
            out[r] = np.add.reduceat(shifted, np.cumsum(per) - per) % np.uint64(PRIME)
    return ((out[0] << np.uint64(31)) | out[1]).astype(np.int64)


def _lowered(col: pa.Array):
    """(first row, bytes, offsets) of some MB of lowered text at a time; nulls are empty."""
    raw, off = utf8(col)
    for i, j in blocks(off):
        yield i, LOWER[raw[off[i] : off[j]]], off[i : j + 1] - off[i]


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fingerprint: Callable = fingerprints) -> DataFrame:
    """Per row: doc_id, fingerprint, n_bytes and text_sha256 of the lowered text."""

    def run(batches):
        for b in batches:
            for i, part, o in _lowered(b.column(1)):
                view = memoryview(part)
                sha = [hashlib.sha256(view[o[k] : o[k + 1]]).hexdigest() for k in range(len(o) - 1)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, len(sha)), pa.array(fingerprint(part, o)), pa.array(np.diff(o)), pa.array(sha, pa.string())], ["doc_id", "fingerprint", "n_bytes", "text_sha256"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), "doc_id long, fingerprint long, n_bytes long, text_sha256 string")


def _suspect_table(groups: DataFrame) -> np.ndarray:
    """Bits of the groups' fingerprints: a table of fixed size, however many groups."""
    bit = groups.select(F.col("fingerprint").bitwiseAND(F.lit(TABLE_BITS - 1)).alias("bit"))
    rows = bit.groupBy((F.col("bit") / 32).cast("long").alias("at")).agg(F.expr("bit_or(shiftleft(1L, cast(bit % 32 AS int)))").alias("bits")).toArrow()
    out = np.zeros(TABLE_BITS // 32, np.uint32)
    out[rows.column("at").to_numpy()] = rows.column("bits").to_numpy().astype(np.uint32)
    return out


def _texts_to_compare(docs: DataFrame, table: np.ndarray, id_col: str, text_col: str, fingerprint: Callable) -> DataFrame:
    """One text of each kind of each block, cut into chunks: fingerprint, n_bytes, nth, text, text_sha256, chunk."""
    names = ["fingerprint", "n_bytes", "nth", "text", "text_sha256", "chunk"]

    def run(batches):
        task, sent = TaskContext.get().partitionId(), 0
        for b in batches:
            for _, part, o in _lowered(b.column(0)):
                prints, view, kinds = fingerprint(part, o), memoryview(part), {}
                bit = prints & (TABLE_BITS - 1)
                out: list[tuple] = []
                for k in np.flatnonzero((table[bit >> 5] >> (bit & 31).astype(np.uint32)) & np.uint32(1)).tolist():
                    t = view[o[k] : o[k + 1]]
                    known = kinds.setdefault((int(prints[k]), len(t)), [])
                    if any(t == x for x in known):  # the block's own comparison, byte by byte
                        continue
                    known.append(t)
                    sha, sent = hashlib.sha256(t).hexdigest(), sent + 1
                    out += [(int(prints[k]), len(t), nth, task << 40 | sent, sha, bytes(t[c : c + COMPARE])) for nth, c in enumerate(range(0, max(1, len(t)), COMPARE))]
                kinds_of = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*out)) or [()] * 6, kinds_of)], names)

    return docs.select(docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), "fingerprint long, n_bytes long, nth int, text long, text_sha256 string, chunk binary")


def _told_apart(texts: DataFrame) -> DataFrame:
    """(fingerprint, n_bytes, text_sha256, kind) for the groups that hold different texts; kinds count from 0."""

    def run(batches):
        group, nth = None, -1
        kind: dict[int, int] = {}  # of each text, so far
        sha: dict[int, str] = {}
        next_kind: dict[tuple[int, bytes], int] = {}  # by the kind so far and the chunk that is read

        def ended():
            if len(set(kind.values())) > 1:
                rows = sorted({(sha[t], k) for t, k in kind.items()})
                return [pa.RecordBatch.from_arrays([pa.array([group[0]] * len(rows), pa.int64()), pa.array([group[1]] * len(rows), pa.int64()), pa.array([r[0] for r in rows]), pa.array([r[1] for r in rows], pa.int32())], ["fingerprint", "n_bytes", "text_sha256", "kind"])]
            return []

        for b in batches:
            prints, lengths, places, texts_, shas = (b.column(c).to_pylist() for c in range(5))
            for r, chunk in enumerate(b.column(5)):
                if (prints[r], lengths[r]) != group:
                    yield from ended()
                    group, nth, kind, sha = (prints[r], lengths[r]), -1, {}, {}
                if places[r] != nth:
                    nth, next_kind = places[r], {}
                t = texts_[r]
                sha[t] = shas[r]
                kind[t] = next_kind.setdefault((kind.get(t, 0), chunk.as_py()), len(next_kind))
        yield from ended()

    key = ["fingerprint", "n_bytes"]
    return texts.repartition(*key).sortWithinPartitions(*key, "nth", "text").mapInArrow(lambda b: released(run(b)), "fingerprint long, n_bytes long, text_sha256 string, kind int")


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fingerprint: Callable = fingerprints) -> DataFrame:
    """One row per input row: doc_id, keep_id (largest id of its group), group_size, kept, text_sha256.

    Null text counts as empty; empty texts are equal to each other. A null id is smaller than any other; a group
    of null ids alone has keep_id null. Rows that repeat id and text count in group_size and are all marked kept
    (``deduplicate`` leaves one of them). An empty table gives no rows.
    """
    rows = settle(digests(docs, id_col, text_col, fingerprint))
    key = ["fingerprint", "n_bytes"]
    grouped = lambda rows, key: settle(rows.groupBy(*key).agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")).filter("group_size > 1"))
    # written, so that the join's both sides are plain exchanges and a hot group's rows can be split
    groups = grouped(rows, key)
    apart = settle(_told_apart(_texts_to_compare(docs, _suspect_table(groups), id_col, text_col, fingerprint)))
    if not apart.isEmpty():
        rows = rows.join(apart, [*key, "text_sha256"], "left").withColumn("kind", F.coalesce("kind", F.lit(0)))
        key = [*key, "kind"]
        groups = grouped(rows, key)
    return rows.join(groups, key, "left").select(
        "doc_id",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        (F.col("group_size").isNull() | F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"),
        "text_sha256",
    )


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, all columns unchanged: of each group of equal texts one row with the largest id.

    Rows that share both id and text are one document: of them, the row whose JSON form is least stays. Rows that share
    an id but not the text are told apart by the text's SHA-256. Null texts are empty ones; an empty table gives no
    rows. No name of a column can clash: rows travel as a whole.
    """
    kept = settle(duplicate_groups(docs, id_col, text_col).filter("kept").groupBy(F.col("doc_id").alias("id"), F.col("text_sha256").alias("sha")).agg(F.count(F.lit(1)).alias("copies")))
    lowered = F.translate(F.coalesce(docs[text_col].cast("string"), F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    whole = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs[id_col].cast("long").alias("id"), F.sha2(lowered.cast("binary"), 256).alias("sha"))
    same = whole["id"].eqNullSafe(kept["id"]) & (whole["sha"] == kept["sha"])
    stay = whole.join(kept, same, "left_semi")
    if not kept.filter("copies > 1").isEmpty():
        stay = stay.groupBy("id", "sha").agg(F.min_by("row", F.to_json("row")).alias("row"))
    return stay.select("row.*")
