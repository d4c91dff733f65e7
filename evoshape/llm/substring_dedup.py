"""Removal of passages that a corpus repeats.

A window is ``k`` consecutive words of one document; each word covered by a window that also starts earlier in the
corpus is removed.

1. Anchors.  In every window the smallest hash of its ``k // 2 - 2``-word grams is the window's anchor, so equal
   windows have equal anchors.  Anchors travel as packed blocks; those that occur twice set a bit in a table of
   fixed size.  The table only thins out: any bit set in vain costs work, not results.
2. Stretches.  Consecutive windows with one set anchor are a stretch, and its words travel.  Before, each block of
   documents keeps only its own first occurrence of a window, so a passage that a third of all rows hold sends one
   record for each block.
3. Reference shards.  The corpus is its own reference, which no broadcast holds; so stretches are dealt to shards by
   anchor, and the shard's suffix automaton grows while they stream through it in the order of the corpus.  A word's
   matching statistic comes with the step that adds it: the longest suffix that the automaton held before.  Each state
   knows where its factors occur first, so every window of a match that does not start at its first place goes.  A
   shard ends, at a border of anchors, when its automaton has some number of states.

The general operator with broadcast automata of a bounded reference is ``suffix_automaton.remove_reference_spans``.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evoshape.llm.shared import settle
from evoshape.llm.suffix_automaton import FirstOccurrences
from evoshape.llm.textops import Words, blocks, released, utf8, window_hashes

_U = np.uint64
#: Bits of the anchor table.
TABLE_LOG = 26
#: States of an automaton at which its shard ends.
SHARD_STATES = 100_000


def _buckets(spark: SparkSession) -> int:
    """A power of two, 64 at least, following the session's shuffle partitions."""
    n = 64
    while n < int(spark.conf.get("spark.sql.shuffle.partitions")):
        n *= 2
    return n


class Windows:
    """Windows of a block of texts: first word, text, anchor hash, hash."""

    def __init__(self, raw: np.ndarray, off: np.ndarray, k: int):
        w = self.words = Words(raw, off)
        gram = max(1, k // 2 - 2)
        row = w.rows()
        n = len(row) - k + 1
        if n <= 0:
            self.at = np.zeros(0, np.int64)
            self.row, self.anchor, self.anchor_at = self.at, np.zeros(0, _U), self.at
            self.k, self.hash_of = k, np.zeros(0, _U)
            return
        self.at = np.flatnonzero(row[:n] == row[k - 1 :])
        self.row = row[self.at]
        grams = window_hashes(w.hash, gram)
        wide = np.lib.stride_tricks.sliding_window_view(grams, k - gram + 1)
        low = wide.argmin(1)[self.at]
        self.anchor_at = self.at + low
        self.anchor = grams[self.anchor_at]
        self.k = k
        self.hash_of = window_hashes(w.hash, k)

    def hash(self, chosen: np.ndarray) -> np.ndarray:
        return self.hash_of[self.at[chosen]]


def _anchor_pass(docs: DataFrame, k: int, buckets: int) -> DataFrame:
    shift = _U(64 - (buckets.bit_length() - 1))

    def run(batches):
        for b in batches:
            raw, off = utf8(b.column(0))
            for i, j in blocks(off):
                w = Windows(raw[off[i] : off[j]], off[i : j + 1] - off[i], k)
                if not len(w.at):
                    continue
                _, once = np.unique(w.anchor_at, return_index=True)
                values, count = np.unique(w.anchor[once], return_counts=True)
                values = np.sort(np.concatenate([values, values[count > 1]]))  # twice is enough
                bucket = (values >> shift).astype(np.int64)
                at = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
                yield pa.RecordBatch.from_arrays([pa.array(bucket[at]), pa.array([x.tobytes() for x in np.split(values, at[1:])], pa.binary())], ["bucket", "packed"])

    return docs.select("text").mapInArrow(lambda b: released(run(b)), "bucket long, packed binary")


def _by_bucket(rows: DataFrame, made, schema: str) -> DataFrame:
    """Runs made(bucket, blobs) over the packed blocks of each bucket."""

    def run(batches):
        held, blobs = None, []
        for b in batches:
            for bucket, blob in zip(b.column(0).to_pylist(), b.column(1)):
                if bucket != held or bucket == -1:
                    if blobs:
                        yield from made(held, blobs)
                    held, blobs = bucket, []
                blobs.append(blob.as_py())
        if blobs:
            yield from made(held, blobs)

    spread = F.when(F.col("bucket") < 0, F.xxhash64("packed")).otherwise(F.col("bucket"))
    return rows.repartition(spread).sortWithinPartitions("bucket").mapInArrow(lambda b: released(run(b)), schema)


def _anchor_table(docs: DataFrame, k: int, buckets: int) -> np.ndarray:
    """The fixed bit table of anchors that occur more than once."""
    slots = 1 << TABLE_LOG
    share = slots // buckets

    def made(bucket, blobs):
        values = np.frombuffer(b"".join(blobs), _U).copy()
        values.sort()
        twice = values[1:][values[1:] == values[:-1]]
        bits = np.zeros(share, bool)
        bits[(twice >> _U(64 - TABLE_LOG)).astype(np.int64) - bucket * share] = True
        yield pa.RecordBatch.from_arrays([pa.array([bucket], pa.int64()), pa.array([np.packbits(bits, bitorder="little").tobytes()], pa.binary())], ["bucket", "bits"])

    table = np.zeros(slots // 8, np.uint8)
    for r in _by_bucket(_anchor_pass(docs, k, buckets), made, "bucket long, bits binary").toLocalIterator():
        table[r["bucket"] * share // 8 :][: share // 8] = np.frombuffer(r["bits"], np.uint8)
    return table


PASSED = "anchor long, doc_id long, tag long, start long, length long, words binary"
_PASSED = pa.schema([("anchor", pa.int64()), ("doc_id", pa.int64()), ("tag", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("words", pa.binary())])


def _runs_of(doc: np.ndarray, tag: np.ndarray, at: np.ndarray, *more: np.ndarray):
    """Runs of consecutive positions of one document: indices of their first records, and lengths. more: columns that have to stay equal."""
    if not len(at):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    new = np.ones(len(at), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (tag[1:] != tag[:-1]) | (at[1:] != at[:-1] + 1)
    for x in more:
        new[1:] |= x[1:] != x[:-1]
    first = np.flatnonzero(new)
    return first, np.diff(np.append(first, len(at)))


def _stretch_pass(docs: DataFrame, k: int, table: np.ndarray) -> DataFrame:
    """PASSED rows: the stretches of windows of one anchor, and with a null anchor the words that repeat the same block.

    Of windows that a block holds more than once only the first goes on; the others are compared with it, word by word.
    """
    wide = docs.sparkSession.sparkContext.broadcast(table)  # a table of fixed size

    def run(batches):
        bits = wide.value
        for b in batches:
            ids = b.column(0).fill_null(-(1 << 63)).to_numpy()
            tags = b.column(2).to_numpy()
            raw, off = utf8(b.column(1))
            for i, j in blocks(off, 2_000_000):
                part = raw[off[i] : off[j]]
                w = Windows(part, off[i : j + 1] - off[i], k)
                slot = (w.anchor >> _U(64 - TABLE_LOG)).astype(np.int64)
                chosen = np.flatnonzero((bits[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1) if len(slot) else np.zeros(0, np.int64)
                if not len(chosen):
                    continue
                row, place = w.row[chosen], w.at[chosen]
                doc, tag, at = ids[i:j][row], tags[i:j][row], place - w.words.first[row]
                value = w.hash(chosen)
                order = np.lexsort((at, tag, doc, value))
                new = np.ones(len(order), bool)
                new[1:] = value[order][1:] != value[order][:-1]
                start = np.flatnonzero(new)
                x, y = order[~new], np.repeat(order[start], np.diff(np.append(start, len(order))))[~new]
                same = np.ones(len(x), bool)
                for n in range(k):
                    same &= w.words.hash[place[x] + n] == w.words.hash[place[y] + n]
                again = same & ((doc[x] != doc[y]) | (tag[x] != tag[y]) | (at[x] != at[y]))  # else it is the same place of a repeated row
                late = x[again][np.lexsort((at[x][again], tag[x][again], doc[x][again]))]
                first, length = _runs_of(doc[late], tag[late], at[late])
                none = pa.nulls(len(first), pa.int64())
                yield pa.RecordBatch.from_arrays([none, *(pa.array(c[late][first]) for c in (doc, tag, at)), pa.array(length + (k - 1)), pa.nulls(len(first), pa.binary())], schema=_PASSED)
                sent = np.sort(np.concatenate([order[new], x[~same]]))  # in the order of the block
                anchor = w.anchor[chosen][sent].view(np.int64)
                first, length = _runs_of(row[sent], anchor, place[sent])
                lead, data = sent[first], part.tobytes()
                begin, end = w.words.start[place[lead]], w.words.end[place[lead] + length + k - 2]
                words = pa.array([data[s:e] for s, e in zip(begin.tolist(), end.tolist())], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(anchor[first]), *(pa.array(c[lead]) for c in (doc, tag, at)), pa.array(length + (k - 1)), words], schema=_PASSED)

    return docs.mapInArrow(lambda b: released(run(b)), PASSED)


def _repeated(stretches: DataFrame, k: int) -> DataFrame:
    """(doc_id, tag, start, length): runs of words in windows that start earlier too, as the automata of the reference shards find them."""

    def run(batches):
        automaton, anchor, doc, number = FirstOccurrences(), None, None, 0
        for b in batches:
            out: list[tuple] = []
            for a, i, tag, start, length, words in zip(*(b.column(c).to_pylist() for c in range(5)), b.column(5)):
                if a is None:
                    out.append((i, tag, start, length))
                    continue
                if a != anchor:
                    anchor, doc = a, None
                    if len(automaton.length) > SHARD_STATES:  # the next shard begins at a border of anchors
                        automaton, number = FirstOccurrences(), 0
                if (i, tag) != doc:
                    doc, number = (i, tag), number + 1
                run_start = run_end = -1
                for e in automaton.scan(words.as_buffer().to_pybytes().split(), number, start, k):
                    if e - k < run_end:
                        run_end = e
                        continue
                    if run_end > 0:
                        out.append((i, tag, start + run_start, run_end - run_start))
                    run_start, run_end = e - k, e
                if run_end > 0:
                    out.append((i, tag, start + run_start, run_end - run_start))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in list(zip(*out)) or [()] * 4], ["doc_id", "tag", "start", "length"])

    spread = F.coalesce("anchor", F.xxhash64("doc_id", "tag", "start"))
    return stretches.repartition(spread).sortWithinPartitions("anchor", "doc_id", "tag", "start").mapInArrow(lambda b: released(run(b)), "doc_id long, tag long, start long, length long")


def removed_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 20) -> DataFrame:
    """Per row: doc_id, n_words, n_removed, kept_sha256, and kept (the words that stay, joined by one space).

    Words are runs of other than white space, unchanged. Null texts have no words and the digest of the empty string.
    A null id counts as smaller than any other. Rows that repeat id and text are one document, which does not repeat
    itself; rows that share an id but not the text are documents in the order of their text's hash. An empty table
    gives no rows.
    """
    src = docs.select(docs[id_col].cast("long").alias("doc_id"), F.coalesce(docs[text_col].cast("string"), F.lit("")).alias("text")).withColumn("tag", F.xxhash64("text"))
    gone = _repeated(_stretch_pass(src, k, _anchor_table(src, k, _buckets(src.sparkSession))), k)
    spans = gone.groupBy("doc_id", "tag").agg(F.collect_list(F.struct("start", "length")).alias("runs"))  # of one document: bounded by its own length
    keyed = src.withColumn("__id", F.coalesce("doc_id", F.lit(-(1 << 63))))
    joined = keyed.join(spans.select(F.col("doc_id").alias("__id"), "tag", "runs"), ["__id", "tag"], "left").select("doc_id", "text", "runs")

    def run(batches):
        sha = hashlib.sha256
        for b in batches:
            n, gone, digest, kept = [], [], [], []
            for text, runs in zip(b.column(1), b.column(2)):
                words = text.as_buffer().to_pybytes().split()
                if runs.is_valid:
                    cover = np.zeros(len(words) + 1, np.int64)
                    s = runs.values.field("start").to_numpy()
                    np.add.at(cover, s, 1)
                    np.add.at(cover, s + runs.values.field("length").to_numpy(), -1)
                    stays = np.cumsum(cover)[:-1] == 0
                    left = [w for w, ok in zip(words, stays.tolist()) if ok]
                else:
                    left = words
                joined = b" ".join(left)
                n.append(len(words))
                gone.append(len(words) - len(left))
                digest.append(sha(joined).hexdigest())
                kept.append(joined)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(digest), pa.array(kept, pa.binary()).cast(pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256", "kept"])

    return joined.mapInArrow(lambda b: released(run(b)), "doc_id long, n_words long, n_removed long, kept_sha256 string, kept string")
