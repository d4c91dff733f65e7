"""N-gram Jaccard join by parity sketches.

A document is the set of its distinct word shingles.  Sets of sizes a <= b link when 100 * intersection >= 75 *
union, so they differ in at most T = floor((a + b) / 7) shingles and b <= 4a/3 (for the default threshold).

1. Sketch.  In the size band of the larger set, every shingle falls by hash into one of C parts; a part's word is
   the XOR of its shingles' hashes.  A differing shingle changes one part, so among any T + 1 non-empty parts at
   least one is untouched.  With one common order of words, the first T + 1 words of both sets hold a common one:
   joining these prefixes loses no link.  Small sets have so many parts that each shingle is a part of its own.  A
   set with fewer than T + 1 words has all of them in its prefix; two such sets could still miss each other, so they
   share a word of their own.  Parts made of very common shingles alone stand last in the order (any order is
   right; this one keeps groups small).
2. Join.  Words travel in packed blocks, one row for each bucket and block of documents.  Copies of a set are one
   node, and within a block a word's nodes are linked to one of them before shuffling, so a word that a third of
   all rows hold sends one record a block.
3. Filter and verify.  A parity sketch of some bits for each shingle bounds the difference of a pair from below; pairs within the bound
   are verified on their whole sets.
4. Completion.  Where a word's nodes did not all link into one component, the pairs across components are
   filtered and verified too: no link is lost, and no pairs are made within a component.  A word of many nodes is
   cut into tiles, and each pair of tiles is a group of its own.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evoshape.llm.components import components
from evoshape.llm.shared import discard, settle
from evoshape.llm.textops import Words, blocks, mix, released, utf8, window_hashes

_U = np.uint64
#: A shingle is common if, summed over the blocks that hold it twice, more than one in COMMON documents has it.
COMMON = 8000
#: Bits of the fixed table of common shingles. A shingle that only shares a bit counts as common too: it is an order.
COMMON_BITS = 1 << 24
#: Shingles that are counted together; one that occurs once in as many is not seen as common.
COUNTED = 2_000_000
#: Records that one bucket of words should hold.
BUCKET_RECORDS = 500_000
#: Bits of the fixed table that thins out the documents before sets are fetched.
TABLE_BITS = 1 << 25
#: Pairs of one set that one task verifies, on average.
SLICE_PAIRS = 2000
#: Nodes of a word that are compared within one group, on average.
TILE = 2048


class Sets:
    """Distinct shingle hashes of a block of texts. row, value: sorted by row; size, first by text."""

    def __init__(self, raw: np.ndarray, off: np.ndarray, k: int):
        n = len(off) - 1
        w = Words(raw, off, lower=True)
        count = np.diff(w.first)
        row = w.rows()
        grams = window_hashes(w.hash, k)
        inside = row[: len(grams)] == row[k - 1 :] if len(grams) else np.zeros(0, bool)
        r, v = row[: len(grams)][inside], grams[inside]
        short = np.flatnonzero((count > 0) & (count < k))
        if len(short):
            extra = []
            for t in short:
                h = int(count[t]) + 1000
                for x in w.hash[w.first[t] : w.first[t + 1]].tolist():
                    h = (h * 0xD6E8FEB86659FD93 + x) % (1 << 64)
                extra.append(h)
            r, v = np.concatenate([r, short]), np.concatenate([v, mix(np.array(extra, _U))])
        order = np.argsort(v, kind="stable")
        order = order[np.argsort(r[order], kind="stable")]
        r, v = r[order], v[order]
        new = np.ones(len(v), bool)
        new[1:] = (v[1:] != v[:-1]) | (r[1:] != r[:-1])
        self.row, self.value = r[new], v[new]
        self.size = np.bincount(self.row, minlength=n)
        self.first = np.concatenate([[0], np.cumsum(self.size)])

    def node(self) -> np.ndarray:
        """A 64-bit name of each set; 0 for the empty set."""
        total = np.concatenate([np.zeros(1, _U), np.cumsum(mix(self.value ^ _U(0x5851F42D4C957F2D)), dtype=_U)])
        out = mix(total[self.first[1:]] - total[self.first[:-1]] + self.size.astype(_U)) | _U(1)
        out[self.size == 0] = 0
        return out.view(np.int64)

    def parity(self) -> list[bytes]:
        """The parity sketch of each set: four to eight bits a shingle, a power of two between 256 and 65,536."""
        bits = np.clip(1 << np.frexp(np.maximum(4 * self.size, 1).astype(float))[1].astype(np.int64), 256, 1 << 16)
        at = np.concatenate([[0], np.cumsum(bits)])
        slot = at[self.row] + (self.value & (bits[self.row] - 1).astype(_U)).astype(np.int64)
        packed = np.packbits((np.bincount(slot, minlength=int(at[-1])) & 1).astype(np.uint8))
        return [packed[i:j].tobytes() for i, j in zip((at[:-1] // 8).tolist(), (at[1:] // 8).tolist())]


def fold(sketch: np.ndarray, length: int) -> np.ndarray:
    """A parity sketch at fewer bits: halves add up modulo two."""
    while sketch.shape[-1] > length:
        half = sketch.shape[-1] // 2
        sketch = sketch[..., :half] ^ sketch[..., half:]
    return sketch


def least_difference(x: np.ndarray, y: np.ndarray) -> int:
    """Hamming distance of two parity sketches: a lower bound for the symmetric difference of their sets."""
    m = min(len(x), len(y))
    return int(np.bitwise_count(fold(x, m) ^ fold(y, m)).sum())


def band_of(size: np.ndarray) -> np.ndarray:
    """Bands by powers of four."""
    return (np.frexp(np.maximum(size, 1).astype(float))[1] - 1) // 2


def parts_of(band: np.ndarray) -> np.ndarray:
    """Number of parts in a band: below 64 shingles one for each, above so many that sets fill more than their T + 1."""
    low = np.int64(1) << (2 * band.astype(np.int64))
    return np.where(low < 64, np.int64(1) << 33, np.where(low < 256, 4 * low, 2 * low))


def prefix_words(s: Sets, common: np.ndarray, num: int, den: int, parts=parts_of) -> tuple[np.ndarray, np.ndarray]:
    """(row, word) of the prefixes. common: bits of the common shingles, or none.

    num / den is the threshold t: a link means a difference of at most (1 - t) / (1 + t) * (a + b).
    """
    rows, words = [], []
    largest = s.size * den // num  # of a set's partners
    own = band_of(s.size)
    high = 1 << (2 * (own + 1))  # beyond the band
    most = lambda other: ((den - num) * (s.size + other)) // (den + num)
    hot = np.zeros(len(s.value), bool)
    if len(common) and len(s.value):
        bit = (s.value & _U(COMMON_BITS - 1)).astype(np.int64)
        hot = ((common[bit >> 5] >> (bit & 31).astype(np.uint32)) & np.uint32(1)).astype(bool)
    for step in (0, 1):
        band = own + step
        take = (s.size > 0) & ((step == 0) | (largest >= high))
        limit = most(np.minimum(largest, high - 1) if step == 0 else largest)
        keep = take[s.row]
        r, v, h = s.row[keep], s.value[keep], hot[keep]
        if not len(r):
            continue
        salt = mix(_U(1) + band.astype(_U))
        part = (mix(v ^ salt[r]) % parts(band)[r].astype(_U)).astype(np.int64)
        key = (r.astype(np.int64) << 33) | part
        order = np.argsort(key, kind="stable")
        key, v, h, r = key[order], v[order], h[order], r[order]
        at = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        word = np.bitwise_xor.reduceat(v, at)
        all_hot = np.minimum.reduceat(h.astype(np.uint8), at)
        r, part = r[at], key[at] & ((1 << 33) - 1)
        word_key = mix(word ^ mix(part.astype(_U) * _U(0x9E3779B97F4A7C15) + salt[r]))
        some = word != 0
        r, all_hot, word_key = r[some], all_hot[some], word_key[some]
        order = np.argsort((r << 1) | all_hot, kind="stable")
        r, word_key = r[order], word_key[order]
        count = np.bincount(r, minlength=len(s.size))
        rank = np.arange(len(r)) - (np.cumsum(count) - count)[r]
        chosen = rank <= limit[r]
        lacking = np.flatnonzero(take & (count < limit + 1) & (count < s.size))  # with a word for each shingle, all words do
        rows += [r[chosen], lacking]
        words += [word_key[chosen], mix(~salt[lacking])]
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0, _U)
    return np.concatenate(rows), np.concatenate(words)


def _runs(sorted_keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.flatnonzero(np.concatenate([[True], sorted_keys[1:] != sorted_keys[:-1]])) if len(sorted_keys) else np.zeros(0, np.int64)
    return at, np.diff(np.append(at, len(sorted_keys)))


def _stars(word: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (word, node) records to: the leaders' words and nodes, and the links (word, leader, member)."""
    order = np.lexsort((node, word))
    word, node = word[order], node[order]
    new = np.ones(len(word), bool)
    new[1:] = (word[1:] != word[:-1]) | (node[1:] != node[:-1])
    word, node = word[new], node[new]
    at, length = _runs(word)
    leader = np.repeat(node[at], length)
    follows = np.ones(len(word), bool)
    follows[at] = False
    return word[at], node[at], word[follows], leader[follows], node[follows]


def _node_pass(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, node, n, parity; on first rows of blocks the number of sets new to a count, and at times the shingles that the count saw twice, with how often."""

    def run(batches):
        waiting, seen, held = None, set(), []  # a block, the sets and the shingles that are counted together

        def counted() -> bytes:
            values = np.sort(np.concatenate(held)) if held else np.zeros(0, _U)
            at, count = _runs(values)
            twice = count > 1
            seen.clear()
            held.clear()
            return np.stack([values[at[twice]].view(np.int64), count[twice]]).tobytes()

        def block(columns, once, common):
            n = len(columns[0])
            lists = pa.array([common] + [None] * (n - 1), pa.binary())
            return pa.RecordBatch.from_arrays([*columns, lists, pa.array([once] + [0] * (n - 1), pa.int64())], ["doc_id", "node", "n", "parity", "common", "block_docs"])

        for b in batches:
            raw, off = utf8(b.column(1))
            for i, j in blocks(off):
                s = Sets(raw[off[i] : off[j]], off[i : j + 1] - off[i], k)
                node = s.node()
                if waiting is not None:
                    yield block(*waiting, counted() if sum(map(len, held)) >= COUNTED else None)
                fresh = np.zeros(j - i, bool)
                for t, x in enumerate(node.tolist()):
                    if x not in seen:
                        seen.add(x)
                        fresh[t] = True
                held.append(s.value[fresh[s.row]])
                waiting = ([b.column(0).slice(i, j - i), pa.array(node), pa.array(s.size.astype(np.int64)), pa.array(s.parity(), pa.binary())], int(fresh.sum()))
        if waiting is not None:
            yield block(*waiting, counted())

    return docs.mapInArrow(lambda b: released(run(b)), "doc_id long, node long, n long, parity binary, common binary, block_docs long")


def _table(bits: DataFrame, size: int) -> np.ndarray:
    """A table of ``size`` bits with those of the column ``bit`` set: a fixed size, however many rows."""
    rows = bits.groupBy((F.col("bit") / 32).cast("long").alias("at")).agg(F.expr("bit_or(shiftleft(1L, cast(bit % 32 AS int)))").alias("bits")).toArrow()
    out = np.zeros(size // 32, np.uint32)
    out[rows.column("at").to_numpy()] = rows.column("bits").to_numpy().astype(np.uint32)
    return out


def _common_shingles(marked: DataFrame, all_docs: int) -> np.ndarray:
    """Bits of the common shingles. Counts cover all documents; the table only sets the order of parts."""

    def run(batches):
        for b in batches:
            for x in b.column(0).drop_null().to_pylist():
                value, count = np.frombuffer(x, np.int64).reshape(2, -1)
                yield pa.RecordBatch.from_arrays([pa.array(value), pa.array(count)], ["value", "docs"])

    counted = marked.filter("common is not null").select("common").mapInArrow(lambda b: released(run(b)), "value long, docs long").groupBy("value").agg(F.sum("docs").alias("docs"))
    return _table(counted.filter(F.col("docs") > max(16, all_docs // COMMON)).select(F.col("value").bitwiseAND(F.lit(COMMON_BITS - 1)).alias("bit")), COMMON_BITS)


def _word_pass(docs: DataFrame, k: int, common: np.ndarray, buckets: int, num: int, den: int) -> DataFrame:
    """Packed records by bucket; bucket -1 holds the links made within a block."""

    def run(batches):
        for b in batches:
            raw, off = utf8(b.column(0))
            for i, j in blocks(off):
                s = Sets(raw[off[i] : off[j]], off[i : j + 1] - off[i], k)
                row, word = prefix_words(s, common, num, den)
                lead_word, lead_node, w, a, m = _stars(word, s.node()[row])
                bucket = (lead_word % _U(buckets)).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                bucket = bucket[order]
                at, _ = _runs(bucket)
                packed = np.stack([lead_word[order].view(np.int64), lead_node[order]], 1)
                ids, blobs = bucket[at].tolist(), [x.tobytes() for x in np.split(packed, at[1:])] if len(at) else []
                if len(w):
                    ids.append(-1)
                    blobs.append(np.stack([w.view(np.int64), a, m], 1).tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(blobs, pa.binary())], ["bucket", "packed"])

    return docs.select("text").mapInArrow(lambda b: released(run(b)), "bucket long, packed binary")


def _link_pass(records: DataFrame) -> DataFrame:
    """Links (word, a, b) of the packed records, bucket by bucket."""
    names = ["word", "a", "b"]

    def links(bucket: int, blobs: list[bytes]):
        if bucket == -1:
            x = np.frombuffer(b"".join(blobs), np.int64).reshape(-1, 3)
            return pa.RecordBatch.from_arrays([pa.array(x[:, c]) for c in range(3)], names)
        x = np.frombuffer(b"".join(blobs), np.int64).reshape(-1, 2)
        _, _, w, a, m = _stars(x[:, 0].view(_U), x[:, 1])
        return pa.RecordBatch.from_arrays([pa.array(w.view(np.int64)), pa.array(a), pa.array(m)], names)

    def run(batches):
        held, blobs = None, []
        for b in batches:
            for bucket, blob in zip(b.column(0).to_pylist(), b.column(1)):
                if bucket != held or bucket == -1:
                    if blobs:
                        yield links(held, blobs)
                    held, blobs = bucket, []
                blobs.append(blob.as_py())
        if blobs:
            yield links(held, blobs)

    # links made within blocks are spread; they are not grouped again
    spread = F.when(F.col("bucket") < 0, F.xxhash64(F.col("packed"))).otherwise(F.col("bucket"))
    return records.repartition(spread).sortWithinPartitions("bucket").mapInArrow(lambda b: released(run(b)), "word long, a long, b long")


def _verified(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """The pairs (a, b) that link, written: parity sketches first, then the whole sets.

    Ids only thin out the documents: a text belongs to the node that is made of it, not to the one that names its id.
    """
    left = nodes.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("parity").alias("pa"))
    right = nodes.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("parity").alias("pb"))

    def near(batches):
        for t in batches:
            na, nb = t.column("na").to_numpy(), t.column("nb").to_numpy()
            low = np.array([least_difference(np.frombuffer(x.as_buffer(), _U), np.frombuffer(y.as_buffer(), _U)) for x, y in zip(t.column("pa"), t.column("pb"))], np.int64)
            ok = (low * (den + num) <= (den - num) * (na + nb)) & (np.minimum(na, nb) * den >= np.maximum(na, nb) * num)
            yield pa.RecordBatch.from_arrays([t.column("a"), t.column("b")], ["a", "b"]).filter(pa.array(ok))

    close = settle(pairs.join(left, "a").join(right, "b").select("a", "b", "na", "nb", "pa", "pb").mapInArrow(lambda b: released(near(b)), "a long, b long"))
    wanted = close.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    chosen = settle(nodes.join(wanted, "node").select("node", "doc_id"))
    table = _table(chosen.select(F.pmod(F.xxhash64("doc_id"), F.lit(TABLE_BITS)).alias("bit")), TABLE_BITS)  # a null id has a hash too

    def to_sets(batches):
        for b in batches:
            bit = b.column("bit").to_numpy()
            ok = (table[bit >> 5] >> (bit & 31).astype(np.uint32)) & np.uint32(1)
            raw, off = utf8(b.column("text").filter(pa.array(ok.astype(bool))))
            for i, j in blocks(off):
                s = Sets(raw[off[i] : off[j]], off[i : j + 1] - off[i], k)
                yield pa.RecordBatch.from_arrays([pa.array(s.node()), pa.array([s.value[s.first[t] : s.first[t + 1]].tobytes() for t in range(j - i)], pa.binary())], ["node", "members"])

    every = docs.select("text", F.pmod(F.xxhash64("doc_id"), F.lit(TABLE_BITS)).alias("bit")).mapInArrow(lambda b: released(to_sets(b)), "node long, members binary")
    sets = settle(every.dropDuplicates(["node"]).join(chosen.select("node"), "node", "left_semi"))

    # b's set travels once for each pair, a's once for each slice of its pairs; a popular a is dealt to several slices
    slices = close.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / F.lit(SLICE_PAIRS)).cast("int").alias("slices"))
    part = F.pmod(F.xxhash64("b"), F.col("slices")).cast("int")
    asked = close.join(slices, "a").select("a", "b", part.alias("slice")).join(sets.select(F.col("node").alias("b"), "members"), "b").select("a", "slice", F.lit(1).alias("role"), "b", "members")
    held = sets.join(slices.withColumnRenamed("a", "node"), "node").select(F.col("node").alias("a"), F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), F.lit(0).alias("role"), F.col("node").alias("b"), "members")

    def exact(batches):
        own = np.zeros(0, _U)
        for t in batches:
            keep = []
            for role, x in zip(t.column("role").to_pylist(), t.column("members")):
                members = np.frombuffer(x.as_buffer(), _U)
                if role == 0:
                    own = members
                    keep.append(False)
                    continue
                both = np.concatenate([own, members])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep.append(den * common >= num * (len(own) + len(members) - common))
            yield pa.RecordBatch.from_arrays([t.column("a"), t.column("b")], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    rows = held.unionByName(asked).repartition("a", "slice").sortWithinPartitions("a", "slice", "role")
    out = settle(rows.mapInArrow(lambda b: released(exact(b)), "a long, b long"))
    discard(close, chosen, sets)
    return out


def _apart(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """The pairs whose nodes are in different components."""
    here = labels.select(F.col("node").alias("a"), F.col("component").alias("ca"))
    there = labels.select(F.col("node").alias("b"), F.col("component").alias("cb"))
    return pairs.join(here, "a", "left").join(there, "b", "left").filter(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")


def _open_words(links: DataFrame, failed: DataFrame) -> DataFrame:
    """(word, node, nodes) for the words some of whose links failed. A word of two nodes is settled by its link; of words that hold the same nodes one stays."""
    words = links.join(failed, ["a", "b"], "left_semi").select("word").distinct()
    members = links.join(words, "word", "left_semi").select("word", F.explode(F.array("a", "b")).alias("node")).distinct()
    held = members.groupBy("word").agg(F.count(F.lit(1)).alias("nodes"), F.bit_xor(F.xxhash64("node")).alias("sum"), F.min("node").alias("low"))
    one = held.filter("nodes > 2").groupBy("nodes", "sum", "low").agg(F.min("word").alias("word")).select("word", "nodes")
    return members.join(one, "word")


def _across(members: DataFrame, labels: DataFrame, nodes: DataFrame, tried: DataFrame, num: int, den: int, nearest: bool) -> DataFrame:
    """New pairs to verify: nodes of one word and different components that the parity sketches allow.

    ``nearest``: each node looks in its fullest word only, and names its nearest partner there.
    """
    named = members.join(labels, "node", "left").withColumn("component", F.coalesce("component", "node"))
    mixed = named.groupBy("word").agg(F.min("component").alias("c0"), F.max("component").alias("c1")).filter("c0 <> c1").select("word")
    left = named.join(mixed, "word", "left_semi")
    if nearest:
        chosen = left.groupBy("node").agg(F.max_by("word", F.struct("nodes", "word")).alias("word"))
        left = left.join(chosen, ["node", "word"], "left_semi")
    # a word of many nodes is cut into tiles; its groups are the pairs of tiles, and a node goes to those of its tile
    tiles = F.ceil(F.col("nodes") / F.lit(TILE)).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))
    dealt = left.withColumn("tiles", tiles).withColumn("tile", F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int")).select("*", other.alias("other"))
    dealt = dealt.select("word", F.least("tile", "other").alias("low"), F.greatest("tile", "other").alias("high"), "tile", "node", "component")
    full = dealt.join(nodes.select("node", "n", "parity"), "node")

    def pairs(batches):
        held: list = []
        name = None

        def made(rows):
            node = np.array([r[4] for r in rows], np.int64)
            comp = np.array([r[5] for r in rows], np.int64)
            n = np.array([r[6] for r in rows], np.int64)
            tile = np.array([r[3] for r in rows], np.int64)
            one_tile = rows[0][1] == rows[0][2]
            sketch = [np.frombuffer(r[7], _U) for r in rows]
            folded: dict[int, np.ndarray] = {}
            for i in range(len(rows) - 1):
                # sorted by size: partners are a run
                end = int(np.searchsorted(n, n[i] * den // num, "right"))
                if end <= i + 1:
                    continue
                c, m = slice(i + 1, end), len(sketch[i])
                if m not in folded:  # sketches grow with the size, so all partners have this length at least
                    folded = {m: np.stack([fold(x, m) if len(x) >= m else np.zeros(m, _U) for x in sketch])}
                low = np.bitwise_count(folded[m][c] ^ sketch[i]).sum(1, dtype=np.int64)
                ok = np.flatnonzero((comp[c] != comp[i]) & (one_tile | (tile[c] != tile[i])) & (low * (den + num) <= (den - num) * (n[c] + n[i]))) + i + 1
                if nearest and len(ok):
                    ok = ok[[int((low[ok - i - 1] / (n[ok] + n[i])).argmin())]]
                if len(ok):
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(node[i], node[ok])), pa.array(np.maximum(node[i], node[ok]))], ["a", "b"])

        for b in batches:
            for r in zip(*(b.column(c).to_pylist() for c in range(8))):
                if r[:3] != name:
                    if len({x[5] for x in held}) > 1:
                        yield from made(held)
                    name, held = r[:3], []
                held.append(r)
        if len({x[5] for x in held}) > 1:
            yield from made(held)

    group = ["word", "low", "high"]
    found = full.select(*group, "tile", "node", "component", "n", "parity").repartition(*group).sortWithinPartitions(*group, "n", "node").mapInArrow(lambda b: released(pairs(b)), "a long, b long")
    return found.distinct().join(tried, ["a", "b"], "left_anti")


def link_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 75, den: int = 100) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (smallest doc_id reachable by links, itself included).

    Words are runs of other than white space, A-Z lowered. Null, empty and blank texts have no shingle and link with
    nothing, not even each other. Rows that share a set link; rows with the same id are one document's versions:
    they keep their own set sizes and the smallest id of their own component. A null id never becomes a component's
    name unless all its rows have null ids. An empty table gives no rows.
    """
    src = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"))
    marked = settle(_node_pass(src, k))
    seen = marked.agg(F.sum("n").alias("records"), F.sum("block_docs").alias("docs")).first()
    all_docs, records = seen["docs"] or 0, seen["records"] or 0
    common = _common_shingles(marked, all_docs)
    nodes = marked.filter("n > 0").groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n"), F.first("parity").alias("parity"))
    nodes = settle(nodes)
    buckets = max(1, int(records * 0.4) // BUCKET_RECORDS + 1)
    links = settle(_link_pass(_word_pass(src, k, common, buckets, num, den)))
    pairs = settle(links.groupBy("a", "b").agg(F.count(F.lit(1)).alias("shared")))  # a < b: a word's leader is its least node
    # first each node with the leader it shares most words with, then what is still apart, then within words across components
    first = settle(pairs.groupBy("b").agg(F.max_by("a", F.struct("shared", "a")).alias("a")).select("a", "b"))
    good = _verified(first, nodes, src, k, num, den)
    labels = settle(components(good))
    rest = settle(_apart(pairs.select("a", "b").join(first, ["a", "b"], "left_anti"), labels))
    good = settle(good.unionByName(_verified(rest, nodes, src, k, num, den)))
    labels = settle(components(good))
    failed = settle(_apart(pairs.select("a", "b"), labels))
    members = settle(_open_words(links, failed))
    tried = pairs.select("a", "b")
    for nearest in (True, False):  # nearest partners first join most components; then all that is left
        more = settle(_across(members, labels, nodes, tried, num, den, nearest))
        if more.limit(1).count():
            good = settle(good.unionByName(_verified(more, nodes, src, k, num, den)))
            labels = settle(components(good))
            tried = tried.unionByName(more)
    # names: the smallest id of each component
    named = nodes.join(labels, "node", "left").withColumn("component", F.coalesce("component", "node"))
    names = settle(named.groupBy("component").agg(F.min("doc_id").alias("component_id")))  # written, so that a large component's nodes can be split at the join
    by_node = settle(named.select("node", "component").join(names, "component").select("node", "component_id"))
    discard(links, pairs, first, members, good, labels, names, nodes)
    out = marked.select("doc_id", "node", "n").join(by_node.withColumnRenamed("node", "__node"), (F.col("node") == F.col("__node")) & (F.col("n") > 0), "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 75, den: int = 100) -> DataFrame:
    """The rows of ``docs`` that stay, all columns unchanged: those whose id names their component, and those without shingles."""
    stay = link_components(docs, id_col, text_col, k, num, den).filter(F.col("component_id").eqNullSafe(F.col("doc_id"))).select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(stay, docs[id_col].cast("long").eqNullSafe(stay["__id"]), "left_semi")
