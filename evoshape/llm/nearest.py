"""Nearest neighbours by shifted space-filling curves.

1. Equal vectors are one node with its ``k + 1`` smallest ids: ties go to smaller ids, so no list ever holds others,
   and a vector that a third of all rows share is one candidate.
2. Every node is projected to a few dimensions, several times with other rotations and shifts, and gets its place on a
   Hilbert curve for each.  Spark range-partitions the orderings; places are numbered and cut into blocks.
3. The reach of the windows is fitted on a bounded sample of queries, whose neighbours are searched by brute force:
   it is the number of places by which the wanted share of neighbours is away in at least one ordering.  Where curves keep
   neighbours together it is small; where nothing does, as with vectors that fill a sphere of many dimensions evenly,
   windows widen until they hold what was asked for.  Of the orderings, the first few that cost least are used.
4. Each query goes to the blocks that its windows cover, in every ordering; there its window is ranked by exact
   distance, and the windows merge.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evoshape.llm.shared import settle
from evoshape.llm.textops import released

ORDERINGS, DIMS, BITS = 4, 6, 8
#: Places of a block, queries that look at a block at once on average, and least places on each side of a window.
BLOCK, CHUNK, LEAST_REACH = 2048, 512, 1024
#: Queries whose neighbours are searched by brute force to fit the reach.
SAMPLE = 128


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Place on the Hilbert curve of each row of integer coordinates: Gray-code transform of the coordinates, then bits interleaved."""
    x = cells.astype(np.int64).T.copy()
    n = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        low = q - 1
        for i in range(n):
            up = (x[i] & q) != 0
            swap = np.where(up, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(up, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, n):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        t = np.where((x[n - 1] & q) != 0, t ^ (q - 1), t)
        q >>= 1
    x ^= t
    key = np.zeros(cells.shape[0], np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | ((x[i] >> b) & 1)
    return key


def _projections(width: int, orderings: int) -> list[tuple[np.ndarray, np.ndarray]]:
    out = []
    for s in range(orderings):
        r = np.random.default_rng([11, width, s])
        a = np.linalg.qr(r.standard_normal((width, min(DIMS, width))))[0]
        out.append((a, r.random(a.shape[1])))
    return out


def _matrix(packed, width: int, kind: str) -> np.ndarray:
    """Packed vectors, as an Arrow column or one value, as rows of doubles."""
    raw = b"".join(packed.to_pylist()) if isinstance(packed, (pa.Array, pa.ChunkedArray)) else packed
    return np.frombuffer(raw, kind).reshape(-1, width).astype(np.float64)


def valid_vectors(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, packed (floats or doubles, as the table has them) and width of the vectors that take part: not null, not zero, all components finite."""
    kind = _kind(rows, vec_col)

    def run(batches):
        for b in batches:
            ids, packed, width = [], [], []
            for i, v in zip(b.column(0).to_pylist(), b.column(1)):
                if i is None or not v.is_valid or v.values.null_count or not len(v.values):
                    continue
                x = v.values.to_numpy(zero_copy_only=False).astype(kind) + 0.0  # one zero: -0.0 and 0.0 are equal
                if np.isfinite(x).all() and x.any():
                    ids.append(i)
                    packed.append(x.tobytes())
                    width.append(len(x))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(packed, pa.binary()), pa.array(width, pa.int32())], ["vec_id", "packed", "width"])

    vec = rows[vec_col].cast("array<float>" if kind == "<f4" else "array<double>")
    return rows.select(rows[id_col].cast("long").alias("vec_id"), vec.alias("vec")).mapInArrow(lambda b: released(run(b)), "vec_id long, packed binary, width int")


def _kind(rows: DataFrame, vec_col: str) -> str:
    return "<f4" if rows.schema[vec_col].dataType.simpleString() == "array<float>" else "<f8"


def _exact(query: np.ndarray, others: np.ndarray) -> np.ndarray:
    return np.sqrt(((others - query) ** 2).sum(1))


def _best(query_id: int, query: np.ndarray, ids: np.ndarray, vecs: np.ndarray, k: int):
    """The k nearest of some rows, ties to smaller ids; rows that repeat an id count once, and the query's own id not at all."""
    d = _exact(query, vecs)
    order = np.lexsort((ids, d))
    order = order[ids[order] != query_id]
    if len(order) > 1:
        _, first = np.unique(ids[order], return_index=True)
        order = order[np.sort(first)]
    order = order[:k]
    return ids[order], d[order]


FOUND = "node long, vec_id long, score double"


def _nodes(vectors: DataFrame, every: int, k: int) -> DataFrame:
    """node, packed, ids (the k + 1 smallest), asked: one row for each distinct vector."""
    once = vectors.select("vec_id", "packed").dropDuplicates()
    place = F.row_number().over(Window.partitionBy("packed").orderBy("vec_id"))  # limited in each task before anything travels
    held = once.withColumn("place", place).filter(F.col("place") <= k + 1).groupBy("packed").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    asked = vectors.filter(F.col("vec_id") % every == 0).select("packed").distinct().withColumn("asked", F.lit(True))
    return held.join(asked, "packed", "left").select(F.monotonically_increasing_id().alias("node"), "packed", "ids", F.coalesce("asked", F.lit(False)).alias("asked"))


def _sample(nodes: DataFrame, width: int, kind: str, k: int) -> dict[int, list[int]]:
    """The nearest nodes of a sample of the asked ones, by brute force: as many as hold k + 1 ids together."""
    chosen = nodes.filter("asked").orderBy(F.xxhash64("packed"), "node").limit(SAMPLE).select("node", "packed").toArrow()  # bounded
    names = chosen.column("node").to_pylist()
    if not names:
        return {}
    q = _matrix(chosen.column("packed"), width, kind)

    def run(batches):
        best = [(np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64)) for _ in names]
        for b in batches:
            if not b.num_rows:
                continue
            x, node, n = _matrix(b.column(1), width, kind), b.column(0).to_numpy(), b.column(2).to_numpy()
            for r in range(len(names)):
                d = ((x - q[r]) ** 2).sum(1)
                near = np.argpartition(d, min(k, len(d) - 1))[: k + 1]
                every = [np.concatenate(z) for z in zip(best[r], (node[near], d[near], n[near]))]
                order = np.argsort(every[1], kind="stable")[: k + 1]
                best[r] = tuple(z[order] for z in every)
        for name, (node, d, n) in zip(names, best):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(node), name)), pa.array(node), pa.array(d), pa.array(n)], ["node", "near", "d", "n"])

    found = nodes.select("node", "packed", F.size("ids").cast("long").alias("n")).mapInArrow(lambda b: released(run(b)), "node long, near long, d double, n long")
    nearest_first = F.row_number().over(Window.partitionBy("node").orderBy("d", "near"))
    out: dict[int, list[int]] = {}
    held: dict[int, int] = {}
    for r in found.withColumn("rank", nearest_first).filter(F.col("rank") <= k + 1).orderBy("node", "rank").collect():  # SAMPLE * (k + 1) rows
        if held.get(r["node"], 0) <= k:
            held[r["node"]] = held.get(r["node"], 0) + r["n"]
            out.setdefault(r["node"], []).append(r["near"])
    return out


def fit_reach(places: dict[tuple[int, int], int], neighbours: dict[int, list[int]], total: int, recall: float) -> tuple[int, int]:
    """(orderings, reach): the cheapest number of orderings, and the places on each side that hold the share of neighbours. places: by (ordering, node)."""
    pairs = [(a, b) for a, near in neighbours.items() for b in near if a != b]
    if not pairs:
        return 1, LEAST_REACH
    away = np.array([[abs(places[s, a] - places[s, b]) for a, b in pairs] for s in range(ORDERINGS)])
    options = []
    for n in range(1, ORDERINGS + 1):
        closest = np.sort(away[:n].min(0))
        reach = max(LEAST_REACH, int(closest[min(len(closest) - 1, int(np.ceil(recall * len(closest))) - 1)]))
        options.append((n * min(2 * reach + 1, total), n, reach))
    _, n, reach = min(options)
    return n, reach


def _orderings(nodes: DataFrame, width: int, kind: str, scale: np.ndarray, low: np.ndarray) -> DataFrame:
    """Packs of nodes in the order of each curve: ordering, pos (of the first), nodes, counts, ids, vecs, asked."""
    projections = _projections(width, ORDERINGS)

    def keys(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x = (_matrix(b.column(1), width, kind) - low) / scale
            for s, (a, shift) in enumerate(projections):
                cells = np.clip((((x @ a) / 8 + 0.5) + shift / 16) * (1 << BITS), 0, (1 << BITS) - 1)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, s, np.int32)), pa.array(hilbert_keys(cells, BITS)), *b.columns], ["ordering", "key", "node", "packed", "ids", "asked"])

    def packs(batches):
        task = TaskContext.get().partitionId()
        at: dict[int, int] = {}
        for b in batches:
            s = b.column(0).to_numpy()
            for a in range(0, len(s), BLOCK):
                for o in np.unique(s[a : a + BLOCK]):
                    t = pa.Table.from_batches([b.slice(a, BLOCK)]).filter(pa.array(s[a : a + BLOCK] == o)).combine_chunks()
                    ids = t.column("ids").combine_chunks()
                    blobs = [t.column("node").to_numpy().tobytes(), np.diff(ids.offsets.to_numpy()).astype(np.int16).tobytes(), ids.flatten().to_numpy().tobytes(), b"".join(t.column("packed").to_pylist()), np.packbits(t.column("asked").to_numpy()).tobytes()]
                    yield pa.RecordBatch.from_arrays([pa.array([int(o)], pa.int32()), pa.array([task], pa.int32()), pa.array([at.get(int(o), 0)], pa.int64()), pa.array([t.num_rows], pa.int64()), *(pa.array([x], pa.binary()) for x in blobs)], ["ordering", "task", "nth", "n", "nodes", "counts", "ids", "vecs", "asked"])
                    at[int(o)] = at.get(int(o), 0) + t.num_rows

    keyed = nodes.mapInArrow(lambda b: released(keys(b)), "ordering int, key long, node long, packed binary, ids array<long>, asked boolean")
    cut = settle(keyed.repartitionByRange("ordering", "key", "node").sortWithinPartitions("ordering", "key", "node").select("ordering", "node", "packed", "ids", "asked").mapInArrow(lambda b: released(packs(b)), "ordering int, task int, nth long, n long, nodes binary, counts binary, ids binary, vecs binary, asked binary"))
    counts = cut.groupBy("ordering", "task").agg(F.sum("n").alias("n"))
    before = counts.select("ordering", "task", (F.sum("n").over(Window.partitionBy("ordering").orderBy("task")) - F.col("n")).alias("before"))  # a row for each task and ordering
    return cut.join(F.broadcast(before), ["ordering", "task"]).withColumn("pos", F.col("before") + F.col("nth")).drop("task", "nth", "before")


def _places(packs: DataFrame, wanted: set[int]) -> dict[tuple[int, int], int]:
    """Places by (ordering, node) of a bounded set of nodes."""
    names = np.array(sorted(wanted), np.int64)

    def run(batches):
        for b in batches:
            for o, pos, nodes in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                node = np.frombuffer(nodes.as_buffer(), np.int64)
                at = np.flatnonzero(np.isin(node, names))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), o, np.int32)), pa.array(node[at]), pa.array(pos + at)], ["ordering", "node", "pos"])

    rows = packs.select("ordering", "pos", "nodes").mapInArrow(lambda b: released(run(b)), "ordering int, node long, pos long").collect()
    return {(r["ordering"], r["node"]): r["pos"] for r in rows}


def _windows(packs: DataFrame, width: int, kind: str, k: int, reach: int, total: int, queries: int) -> DataFrame:
    """FOUND rows: the k + 1 nearest ids of each asked node in each block that its windows cover."""

    def asked(batches):
        for b in batches:
            for o, pos, n, nodes, vecs, bits in zip(*(b.column(c).to_pylist() for c in range(3)), b.column(3), b.column(4), b.column(5)):
                at = np.flatnonzero(np.unpackbits(np.frombuffer(bits.as_buffer(), np.uint8))[:n])
                x = np.frombuffer(vecs.as_buffer(), kind).reshape(-1, width)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), o, np.int32)), pa.array(pos + at), pa.array(np.frombuffer(nodes.as_buffer(), np.int64)[at]), pa.array([x[i].tobytes() for i in at], pa.binary())], ["ordering", "pos", "node", "packed"])

    looks = packs.select("ordering", "pos", "n", "nodes", "vecs", "asked").mapInArrow(lambda b: released(asked(b)), "ordering int, pos long, node long, packed binary")
    looks = looks.withColumn("low", F.greatest(F.lit(0), F.col("pos") - reach)).withColumn("high", F.least(F.lit(total - 1), F.col("pos") + reach))
    chunks = max(1, -(-min(total, 2 * reach + BLOCK) * queries // (total * CHUNK)))
    covered = F.explode(F.sequence(F.floor(F.col("low") / BLOCK), F.floor(F.col("high") / BLOCK)))
    dealt = looks.withColumn("block", covered).withColumn("chunk", F.pmod(F.xxhash64("node"), F.lit(chunks)))
    lists = dealt.groupBy("ordering", "block", "chunk").agg(F.collect_list(F.struct("node", "packed", "low", "high")).alias("looks"))  # about CHUNK, and never more than a window's places
    first, last = F.floor(F.col("pos") / BLOCK), F.floor((F.col("pos") + F.col("n") - 1) / BLOCK)
    parts = packs.select("ordering", "pos", "counts", "ids", "vecs", F.explode(F.sequence(first, last)).alias("block"))

    def rank(batches):
        for b in batches:
            for looks, block, pos, counts, ids, vecs in zip(b.column(0), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3), b.column(4), b.column(5)):
                count = np.frombuffer(counts.as_buffer(), np.int16).astype(np.int64)
                x = _matrix(vecs.as_buffer(), width, kind)
                place = pos + np.arange(len(x))
                mine = (place >= block * BLOCK) & (place < (block + 1) * BLOCK)
                held = np.flatnonzero(mine)
                x, place = x[held], place[held]
                owner = np.repeat(np.arange(len(count)), count)
                flat = np.frombuffer(ids.as_buffer(), np.int64)[mine[owner]]
                owner = np.searchsorted(held, owner[mine[owner]])
                begin = np.searchsorted(owner, np.arange(len(x) + 1))
                node = looks.values.field("node").to_numpy()
                q = _matrix(looks.values.field("packed"), width, kind)
                low, high = looks.values.field("low").to_numpy(), looks.values.field("high").to_numpy()
                q2, x2 = (q**2).sum(1), (x**2).sum(1)
                d2 = q2[:, None] + x2[None] - 2 * q @ x.T
                d2[(place[None] < low[:, None]) | (place[None] > high[:, None])] = np.inf
                slack = 1e-9 * (1 + q2 + x2.max(initial=0))
                rows = [[], [], []]
                most = min(k, len(x) - 1)
                for r, limit in enumerate(np.partition(d2, most, axis=1)[:, most] + slack if len(x) else []):
                    near = np.flatnonzero((d2[r] <= limit) & np.isfinite(d2[r]))
                    which = np.concatenate([np.arange(begin[i], begin[i + 1]) for i in near]) if len(near) else np.zeros(0, np.int64)
                    got, d = _best(None, q[r], flat[which], x[owner[which]], k + 1)
                    rows[0] += [int(node[r])] * len(got)
                    rows[1] += got.tolist()
                    rows[2] += d.tolist()
                yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int64()), pa.array(rows[1], pa.int64()), pa.array(rows[2], pa.float64())], ["node", "vec_id", "score"])

    met = lists.join(parts, ["ordering", "block"]).select("looks", "block", "pos", "counts", "ids", "vecs")
    return met.mapInArrow(lambda b: released(rank(b)), FOUND)


def nearest(rows: DataFrame, every: int = 100, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding", recall: float = 0.97) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of the other vectors, for each whose id is divisible by ``every``.

    Euclidean distance in doubles on the original vectors; ties go to the smaller id. Vectors that are null, empty,
    zero or hold null or non-finite components take no part, nor do rows without an id; vectors of another width than
    the commonest (ties: the larger) take no part either. Rows that repeat an id are one candidate at its nearest
    vector; a query id on several vectors asks with the one whose bytes come first. Fewer candidates give shorter
    lists, an empty table none. ``recall`` is the share of the sample's neighbours that the windows must hold.
    """
    spark, kind = rows.sparkSession, _kind(rows, vec_col)
    vectors = settle(valid_vectors(rows, id_col, vec_col))
    shape = vectors.groupBy("width").count().orderBy(F.desc("count"), F.desc("width")).first()
    if shape is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    width = shape["width"]
    vectors = vectors.filter(F.col("width") == width)
    nodes = settle(_nodes(vectors, every, k))
    neighbours = _sample(nodes, width, kind, k)

    def moments(batches):
        n, s, ss = 0, np.zeros(width), np.zeros(width)
        for b in batches:
            if b.num_rows:
                x = _matrix(b.column(0), width, kind)
                n, s, ss = n + len(x), s + x.sum(0), ss + (x**2).sum(0)
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([s.tobytes()], pa.binary()), pa.array([ss.tobytes()], pa.binary())], ["n", "s", "ss"])

    parts = nodes.select("packed").mapInArrow(lambda b: released(moments(b)), "n long, s binary, ss binary").collect()  # a row for each task
    total = sum(r["n"] for r in parts)
    s, ss = (sum(np.frombuffer(r[c], np.float64) for r in parts) / total for c in ("s", "ss"))
    scale = np.sqrt(np.maximum(ss - s**2, 1e-300)) + 1e-12
    packs = _orderings(nodes, width, kind, scale, s)
    used, reach = fit_reach(_places(packs, {*neighbours, *(b for near in neighbours.values() for b in near)}), neighbours, total, recall)
    queries = nodes.filter("asked").count()
    found = _windows(packs.filter(F.col("ordering") < used), width, kind, k, reach, total, queries)
    best = found.groupBy("node", "vec_id").agg(F.min("score").alias("score"))
    place = F.row_number().over(Window.partitionBy("node").orderBy("score", "vec_id"))
    lists = best.withColumn("place", place).filter(F.col("place") <= k + 1).groupBy("node").agg(F.array_sort(F.collect_list(F.struct("score", "vec_id"))).alias("near"))
    asked = vectors.filter(F.col("vec_id") % every == 0).groupBy(F.col("vec_id").alias("query_id")).agg(F.min("packed").alias("packed"))
    named = asked.join(nodes.filter("asked").select("node", "packed"), "packed").select("query_id", "node")
    own = F.filter("near", lambda x: x["vec_id"] != F.col("query_id"))
    out = named.join(lists, "node").select("query_id", F.posexplode(F.slice(own, 1, k)).alias("at", "hit"))
    return out.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.vec_id").alias("vec_id"), F.col("hit.score").alias("score"))
