"""The pipeline and the contract queries on the smallest tables."""

import os

import duckdb
import pytest

import corpus_pipeline
from evoshape.llm import queries

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = docs.columns
    rows = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF).cache()
        rows[name] = docs.collect()
        if name != "packing":
            assert docs.columns == names
    assert len(rows["quality"]) >= len(rows["exact_dedup"]) >= len(rows["near_dedup"]) == len(rows["pii"]) > 0
    texts = {r["text"].lower() for r in rows["quality"]}
    assert len(rows["exact_dedup"]) == len(texts)
    packed = {r["doc_id"] for r in rows["packing"]}
    assert packed == {r["doc_id"] for r in rows["pii"]}
    assert corpus_pipeline.run(spark, SF).count() == len(rows["packing"])


def test_stages_equal_brute_force(spark):
    """Each stage against a plain version of it on its own input."""
    import re
    import zlib

    import numpy as np
    import pyarrow as pa
    from evoshape import _tokenizer_assets
    from tokenizers import Tokenizer

    from evoshape.llm import pii, quality
    from evoshape.llm.textops import utf8

    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    docs, kept = spark.read.parquet(f"{SF}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        kept[name, "in"] = [tuple(r) for r in docs.select("doc_id", "text").collect()]
        docs = corpus_pipeline.settle(stage(spark, docs, SF))
        kept[name] = docs.collect()
    ids = lambda name: sorted(r["doc_id"] for r in kept[name])

    # quality: rules applied one by one in Python, to a model of the same labels
    rows = kept["quality", "in"]
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect() if r["quality"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5}
    x = {i: quality.text_statistics(*utf8(pa.array([t])))[0] for i, t in rows}
    learn = sorted(i for i in labels if i in x)
    model = quality.fit_rules(np.stack([x[i] for i in learn]), np.array([labels[i] for i in learn], float))

    def score(v):
        z = model.bias + sum(w for rule, w in model.rules if all((v[f] > cut) == above for f, above, cut in rule))
        return 1 / (1 + np.exp(-z))

    assert ids("quality") == sorted(i for i, _ in rows if score(x[i]) >= 0.3)

    # exact copies: the largest id of each lowered text
    best = {}
    for i, t in kept["exact_dedup", "in"]:
        key = (t or "").translate(lower)
        best[key] = max(best.get(key, i), i)
    assert ids("exact_dedup") == sorted(best.values())

    # near copies: the least id of each component of all pairs
    rows = sorted(kept["near_dedup", "in"])
    word = re.compile(r"[^\x20\x09-\x0D]+")
    sets = []
    for _, t in rows:
        w = word.findall((t or "").translate(lower))
        sets.append({tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    up = list(range(len(rows)))

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                u, v = sorted((find(a), find(b)))
                up[v] = u
    assert ids("near_dedup") == [rows[k][0] for k in range(len(rows)) if find(k) == k]

    # personal data: spans replaced from the right, one at a time
    field, after = pii.default_field(), {r["doc_id"]: r["text"] for r in kept["pii"]}
    for i, t in kept["pii", "in"]:
        base = pii.base_spans(t)
        spans = sorted({*base, *pii.added_spans(t, base, field)}, key=lambda s: (s[1], -s[2]))
        apart = [s for k, s in enumerate(spans) if all(s[1] >= q[2] for q in spans[:k])]
        want = t
        for kind, a, b in reversed(apart):
            b = max(q[2] for q in spans if a <= q[1] < b or q[1:] == (a, b))
            want = want[:a] + f"<{kind}>" + want[b:]
        assert after[i] == want

    # packing: every id once, sequences within bounds
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.no_truncation()
    pieces, seqs = {}, {}
    for r in kept["packing"]:
        pieces.setdefault(r["doc_id"], []).append((r["start"], r["length"], r["ids_crc32"]))
        seqs.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for i, text in kept["packing", "in"]:
        want, at = t.encode(text, add_special_tokens=False).ids + [0], 0
        for start, length, crc in sorted(pieces[i]):
            assert start == at and crc == zlib.crc32(np.array(want[at : at + length], "<u4").tobytes())
            at += length
        assert at == len(want)
    for parts in seqs.values():
        ends = np.cumsum([n for _, n in sorted(parts)])
        assert [o for o, _ in sorted(parts)] == [0, *ends[:-1]] and ends[-1] <= 1024


def test_stages_on_odd_rows(spark):
    """Null and empty texts, null ids, repeated rows, a long text and clashing columns; and an empty table."""
    long = " ".join(f"w{k % 700}" for k in range(30_000))
    rows = [(None, "a text without an id " * 6), (None, None), (1, ""), (2, "same words here " * 9), (2, "same words here " * 9), (3, "SAME words here " * 9), (4, long), (4, long + " end"), (5, "call (555) 123-4567 or bob.1@mail2.example.com " + "now " * 40)]
    names = ["row", "id", "sha", "node", "bucket", "shard", "slot", "copies", "block", "score"]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{n} string" for n in names)
    odd = spark.createDataFrame([(i, t, "en", "s", 1, *names) for i, t in rows], schema)
    for docs in (odd, odd.limit(0)):
        for name, stage in corpus_pipeline.STAGES:
            docs = corpus_pipeline.settle(stage(spark, docs, SF))
            if name != "packing":
                assert docs.columns == odd.columns
            if name == "exact_dedup":
                ids = [r["doc_id"] for r in docs.collect()]
                assert len(ids) == len(set(ids)) + max(0, ids.count(4) - 1) + max(0, ids.count(None) - 1)
        assert "sequence_id" in docs.columns


@pytest.mark.parametrize("name", sorted(queries.ORACLE))
def test_sql(spark, name):
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"create view {f[:-8]} as select * from read_parquet('{SF}/{f}')")
    want = c.sql(queries.ORACLE[name])
    df = queries.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(x) for x in cols]
    assert sorted(map(str, (tuple(r[x] for x in cols) for r in df.collect()))) == sorted(map(str, (tuple(r[k] for k in at) for r in want.fetchall())))
