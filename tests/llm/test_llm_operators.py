"""Operators against brute force, the libraries and edge cases on small tables."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from evoshape.llm import bpe, exact_dedup, jaccard_join, nearest, packing, pii, quality, sharding, substring_dedup, suffix_automaton, url_filter
from evoshape.llm.textops import utf8

_tokenizer_assets = pytest.importorskip("evoshape._tokenizer_assets")
WORDS, BYTES = _tokenizer_assets.path("word_bpe_49k.json"), _tokenizer_assets.path("byte_bpe_50k.json")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ODD = [
    None, "", " \t\n", "Hello, hello world!  It's 3 x² ½", "<|endoftext|>tail <|startoftext|> There", "naïve ΣΊΣΥΦΟΣ 漢字 kanji ２３ é", "lead\n\n\ttabs  \r\n x1234 I'LL we've", "İstanbul \x1c\x1d \x85 \xa0 👩‍👩‍👧",
    "a" * 3000, "HELLO, hello world!  it's 3 X² ½", "word " * 60, "word " * 60 + "tail",
]


def docs(spark, texts, **more):
    """Extra columns clash with names that operators use."""
    rows = [(k, t, "en", "x", 5, "clash", 1, "clash") for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int, bucket string, node int, row string")


def prose(n, seed=0, vocab=60):
    r = np.random.default_rng(seed)
    return [" ".join(f"w{x}" for x in r.integers(0, vocab, int(r.integers(0, 90)))) for _ in range(n)]


EMPTY = "doc_id long, text string, lang string, source string, n_chars int"


# -- 1 and 5: tokens -------------------------------------------------------------------------------


def test_bpe_equals_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(WORDS)
    texts = ODD + prose(20)
    got = {r["doc_id"]: r for r in bpe.token_digests(docs(spark, texts), WORDS).collect()}
    for k, text in enumerate(texts):
        ids = t.encode(text or "", add_special_tokens=False).ids
        assert got[k]["n_tokens"] == len(ids)
        assert got[k]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[k]["decoded_sha256"] == hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()


@pytest.mark.parametrize("path", [WORDS, BYTES])
def test_encode_and_decode(spark, path):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    enc = bpe.encode_documents(docs(spark, ODD), path)
    rows = {r["doc_id"]: r["ids"] for r in enc.collect()}
    assert all(rows[k] == t.encode(x or "", add_special_tokens=False).ids for k, x in enumerate(ODD))
    back = {r["doc_id"]: r["text"] for r in bpe.decode_ids(enc, path).collect()}
    assert all(back[k] == t.decode(rows[k], skip_special_tokens=False) for k in rows)
    if path == BYTES:
        assert all(back[k] == (x or "") for k, x in enumerate(ODD))


def test_other_vocabularies_are_refused(tmp_path):
    import json

    for path, change in ((WORDS, {"normalizer": None}), (WORDS, {"decoder": {"type": "ByteLevel"}}), (BYTES, {"normalizer": {"type": "Lowercase"}}), (BYTES, {"pre_tokenizer": {"type": "Whitespace"}}), (BYTES, {"decoder": None})):
        spec = json.load(open(path, encoding="utf-8"))
        bpe.family(spec)
        with pytest.raises(ValueError):
            bpe.family(spec | change)
    with pytest.raises(ValueError):
        bpe._digest_memo(BYTES)
    with pytest.raises(ValueError):
        list(bpe.ordinary_ids(WORDS, ["a"]))


def test_packing(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(BYTES)
    texts = ODD + prose(60, 1) + ["long " * 5000]
    rows = packing.pack_documents(docs(spark, texts), BYTES).collect()
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r["doc_id"]].append(r)
        by_seq[r["sequence_id"]].append(r)
    for k, text in enumerate(texts):
        ids = t.encode(text or "", add_special_tokens=False).ids + [0]
        at = 0
        for r in sorted(by_doc[k], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids)
            assert r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], "<u4").tobytes())
            at += r["length"]
        assert at == len(ids)
    total = used = 0
    for seq in by_seq.values():
        at = 0
        for r in sorted(seq, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 1024
        used += at
        total += at if at & (at - 1) == 0 else 1024
    assert used / total > 0.9
    out = packing.sequences(docs(spark, texts), BYTES).collect()
    assert all(len(r["ids"]) == 1024 or r["n_tokens"] & (r["n_tokens"] - 1) == 0 for r in out) and sum(r["n_tokens"] for r in out) == used
    assert packing.pack_documents(spark.createDataFrame([], EMPTY), BYTES).count() == 0


def test_differencing_is_even():
    r = np.random.default_rng(0)
    sizes = r.integers(1, 257, 800)
    w = packing.pack(sizes)
    sums = np.bincount(w, sizes)
    assert sums.max() <= 1024 and sizes.sum() / (len(sums) * 1024) > 0.97
    assert packing.pack(np.array([1024, 1024, 1])).tolist() in ([0, 1, 2], [1, 0, 2], [2, 1, 0], [0, 2, 1], [1, 2, 0], [2, 0, 1])


def test_differencing_is_bounded():
    """Many equal pieces at once need no more than some words for each."""
    import tracemalloc

    tracemalloc.start()
    w = packing.differencing(np.full(6000, 256), 1500)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.bincount(w).tolist() == [4] * 1500 and most < 40_000_000


def test_packing_of_repeated_rows(spark):
    """One document on every row: its pieces are dealt to blocks by row."""
    d = spark.range(3000).select(F.lit(5).alias("doc_id"), F.lit("some words of one document").alias("text"))
    rows = packing.pack_documents(d, BYTES).collect()
    assert len(rows) == 3000 and len({r["sequence_id"] >> 32 for r in rows}) > 1
    assert len({(r["sequence_id"], r["offset"]) for r in rows}) == 3000


# -- 2: repeated passages --------------------------------------------------------------------------


def brute_windows(texts, k=20):
    seen, out = set(), {}
    for i, t in enumerate(texts):
        w = (t or "").encode().split()
        gone = [False] * len(w)
        for s in range(len(w) - k + 1):
            key = tuple(w[s : s + k])
            if key in seen:
                gone[s : s + k] = [True] * k
            seen.add(key)
        out[i] = (len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone) if not g)).hexdigest())
    return out


def test_substring_dedup(spark):
    r = np.random.default_rng(2)
    base = prose(40, 3, vocab=5000)
    shared = [" ".join(f"s{p}_{x}" for x in range(30 + 7 * p)) for p in range(4)]
    texts = [f"{a} {shared[int(r.integers(0, 4))]} {b}" for a, b in zip(base, prose(40, 4, vocab=5000))] + ODD + [base[5], base[5], "x " * 50]
    got = {x["doc_id"]: (x["n_words"], x["n_removed"], x["kept_sha256"]) for x in substring_dedup.removed_windows(docs(spark, texts)).collect()}
    assert got == brute_windows(texts)
    assert substring_dedup.removed_windows(spark.createDataFrame([], EMPTY)).count() == 0


def test_automaton():
    r = np.random.default_rng(1)
    for _ in range(20):
        refs = [r.integers(0, 3, int(r.integers(1, 20))).tolist() for _ in range(3)]
        a = suffix_automaton.SuffixAutomaton()
        for s in refs:
            a.add(s)
        text = r.integers(0, 3, 25).tolist()
        held = {tuple(s[i:j]) for s in refs for i in range(len(s)) for j in range(i + 1, len(s) + 1)}
        want = [max(n for n in range(e + 2) if n == 0 or tuple(text[e + 1 - n : e + 1]) in held) for e in range(len(text))]
        assert a.matching(text) == want


@pytest.mark.parametrize("k", [1, 3, 4])
def test_first_occurrences(k):
    """The growing automaton alone finds every window that starts earlier, over documents and within one."""
    r = np.random.default_rng(8)
    for _ in range(30):
        seqs = [r.integers(0, 3, int(r.integers(1, 30))).tolist() for _ in range(5)]
        a, seen = suffix_automaton.FirstOccurrences(), {}
        for doc, s in enumerate(seqs):
            got = a.scan(s, doc, 0, k)
            want = [e for e in range(k, len(s) + 1) if seen.setdefault(tuple(s[e - k : e]), (doc, e)) != (doc, e)]
            assert got == want
        again = suffix_automaton.FirstOccurrences()
        assert again.scan(seqs[0], 0, 0, k) == again.scan(seqs[0], 0, 0, k)  # a repeated row does not repeat itself


def test_substring_dedup_across_blocks(spark):
    """One document for each partition: no block sees two, so all comes from the shards' automata."""
    passage = " ".join(f"p{x}" for x in range(50))
    texts = [f"{' '.join(f'a{k}_{x}' for x in range(30))} {passage} tail{k}" for k in range(8)]
    rows = substring_dedup.removed_windows(docs(spark, texts).repartition(8, "doc_id")).collect()
    assert {x["doc_id"]: (x["n_words"], x["n_removed"], x["kept_sha256"]) for x in rows} == brute_windows(texts)


def test_reference_spans(spark):
    passage = " ".join(f"p{k}" for k in range(25))
    ref = spark.createDataFrame([(1, passage), (2, None)], "item_id long, text string")
    rows = suffix_automaton.remove_reference_spans(docs(spark, [f"a b {passage} c", passage[:40], None]), ref, at_least=20).collect()
    assert rows[0]["text"] == "a b c" and [tuple(s) for s in rows[0]["spans"]] == [(2, 27)]
    assert rows[1]["spans"] == [] and rows[2]["n_words"] == 0
    with pytest.raises(ValueError):
        suffix_automaton.remove_reference_spans(docs(spark, ["a"]), ref, shard_words=5, most_shards=1)


# -- 3: quality ------------------------------------------------------------------------------------


def test_quality(spark):
    good = [f"The {' '.join(f'w{x}' for x in np.random.default_rng(k).integers(0, 900, 60))}." for k in range(160)]
    bad = [("spam " * 60) if k % 2 else " ".join(f"W{x}!!" for x in range(60)) for k in range(160)]
    texts = good + bad + [None, ""]
    labels = spark.createDataFrame([(k, int(k < 160), 0) for k in range(320)] + [(None, 1, 0), (5, None, 0)], "doc_id long, quality int, toxic int")
    d = docs(spark, texts)
    rows = quality.score_documents(d, labels).collect()
    assert len(rows) == len(texts) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    out = [r for r in rows if r["held_out"] and r["doc_id"] < 320]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    assert np.mean([(r["score"] >= 0.5) == (r["doc_id"] < 160) for r in out]) > 0.95
    kept = quality.keep_good(d, labels)
    assert kept.columns == d.columns and {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r in rows if r["predicted"]}
    none = quality.score_documents(d, labels.limit(0)).collect()
    assert len({r["score"] for r in none}) == 1
    assert quality.score_documents(d.limit(0), labels).count() == 0


def test_compiled_rules_equal_plain_evaluation(spark):
    r = np.random.default_rng(30)
    x = r.random((600, len(quality.STATS)))
    y = ((x[:, 0] > 0.4) & (x[:, 3] < 0.7) | (x[:, 5] > 0.9)).astype(float)
    model = quality.fit_rules(x, y)
    rows = spark.createDataFrame([(k, *map(float, v)) for k, v in enumerate(x)], "k int, " + ", ".join(f"{s} double" for s in quality.STATS))
    got = {q["k"]: q["score"] for q in rows.select("k", model.column().alias("score")).collect()}
    want = [1 / (1 + np.exp(-(model.bias + sum(w for rule, w in model.rules if all((v[f] > cut) == above for f, above, cut in rule))))) for v in x]
    assert len(model.rules) > 3 and np.allclose([got[k] for k in range(len(x))], want) and np.allclose(model.score(x), want)
    assert np.mean((np.array(want) >= 0.5) == (y > 0)) > 0.95


# -- 4: shards -------------------------------------------------------------------------------------


def test_sharding(spark):
    texts = prose(200, 5) + ODD + ["same copy"] * 40
    rows = sharding.shard_rows(docs(spark, texts), 6).collect()
    assert len(rows) == len(texts)
    place, load, slots = {}, defaultdict(int), defaultdict(list)
    for r in rows:
        t = texts[r["doc_id"]] or ""
        assert r["size"] == len(t.encode()) + 8 and r["text_crc32"] == zlib.crc32(t.encode())
        assert place.setdefault(t, r["shard"]) == r["shard"]
        load[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(load.values()) <= 1.1 * min(load.values()) and len(load) == 6
    assert sharding.shard_rows(spark.createDataFrame([], EMPTY), 6).count() == 0


def test_longest_first():
    placed = sharding.longest_first([(7, 1), (6, 2), (5, 3), (4, 4), (2, 5)], 2)
    assert placed == {1: 0, 2: 1, 3: 1, 4: 0, 5: 0}


def test_schedule_is_longest_first():
    """The histogram gives the loads of the plain heap, also where one size has very many groups."""
    r = np.random.default_rng(21)
    for n_shards in (1, 3, 24):
        sizes = np.concatenate([r.integers(1, 50, 300), r.integers(1, 10**6, 40), np.full(1234, 17), np.full(200, 8)]).tolist()
        placed = sharding.longest_first([(x, k) for k, x in enumerate(sizes)], n_shards)
        want = defaultdict(int)
        for k, s in placed.items():
            want[s, sizes[k]] += 1
        hist = defaultdict(int)
        for x in sizes:
            hist[x] += 1
        got = {(s, x): c for x, shares in sharding.schedule(list(hist.items()), n_shards).items() for s, c in shares}
        assert got == want


def test_shards_are_those_of_the_schedule(spark):
    texts = prose(150, 6) + ["of one size"] * 30 + [f"of size {k:02d}" for k in range(60)] + ["big " * 900]
    rows = sharding.shard_rows(docs(spark, texts), 5).collect()
    size, load = defaultdict(int), defaultdict(int)
    for t in texts:
        size[t] += len(t) + 8
    for r in rows:
        load[r["shard"]] += r["size"]
    want = defaultdict(int)
    keys = sorted(size)
    for k, s in sharding.longest_first([(size[t], k) for k, t in enumerate(keys)], 5).items():
        want[s] += size[keys[k]]
    assert load == want


def test_write_shards(spark, tmp_path):
    """Columns named shard and slot, repeated rows, null ids and texts."""
    rows = [(1, "a", 7, "s"), (1, "a", 7, "s"), (1, "a", 8, "s"), (None, None, 1, "t"), (2, "", 2, None), (3, "x" * 50, 3, "u")]
    d = spark.createDataFrame(rows, "doc_id long, text string, shard int, slot string")
    sharding.write_shards(d, f"file://{tmp_path}/out", 2)
    got = spark.read.parquet(f"file://{tmp_path}/out").collect()
    key = lambda r: tuple((x is None, str(x)) for x in r)
    assert sorted(((r["doc_id"], r["text"], r["docs_shard"], r["docs_slot"]) for r in got), key=key) == sorted(rows, key=key)
    for s in {r["shard"] for r in got}:
        slots = sorted(r["slot"] for r in got if r["shard"] == s)
        assert slots == list(range(len(slots)))


# -- 6: urls ---------------------------------------------------------------------------------------


def test_urls(spark):
    urls = [None, "", "nothing", "http://EXAMPLE.com/en/5", "https://a.example.com/en/71?x", "http://b.net/de/8", "http://x.example.net/de/81#y", "http://notcom/en/", "ftp://h.org?/es/", "http://H.ORG/es/1", "a://b://c"]
    urls += [f"http://site.test/bad/{k}" for k in range(30)] + [f"http://site.test/good/{k}" for k in range(30)] + ["http://site.test/bad/x9", "http://site.test/good/x9"]
    pages = spark.createDataFrame([(k, u, None) for k, u in enumerate(urls)], "page_id long, url string, host string")
    rules = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]
    r = {x["page_id"]: x for x in url_filter.judge(pages, rules).collect()}
    assert [(r[k]["host"], r[k]["path"], r[k]["rule"], r[k]["verdict"]) for k in range(11)] == [
        ("", "", None, "allow"), ("", "", None, "allow"), ("", "", None, "allow"), ("example.com", "/en/5", "com/en/", "block"), ("a.example.com", "/en/71", "example.com/en/7", "allow"),
        ("b.net", "/de/8", "net/de/", "allow"), ("x.example.net", "/de/81", "example.net/de/8", "block"), ("notcom", "/en/", None, "allow"), ("h.org", "", None, "allow"), ("h.org", "/es/1", "org/es/", "block"), ("b:", "//c", None, "allow"),
    ]
    labels = spark.createDataFrame([(k, int(k < 41)) for k in range(11, 71)], "page_id long, bad int")
    got = {x["page_id"]: x["verdict"] for x in url_filter.judge(pages, [], labels).collect()}
    assert got[11] == "block" and got[45] == "allow"
    assert url_filter.judge(pages.limit(0), rules).count() == 0


def test_labels_reach_unlabelled_templates(spark):
    """By rules alone: an unlabelled branch goes by its similar siblings, one beside a contradicting sibling by the host, and a host without labels stays."""
    urls = [f"http://a.org/es/{k}" for k in range(40)] + ["http://a.org/fr/7", "http://a.org/", "http://b.test/es/7"]
    urls += [f"http://c.org/es/{k}" for k in range(20)] + [f"http://c.org/ok/{k}" for k in range(60)] + ["http://c.org/fr/7", "http://c.org/es7"]
    pages = spark.createDataFrame([(k, u) for k, u in enumerate(urls)], "page_id long, url string")
    rules = [("org", "/es/", "block"), ("org", "/ok/", "allow")]
    got = {urls[r["page_id"]]: (r["rule"], r["verdict"]) for r in url_filter.judge(pages, rules).collect()}
    assert got["http://a.org/fr/7"] == got["http://a.org/"] == (None, "block")
    assert got["http://b.test/es/7"] == got["http://c.org/fr/7"] == got["http://c.org/es7"] == (None, "allow")
    assert got["http://c.org/es/3"] == ("org/es/", "block")


# -- 7: personal data ------------------------------------------------------------------------------


def brute_base(t):
    t = t or ""
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
    digits = lambda s: [int(c) for c in s if c.isdigit()]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = digits(m[0])
        if 16 <= len(d) <= 19 and sum(x if k % 2 == 0 else sum(divmod(2 * x, 10)) for k, x in enumerate(reversed(d))) % 10 == 0:
            out.append(("card", m.start(), m.end()))
    return out + [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(digits(m[0])) <= 15]


def test_pii(spark):
    r = np.random.default_rng(9)
    alphabet = list("ab@..--+%_ 0123456789()é\n")
    texts = ODD + ["".join(r.choice(alphabet, 120)) for _ in range(200)]
    texts += ["mail bob.1@mail2.example.com or 10.0.0.256 and 10.0.0.25.", "card 4111 1111 1111 1111, call +1 (555) 010-9999 now", "call (555) 123-4567 today", "+1 (269) 555-3296 4524132264652876 on"]
    rows = {x["doc_id"]: x for x in pii.find_spans(docs(spark, texts)).collect()}
    for k, t in enumerate(texts):
        base = brute_base(t)
        assert rows[k]["base_sha256"] == hashlib.sha256(",".join(f"{a}:{b}:{c}" for a, b, c in base).encode()).hexdigest()
        assert [rows[k][f"n_{x}"] for x in pii.KINDS] == [sum(b[0] == x for b in base) for x in pii.KINDS]
        assert {f"{a}:{b}:{c}" for a, b, c in base} <= set(rows[k]["spans"].split(","))
    assert "phone:5:19" in rows[len(texts) - 2]["spans"] and "phone:0:17,card:18:34" not in rows[len(texts) - 2]["spans"]
    hidden = {x["doc_id"]: x["text"] for x in pii.mask(docs(spark, texts)).collect()}
    assert hidden[0] is None and hidden[len(texts) - 4] == "mail <email> or 10.0.0.256 and <ip>." and "<card>" in hidden[len(texts) - 3] and "<phone>" in hidden[len(texts) - 3]


def test_chain_field_held_out():
    table = pii.training_table(150, seed=1234)
    got = pii.default_field().decode([w for w, _ in table])
    right = [pii.LABELS[a] == b for y, (_, want) in zip(got, table) for a, b in zip(y, want)]
    assert np.mean(right) > 0.98


def test_decoding_equals_exhaustive_search():
    """Viterbi against all label sequences of short runs, for a field with random weights."""
    from itertools import product

    r = np.random.default_rng(4)
    field = pii.ChainField()
    field.unary, field.trans = r.normal(size=field.unary.shape), r.normal(size=field.trans.shape)
    runs = [["a1", "b@c"], ["x", "12", "y"], ["9", "8", "7", "word"], ["+1"]]
    for run, y in zip(runs, field.decode(runs)):
        score = field.unary[pii._position_features(run)].sum(1)
        allowed = [range(len(pii.LABELS)) if any(c.isdigit() or c == "@" for c in w) else [0] for w in run]
        value = lambda seq: sum(score[t, a] for t, a in enumerate(seq)) + sum(field.trans[a, b] for a, b in zip(seq, seq[1:]))
        assert tuple(y) == max(product(*allowed), key=value)


def test_added_spans_held_out():
    """Precision and recall of whole spans that no base pattern finds, on held-out lines."""
    right = found = there = 0
    for words, labels in pii.training_table(800, seed=4321):
        text = " ".join(words)
        starts = np.cumsum([0] + [len(w) + 1 for w in words])
        base = pii.base_spans(text)
        want, k = [], 0
        while k < len(words):
            n = k
            while n + 1 < len(words) and labels[n + 1] == labels[k]:
                n += 1
            if labels[k] != "O":
                want.append((labels[k], int(starts[k]), int(starts[n] + len(words[n]))))
            k = n + 1
        want = [x for x in want if not any(x[1] < b[2] and b[1] < x[2] for b in base)]
        got = pii.added_spans(text, base, pii.default_field())
        right += sum(any(g[0] == x[0] and x[1] <= g[1] and g[2] <= x[2] for x in want) for g in got)
        found, there = found + len(got), there + len(want)
    assert there > 200 and right / found > 0.97 and right / there > 0.9


def test_secrets_and_mistyped_cards(spark):
    texts = ['set token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" there', "number 9807915762804491 was his", "commit 04dbebab91ab85687d33eeaaf9ac699e1188f962 fixed it", "in 2024 there were 31,415 of 27 kinds"]
    rows = {x["doc_id"]: x for x in pii.find_spans(docs(spark, texts)).collect()}
    assert rows[0]["secrets"] == "secret:13:53" and rows[0]["n_spans"] == 1 and rows[1]["spans"] == "card:7:23"
    assert rows[2]["n_spans"] == rows[3]["n_spans"] == 0
    hidden = {x["doc_id"]: x["text"] for x in pii.mask(docs(spark, texts)).collect()}
    assert hidden[0] == 'set token = "<secret>" there' and hidden[1] == "number <card> was his" and hidden[3] == texts[3]


# -- 8: exact copies -------------------------------------------------------------------------------


def test_exact_dedup(spark):
    texts = ODD + ["Copy A", "copy a", "COPY A ", "copy a"] + ["É", "é"]
    rows = {x["doc_id"]: x for x in exact_dedup.duplicate_groups(docs(spark, texts)).collect()}
    groups = defaultdict(list)
    for k, t in enumerate(texts):
        groups[(t or "").translate(LOWER)].append(k)
    for t, ids in groups.items():
        for k in ids:
            assert (rows[k]["keep_id"], rows[k]["group_size"], rows[k]["kept"]) == (max(ids), len(ids), k == max(ids))
            assert rows[k]["text_sha256"] == hashlib.sha256(t.encode()).hexdigest()
    d = docs(spark, texts)
    kept = exact_dedup.deduplicate(d.union(d))
    assert kept.columns == d.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(max(g) for g in groups.values())
    assert exact_dedup.duplicate_groups(spark.createDataFrame([], EMPTY)).count() == 0


@pytest.mark.parametrize("bits", [0, 1])
def test_equal_fingerprints_are_compared(spark, bits):
    """Fingerprints of one value or two: the comparison of chunks alone tells texts of one length apart."""
    long = "x" * 150_000
    texts = [None, "", "ab", "AB", "ba", "bb", "ab", long + "a", long + "b", "a" + long, long + "A"] * 2

    def weak(raw, off):
        return np.array([int(raw[a]) & bits if b > a else 0 for a, b in zip(off[:-1], off[1:])], np.int64)

    rows = {x["doc_id"]: x for x in exact_dedup.duplicate_groups(docs(spark, texts), fingerprint=weak).collect()}
    groups = defaultdict(list)
    for k, t in enumerate(texts):
        groups[(t or "").translate(LOWER)].append(k)
    assert {k: (r["keep_id"], r["group_size"]) for k, r in rows.items()} == {k: (max(g), len(g)) for g in groups.values() for k in g}


def test_fingerprint_of_a_huge_text_needs_little_memory():
    import tracemalloc

    raw = np.full(30_000_000, 97, np.uint8)
    tracemalloc.start()
    exact_dedup.fingerprints(raw, np.array([0, len(raw)]))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < len(raw) * 3


def test_deduplicate_keeps_clashing_columns(spark):
    d = spark.createDataFrame([(1, "a", 5, {"k": 1}), (1, "a", 4, {"k": 2}), (2, "B", 6, {}), (None, None, 7, None)], "doc_id long, text string, id int, sha map<string,int>").withColumnRenamed("id", "copies")
    out = exact_dedup.deduplicate(d)
    assert out.columns == d.columns and sorted((r["doc_id"] or 0, r["copies"]) for r in out.collect()) == [(0, 7), (1, 4), (2, 6)]


def test_fingerprints_combine():
    text = bytes(np.random.default_rng(0).integers(0, 256, 20_000, dtype=np.uint8))
    raw = np.frombuffer(text, np.uint8)
    whole = int(exact_dedup.fingerprints(raw, np.array([0, len(raw)]))[0])
    for r, base in enumerate(exact_dedup.BASES):
        h = (0, 0)
        for s in range(0, len(text), 777):
            part = text[s : s + 777]
            h = exact_dedup.combine(h, (sum((b + 1) * pow(base, k, exact_dedup.PRIME) for k, b in enumerate(part)) % exact_dedup.PRIME, len(part)), base)
        assert (whole >> 31 if r == 0 else whole & ((1 << 31) - 1)) == h[0]
    many = utf8(pa.array([None, "", "a", "b" * 9000, "a"]))
    f = exact_dedup.fingerprints(*many)
    assert f[0] == f[1] and f[2] == f[4] != f[3]


# -- 9: near copies --------------------------------------------------------------------------------


def brute_components(texts, k=5):
    sets = []
    for t in texts:
        w = WORD.findall((t or "").translate(LOWER))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set())
    up = list(range(len(texts)))

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for a in range(len(texts)):
        for b in range(a):
            i = len(sets[a] & sets[b])
            if i and 100 * i >= 75 * (len(sets[a]) + len(sets[b]) - i):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return {k: (len(s), find(k)) for k, s in enumerate(sets)}


def test_jaccard_join(spark):
    r = np.random.default_rng(7)
    texts = list(ODD)
    for n in (6, 30, 120, 700):
        for _ in range(5):
            base = [f"b{x}" for x in r.integers(0, 100_000, n)]
            for edits in (0, 1, max(1, n // 60), max(1, n // 35), n // 12):
                w = list(base)
                for at in r.integers(0, n, edits):
                    w[at] = f"e{r.integers(0, 100_000)}"
                texts.append(" ".join(w))
    texts += ["One two three", "one TWO three", "one two"]
    line = " ".join(f"line{k}" for k in range(12))
    texts += [f"{line} {' '.join(f'u{x}' for x in r.integers(0, 10**6, 9))}" for _ in range(30)]
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in jaccard_join.link_components(docs(spark, texts)).collect()}
    assert got == brute_components(texts)
    d = docs(spark, texts)
    kept = jaccard_join.keep_first(d)
    assert kept.columns == d.columns and {x["doc_id"] for x in kept.collect()} == {k for k, (_, c) in got.items() if k == c}
    assert jaccard_join.link_components(spark.createDataFrame([], EMPTY)).count() == 0


def _set_block(sets):
    """A Sets of given shingle values."""
    s = object.__new__(jaccard_join.Sets)
    s.size = np.array([len(x) for x in sets])
    s.first = np.concatenate([[0], np.cumsum(s.size)])
    s.row = np.repeat(np.arange(len(sets)), s.size)
    s.value = np.concatenate([np.sort(x) for x in sets])
    return s


def test_prefixes_never_refuse():
    """Four million sets of three shingles: none lacks a word, and each has a word for its difference of one."""
    r = np.random.default_rng(12)
    n = 4_000_000
    s = object.__new__(jaccard_join.Sets)
    s.size, s.first, s.row = np.full(n, 3), np.arange(n + 1) * 3, np.repeat(np.arange(n), 3)
    s.value = jaccard_join.mix(r.integers(0, 1 << 63, 3 * n).astype(np.uint64))
    row, _ = jaccard_join.prefix_words(s, np.zeros(0, np.uint32), 75, 100)
    assert (np.bincount(row, minlength=n) >= 2).all()


@pytest.mark.parametrize("parts", [jaccard_join.parts_of, lambda band: np.full(len(band), 4)])
def test_prefixes_hold_a_common_word(parts):
    """Linked sets share a word, also where there are far too few parts."""
    r = np.random.default_rng(13)
    sets = []
    for n in (1, 2, 3, 5, 9, 40, 63, 64, 200, 700):
        base = jaccard_join.mix(r.integers(0, 1 << 62, n).astype(np.uint64))
        sets += [base, *(np.unique(np.concatenate([base[cut:], jaccard_join.mix(r.integers(0, 1 << 62, add).astype(np.uint64))])) for cut, add in ((0, 0), (n // 9, n // 9), (0, n // 4), (n // 5, 0), (n // 7, 0)))]
    s = _set_block(sets)
    row, word = jaccard_join.prefix_words(s, np.zeros(0, np.uint32), 75, 100, parts)
    words = defaultdict(set)
    for k, w in zip(row.tolist(), word.tolist()):
        words[k].add(w)
    values = [set(x.tolist()) for x in sets]
    linked = [(a, b) for a in range(len(sets)) for b in range(a) if 100 * len(values[a] & values[b]) >= 75 * len(values[a] | values[b])]
    assert len(linked) > 60 and all(words[a] & words[b] for a, b in linked)


def test_jaccard_join_in_tiles(spark, monkeypatch):
    """Words of many nodes are cut into tiles: nothing is lost."""
    monkeypatch.setattr(jaccard_join, "TILE", 3)
    r = np.random.default_rng(17)
    line = [f"line{k}" for k in range(40)]
    texts = []
    for _ in range(12):
        base = line + [f"b{x}" for x in r.integers(0, 10**6, 30)]
        for edits in (0, 1, 3, 5):
            w = list(base)
            for at in r.integers(40, 70, edits):
                w[at] = f"e{r.integers(0, 10**6)}"
            texts.append(" ".join(w))
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in jaccard_join.link_components(docs(spark, texts)).collect()}
    assert got == brute_components(texts)


def test_parity_is_a_lower_bound():
    r = np.random.default_rng(3)
    texts = [" ".join(f"w{x}" for x in r.integers(0, 400, int(r.integers(5, 900)))) for _ in range(20)]
    s = jaccard_join.Sets(*utf8(pa.array(texts)), 5)
    sets = [set(s.value[s.first[t] : s.first[t + 1]].tolist()) for t in range(20)]
    sketch = [np.frombuffer(x, np.uint64) for x in s.parity()]
    assert all(jaccard_join.least_difference(sketch[a], sketch[b]) <= len(sets[a] ^ sets[b]) for a in range(20) for b in range(20))


# -- 10: neighbours --------------------------------------------------------------------------------


def test_nearest(spark):
    r = np.random.default_rng(5)
    x = r.normal(size=(700, 16))
    x[300:330] = x[299]  # ties
    rows = [(k, v.tolist(), 0) for k, v in enumerate(x)] + [(700, None, 0), (800, [0.0] * 16, 0), (900, [float("nan")] + [1.0] * 15, 0), (1000, [None] + [1.0] * 15, 0), (1100, [float("inf")] + [1.0] * 15, 0), (1200, [], 0)]
    got = nearest.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int"), every=100).collect()
    want = {}
    for q in range(0, 700, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        order = [k for k in np.lexsort((np.arange(700), d)) if k != q][:10]
        want |= {(q, n + 1): (k, d[k]) for n, k in enumerate(order)}
    assert {(g["query_id"], g["rank"]): (g["vec_id"], g["score"]) for g in got} == want
    few = nearest.nearest(spark.createDataFrame(rows[:3], "vec_id long, embedding array<double>, rank int"), every=100).collect()
    assert len(few) == 2
    assert nearest.nearest(spark.createDataFrame([], "vec_id long, embedding array<double>, rank int")).count() == 0


def brute_nearest(ids, x, every=100, k=10):
    out = {}
    for q in sorted({i for i in ids if i % every == 0}):
        own = min((x[n].tobytes(), n) for n, i in enumerate(ids) if i == q)[1]
        d = np.sqrt(((x - x[own]) ** 2).sum(1))
        best = {}
        for n, i in enumerate(ids):
            if i != q:
                best[i] = min(best.get(i, np.inf), d[n])
        out |= {(q, r + 1): (i, s) for r, (s, i) in enumerate(sorted((s, i) for i, s in best.items())[:k])}
    return out


def test_nearest_with_common_vectors_and_repeated_ids(spark):
    """A vector that most rows share, ids on two vectors, and whole repeated rows."""
    r = np.random.default_rng(15)
    ids = list(range(700)) + [100, 100, 333, 334, 334]
    x = r.normal(size=(len(ids), 8))
    x[50:500] = x[50]
    x[-1] = x[-2]
    table = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<double>").repartition(5)
    got = {(g["query_id"], g["rank"]): (g["vec_id"], g["score"]) for g in nearest.nearest(table).collect()}
    assert got == brute_nearest(ids, x)


@pytest.mark.parametrize("clusters", [0, 60])
def test_windows_of_the_curves_reach_the_recall(spark, monkeypatch, clusters):
    """Narrow windows suffice where vectors lie in clusters; where they fill the space, windows widen."""
    monkeypatch.setattr(nearest, "LEAST_REACH", 16)
    r = np.random.default_rng(16)
    n = 3000
    x = r.normal(size=(n, 32))
    if clusters:
        x = r.normal(size=(clusters, 32))[r.integers(0, clusters, n)] + 0.01 * x
    fitted = []
    monkeypatch.setattr(nearest, "fit_reach", lambda *a, f=nearest.fit_reach: fitted.append(f(*a)) or fitted[-1])
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {(g["query_id"], g["vec_id"], g["score"]) for g in nearest.nearest(table, every=20).collect()}
    want = {(q, i, s) for (q, _), (i, s) in brute_nearest(list(range(n)), x, every=20).items()}
    assert len(got & want) >= 0.9 * len(want)
    assert fitted[0][0] * fitted[0][1] < (400 if clusters else n)


def test_hilbert_curve_is_one_path():
    n, bits = 2, 4
    cells = np.array([(a, b) for a in range(16) for b in range(16)])
    keys = nearest.hilbert_keys(cells, bits)
    path = cells[np.argsort(keys)]
    assert sorted(keys.tolist()) == list(range(256)) and (np.abs(np.diff(path, axis=0)).sum(1) == 1).all() and n == 2
