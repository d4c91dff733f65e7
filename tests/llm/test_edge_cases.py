"""Null ids, repeated rows, one very long text and empty tables for every operator."""

import pytest

from evoshape.llm import bpe, exact_dedup, jaccard_join, packing, pii, quality, sharding, substring_dedup, url_filter

_tokenizer_assets = pytest.importorskip("evoshape._tokenizer_assets")
WORDS, BYTES = _tokenizer_assets.path("word_bpe_49k.json"), _tokenizer_assets.path("byte_bpe_50k.json")


@pytest.fixture(scope="module")
def odd(spark):
    long = " ".join(f"w{k % 5000}" for k in range(60_000))
    rows = [(None, "null id text " * 12, 1), (None, None, 1), (3, "same row here and there", 1), (3, "same row here and there", 1), (4, long, 1), (4, "another text of four", 1), (5, None, None)]
    return spark.createDataFrame(rows, "doc_id long, text string, kept int")


def test_every_row_comes_back(spark, odd):
    labels = spark.createDataFrame([(3, 1, 0), (None, 0, 0)], "doc_id long, quality int, toxic int")
    n = odd.count()
    for out in (
        bpe.token_digests(odd, WORDS), quality.score_documents(odd, labels), sharding.shard_rows(odd, 4), pii.find_spans(odd), pii.mask(odd),
        exact_dedup.duplicate_groups(odd), jaccard_join.link_components(odd), substring_dedup.removed_windows(odd),
    ):
        assert out.count() == n
    assert quality.keep_good(odd, labels).columns == odd.columns


def test_defined_results(odd):
    groups = {(r["doc_id"], r["text_sha256"]): r for r in exact_dedup.duplicate_groups(odd).collect()}
    assert {r["group_size"] for k, r in groups.items() if k[0] == 3} == {2}
    assert sorted((r["doc_id"] or -1, r["text"] is None) for r in exact_dedup.deduplicate(odd).collect()) == [(-1, False), (3, False), (4, False), (4, False), (5, True)]
    near = {(r["doc_id"], r["n_shingles"]): r["component_id"] for r in jaccard_join.link_components(odd).collect()}
    assert near[5, 0] == 5 and near[None, 0] is None and all(near[k] == 3 for k in near if k[0] == 3)
    gone = {(r["doc_id"], r["n_words"]): r["n_removed"] for r in substring_dedup.removed_windows(odd).collect()}
    assert gone[4, 60_000] == 55_000 and gone[3, 5] == 0 and gone[5, 0] == 0
    slots = [r["slot"] for r in sharding.shard_rows(odd, 1).collect()]
    assert sorted(slots) == list(range(7))
    pieces = packing.pack_documents(odd, BYTES)
    assert pieces.filter("doc_id = 5").first()["doc_tokens"] == 1 and pieces.filter("doc_id = 3").count() == 2


def test_near_copies_among_null_and_repeated_ids(spark):
    """Each node's set is that of its own text: links hold with null ids, and with one id on two texts."""
    text = lambda w, last: " ".join(f"{w}{k}" for k in range(80)) + f" {last}"
    rows = [(None, text("a", "one")), (7, text("a", "two")), (None, text("b", "one")), (None, text("b", "two")), (1, text("c", "one")), (1, text("d", "one")), (2, text("c", "two")), (3, text("d", "two")), (4, text("e", "one"))]
    out = jaccard_join.link_components(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(((r["doc_id"] or -1, r["component_id"] or -1) for r in out.collect())) == [(-1, -1), (-1, -1), (-1, 7), (1, 1), (1, 1), (2, 1), (3, 1), (4, 4), (7, 7)]


def test_url_templates_differ_beyond_the_fourth_segment(spark):
    """Six segments, two branches at the fifth; the sixth varies, so it becomes a wildcard in both."""
    name = lambda k: "".join(chr(97 + int(c)) for c in str(k))
    rows = [(2 * k + bad, f"http://h.example/a/b/c/d/{'spam' if bad else 'ham'}/{name(k)}") for k in range(120) for bad in (0, 1)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = pages.filter("page_id < 160").selectExpr("page_id", "cast(page_id % 2 as int) AS bad")
    got = {r["page_id"]: r["verdict"] for r in url_filter.judge(pages, [], labels).collect()}
    assert got == {i: "block" if i % 2 else "allow" for i, _ in rows}


def test_shape_of_a_long_word_has_its_end():
    """The shape beyond 64 characters, so the end feature comes from the word's end."""
    assert pii.shape("key=" + "a" * 100 + "4111-1111") == "xx=xxdd-dd"
    assert pii._features("key=" + "a" * 100 + "4111-1111")[4] == pii._features("4111-1111")[4] != pii._features("key=" + "a" * 100)[4]
