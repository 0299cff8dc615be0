"""Null and repeated doc_ids: every operator gives the results its docstring states, and one row for each row where it maps rows."""

import pytest

from inclusion_engine.llm import context_tree, fingerprints, licenses, mixing, ngram_join, packing, substrings, toxicity

LINE = "the quick brown fox jumps over the lazy dog near the old river bank today and tomorrow"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(None, LINE), (None, None), (1, LINE), (1, LINE), (2, LINE + " again"), (3, None), (4, "x" * 200_000), (5, LINE)]
    return spark.createDataFrame([(i, t, None, None, "clash", "clash", 1.0) for i, t in rows], "doc_id long, text string, source string, n_chars long, sig string, part string, key double")


def test_rows_are_kept(docs):
    n = docs.count()
    assert substrings.remove_repeated(docs).count() == n
    assert fingerprints.fingerprints(docs).count() == n
    assert context_tree.scores(docs).count() == n
    assert mixing.scheduled(docs).count() == n and mixing.mixed(docs).columns == docs.columns
    assert toxicity.scored(docs, toxicity.Classifier()).count() == n
    assert toxicity.drop_toxic(docs, toxicity.Classifier()).count() == n
    assert licenses.findings(docs).count() == 0


def test_null_ids_neither_give_nor_take(docs):
    got = [(r.doc_id, r.n_words, r.n_removed) for r in substrings.remove_repeated(docs).collect()]
    words = len(LINE.split())
    assert sorted(x for x in got if x[0] == 1) == [(1, words, 0)] * 2
    assert (5, words, words) in got and (2, words + 1, words) in got and (None, words, 0) in got
    groups = {(r.doc_id, r.component_id) for r in ngram_join.near_duplicates(docs).collect()}
    assert groups == {(None, None), (1, 1), (2, 1), (5, 1), (3, 3), (4, 4)}
    kept = sorted(str(r.doc_id) for r in ngram_join.drop_near_duplicates(docs).collect())
    assert kept == ["1", "1", "3", "4", "None", "None"]


def test_pieces_cover_every_row(docs):
    from inclusion_engine import _tokenizer_assets

    rows = packing.packed(docs, _tokenizer_assets.path("byte_bpe_50k.json")).collect()
    ends = sum(1 for r in rows if r.start + r.length == r.doc_tokens)
    assert ends == docs.count()
