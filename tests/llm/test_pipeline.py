"""The pipeline on a small table: each stage's decisions take effect, clean documents stay; odd rows and empty tables pass."""

import random

import pytest

import corpus_pipeline as cp
from inclusion_engine.llm.shared import table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
KEY = "9f8e7d6c5b4a39281706f5e4d3c2b1a09f8e7d6c"


def place(spark, folder, docs, labels):
    spark.createDataFrame(docs, DOCS).repartition(3).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return str(folder)


def test_stages(spark, tmp_path):
    rng = random.Random(1)
    words = [f"{a}{b}{c}" for a in ("ba", "de", "ki") for b in ("lo", "mu", "ta") for c in ("ne", "so", "ru", "vi")]
    make = lambda n: " ".join(rng.choice(words) for _ in range(n))
    texts = {i: make(60) for i in range(120)}
    toxic = {i for i in range(0, 120, 4)}
    for i in toxic:
        texts[i] = f"you are an idiot, {texts[i]}. you idiot, you moron!"
    texts |= {200 + i: texts[i] for i in range(1, 30, 4)}  # copies
    texts[300] = f'{make(30)} token = "{KEY}" {make(5)}'
    docs = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in texts.items()]
    docs += [(None, make(20), "en", None, None), (400, None, None, None, None), (401, "", "en", "s0", 0), (402, "x" * 100_000, "en", "s1", 100_000)]
    sf_dir = place(spark, tmp_path, docs, [(i, 1, int(i in toxic)) for i in range(120)])
    kept = cp.drop_toxic(spark, table(spark, sf_dir, "documents"), sf_dir)
    assert {r.doc_id for r in kept.collect()} == {d[0] for d in docs} - toxic
    single = cp.drop_near_duplicates(spark, kept, sf_dir)
    assert {r.doc_id for r in single.collect()} == {d[0] for d in docs} - toxic - {200 + i for i in range(1, 30, 4)}
    masked = cp.mask_secrets(spark, single, sf_dir)
    changed = {r.doc_id: r.text for r in masked.collect() if r.doc_id in texts and r.text != texts[r.doc_id]}
    assert set(changed) == {300} and KEY not in changed[300] and masked.columns == kept.columns
    pieces = cp.run(spark, sf_dir).collect()
    whole = {(r.doc_id, r.doc_tokens) for r in pieces if r.start + r.length == r.doc_tokens}
    assert {i for i, _ in whole} == {d[0] for d in docs} - toxic - {200 + i for i in range(1, 30, 4)}
    assert sum(r.length for r in pieces) == sum(n for _, n in whole)


@pytest.mark.parametrize("docs", [[], [(None, None, None, None, None)]])
def test_empty_and_null(spark, tmp_path, docs):
    assert len({r.doc_id for r in cp.run(spark, place(spark, tmp_path, docs, [])).collect()}) == len(docs)
