"""What a worker and its JVM hold at once: bounded slices in packing, bounded batches in the pipeline, the same ids and groups whatever the bounds."""

import random
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline as cp
from inclusion_engine.llm import packing, shared

SETTING = "spark.sql.execution.arrow.maxBytesPerBatch"


@pytest.fixture
def bound(spark):
    spark.conf.unset(SETTING)
    yield spark
    spark.conf.unset(SETTING)


def prose(count, words, seed=5):
    rng = random.Random(seed)
    known = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 9))) for _ in range(3000)]
    return [" ".join(rng.choices(known, k=words)) for _ in range(count)]


def ids(batch, path):
    return {d: raw for out in packing._tokens(path, np.zeros(0, dtype=np.int64))(iter([batch])) for d, raw in zip(out.column(0).to_pylist(), out.column(4).to_pylist(), strict=True)}


def test_packing_encodes_small_slices(monkeypatch):
    from inclusion_engine import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = prose(600, 600)
    batch = pa.record_batch([pa.array(range(len(texts))), pa.array(texts)], names=["doc_id", "text"])
    assert batch.nbytes > 2_000_000
    tracemalloc.start()
    try:
        for _ in packing._tokens(path, np.zeros(0, dtype=np.int64))(iter([batch])):
            pass
        _, peak = tracemalloc.get_traced_memory()
    finally:
        tracemalloc.stop()
    assert peak < 45e6
    one = ids(batch, path)
    monkeypatch.setattr(packing, "SLICE", 20_000)
    assert ids(batch, path) == one
    # what is remembered is bounded in ids too, and forgetting changes nothing
    monkeypatch.setattr(packing, "CACHE", 50)
    assert ids(batch, path) == one


@pytest.mark.parametrize("stage", ["drop_toxic", "drop_near_duplicates", "pack"])
def test_stages_send_small_batches(bound, stage, monkeypatch, tmp_path):
    docs = bound.createDataFrame(list(enumerate(prose(1500, 600))), "doc_id long, text string").coalesce(1)
    labels = bound.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    monkeypatch.setattr(cp, "table", lambda *_: labels)
    getattr(cp, stage)(bound, docs, str(tmp_path))

    def sizes(batches):
        for b in batches:
            yield pa.record_batch([pa.array([b.nbytes])], names=["n"])

    seen = [r.n for r in docs.mapInArrow(sizes, "n long").collect()]
    assert sum(seen) > 6_000_000 and max(seen) < shared.BATCH_BYTES + 100_000


def test_groups_of_many_batches(bound):
    texts = prose(60, 80)
    rows = [(i, t) for i, t in enumerate(texts)] + [(100 + i, t + " more") for i, t in enumerate(texts[:20])]
    docs = bound.createDataFrame(rows, "doc_id long, text string").repartition(3)
    bound.conf.set(SETTING, "500")  # a bound of one's own stays
    kept = {r.doc_id for r in cp.drop_near_duplicates(bound, docs, "").collect()}
    assert bound.conf.get(SETTING).rstrip("b") == "500"
    assert kept == set(range(60))
