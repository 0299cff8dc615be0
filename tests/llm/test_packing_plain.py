"""Packing without slots: the plan is made without a column of slots, with any Spark that refuses a column of no name."""

import pytest
from pyspark.sql import functions as F

from inclusion_engine.llm import packing


def test_no_slot_asks_for_no_column(spark, monkeypatch):
    from inclusion_engine import _tokenizer_assets

    plain = F.col

    def named(name):
        if name is None:
            pytest.fail("a column of no name was asked for")
        return plain(name)

    monkeypatch.setattr(packing.F, "col", named)
    docs = spark.createDataFrame([(1, "one two three"), (2, None), (3, "four")], "doc_id long, text string")
    rows = packing.packed(docs, _tokenizer_assets.path("byte_bpe_50k.json")).collect()
    assert {r.doc_id for r in rows} == {1, 2, 3}
    assert sum(r.length for r in rows) == sum({r.doc_id: r.doc_tokens for r in rows}.values())
