"""The schedule of the mixing stage orders the sequences that packing writes."""

import random

import corpus_pipeline as cp
from inclusion_engine.llm import mixing

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_sequences_follow_the_schedule(spark):
    rng = random.Random(3)
    texts = [" ".join(rng.choice(("ba", "lo", "ne", "so", "kiru")) for _ in range(3000)) for _ in range(120)]
    docs = spark.createDataFrame([(i, t, "en", f"s{int(i > 80)}", len(t)) for i, t in enumerate(texts)], DOCS)
    mixed = cp.mix_sources(spark, docs, "")
    slots = {r.doc_id: r.mix_slot for r in mixed.collect()}
    assert len(slots) == 120 and len(set(slots.values())) > 8
    pieces = cp.pack(spark, mixed, "").collect()
    place = [(r.sequence_id, r.offset, slots[r.doc_id]) for r in pieces]
    assert [s for *_, s in sorted(place)] == sorted(slots[r.doc_id] for r in pieces)
    # other weights, another order
    other = cp.pack(spark, mixing.mixed(docs, {"s0": 1.0, "s1": 50.0}, slot=cp.SLOT), "").collect()
    first = lambda rows: {r.doc_id for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset))[:20]}
    assert first(other) != first(pieces)
    for rows in (pieces, other):
        assert sum(r.length for r in rows) == sum({r.doc_id: r.doc_tokens for r in rows}.values())
        ends = {}
        for r in rows:
            ends[r.sequence_id] = ends.get(r.sequence_id, 0) + r.length
        assert all(n == 1024 or n & (n - 1) == 0 for n in ends.values())
