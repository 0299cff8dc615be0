"""More sources than any fixed number of lanes."""

import collections
import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from inclusion_engine.llm import mixing


def test_every_source_has_its_lane(spark):
    n = 400
    docs = spark.range(n * 30).select(F.col("id").alias("doc_id"), F.concat(F.lit("s"), (F.col("id") % n).cast("string")).alias("source"), (F.lit(200) + F.col("id") % n).alias("n_chars"))
    rows = mixing.scheduled(docs, {f"s{k}": 8.0 if k < 5 else 1.0 for k in range(n)}, block_chars=1000).collect()
    assert len(rows) == n * 30 and {r.lane for r in rows} == {f"s:s{k}" for k in range(n)}
    assert max(abs(r.lag) for r in rows) < 1
    slots = collections.defaultdict(set)
    for r in rows:
        slots[r.slot].add((r.lane, r.block))
    # a block in which no document begins has a slot without rows
    assert all(len(x) == 1 for x in slots.values()) and max(slots) < sum(-(-30 * (200 + k) // 1000) for k in range(n))
    # the heavy sources are the smallest, and still come eight times as often
    early = collections.Counter(lane for t in range(n // 2) for lane, _ in slots[t])
    assert min(early[f"s:s{k}"] for k in range(5)) >= 3
    old, mixing.BROADCAST_ROWS = mixing.BROADCAST_ROWS, 0
    try:
        assert sorted(mixing.scheduled(docs, {f"s{k}": 8.0 if k < 5 else 1.0 for k in range(n)}, block_chars=1000).collect()) == sorted(rows)
    finally:
        mixing.BROADCAST_ROWS = old


def deviation(blocks, weights):
    """The largest distance of any source from its exact share, after every slot, among the sources with blocks left."""
    served, left, worst = dict.fromkeys(blocks, 0), {s for s, n in blocks.items() if n}, Fraction(0)
    for s, b, _, lag in mixing.schedule(blocks, weights):
        assert b == served[s]
        served[s] += 1
        n, w = sum(served[x] for x in left), sum(Fraction(weights[x]) for x in left)
        assert lag == pytest.approx(float(Fraction(weights[s]) * n / w - served[s]))
        worst = max([worst, *(abs(Fraction(weights[x]) * n / w - served[x]) for x in left)])
        left -= {s} if served[s] == blocks[s] else set()
    assert served == blocks
    return worst


@pytest.mark.parametrize("seed", range(12))
def test_less_than_one_block_from_the_exact_share(seed):
    rng = random.Random(seed)
    blocks = {f"s{k}": rng.randint(0, 60) for k in range(rng.randint(1, 12))}
    weights = {s: rng.choice([rng.random(), 1e-9, rng.randint(1, 10**6), 0.1, 1 / 3]) for s in blocks}
    assert deviation(blocks, weights) < 1


def test_many_sources_and_no_rounding():
    blocks = {f"s{k}": 1 + k % 37 for k in range(3000)}
    assert len(mixing.schedule(blocks, {s: n**0.5 for s, n in blocks.items()})) == sum(blocks.values())
    # far finer than any period: one slot in 9,999 to the small source
    slots = mixing.schedule({"a": 29_994, "b": 3}, {"a": 9_998.0, "b": 1.0})
    at = [k for k, x in enumerate(slots) if x[0] == "b"]
    assert len(at) == 3 and all(b * 9_999 <= k < (b + 1) * 9_999 for b, k in enumerate(at))
    with pytest.raises(ValueError):
        mixing.schedule({"a": 1}, {"a": 0.0})


def test_blocks_grow_with_the_table_and_names_may_clash(spark, monkeypatch):
    monkeypatch.setattr(mixing, "BLOCK_CHARS", 10)
    monkeypatch.setattr(mixing, "MOST_BLOCKS", 50)
    docs = spark.range(500).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 > 0, (F.col("id") % 3).cast("string")).alias("source"), F.lit(100).alias("n_chars"), F.lit("mine").alias("slot"), F.lit("mine").alias("_lane"))
    rows = mixing.scheduled(docs).collect()
    assert len(rows) == 500 and max(r.slot for r in rows) < 53 and {r._lane for r in rows} == {"mine"}
    out = mixing.mixed(docs)
    assert out.columns == docs.columns and {r.slot for r in out.collect()} == {"mine"}
