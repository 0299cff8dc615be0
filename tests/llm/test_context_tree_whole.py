"""No node of the context tree is lost: scores are those of the whole tree, weighted by brute force."""

import math
import random
import zlib

import numpy as np
import pytest

from inclusion_engine.llm import context_tree as ct


def test_scores_use_every_node(spark):
    rng = random.Random(3)
    # far more deep nodes than any two megabits of slots could hold apart
    texts = ["".join(chr(rng.randint(33, 126)) for _ in range(60_000)) for _ in range(8)] + [None, "", "plain words " * 30]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    train = [(t or "").encode() for i, t in enumerate(texts) if zlib.crc32(str(i).encode()) % 7 != 2]
    cut = lambda ts: ct.grams(np.frombuffer(b"".join(ts), dtype=np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in ts])]))[0]
    tree = ct.subtree(*np.unique(cut(train), return_counts=True), 0)
    assert len(tree[0].key) > 1 << 21
    got = {r.doc_id: r.score for r in ct.scores(docs).collect()}
    for i, t in enumerate(texts):
        g, log = cut([(t or "").encode()]), 0.0
        for level in range(8):
            bits, bit = np.uint64(1 << level) | ((g & np.uint64(255)) >> np.uint64(8 - level)), (g >> np.uint64(7 - level)) & np.uint64(1)
            p, last, rest, alive = np.zeros(len(g)), np.full(len(g), 0.5), np.ones(len(g)), np.ones(len(g), dtype=bool)
            for depth, nodes in enumerate(reversed(tree)):
                key = ct.shorten((g & ~np.uint64(255)) | bits, depth)
                at = np.minimum(np.searchsorted(nodes.key, key), len(nodes.key) - 1)
                alive &= nodes.key[at] == key
                p[alive] += (rest * nodes.share[at] * nodes.one[at])[alive]
                rest[alive] *= 1 - nodes.share[at][alive]
                last[alive] = nodes.one[at][alive]
            p = np.clip(p + rest * last, 1e-9, 1 - 1e-9)
            log += np.log10(np.where(bit == 1, p, 1 - p)).sum()
        assert math.isfinite(got[i]) and got[i] == pytest.approx(log, rel=1e-5)
