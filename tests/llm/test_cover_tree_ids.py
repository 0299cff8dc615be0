"""Repeated vec_ids: links of each row's own vector, components by brute force."""

import random

import numpy as np
import pytest

from inclusion_engine.llm import cover_tree

KIND = "vec_id long, label int, embedding array<float>, extra string"


def brute(rows):
    good = [(i, l, np.array(e, dtype=np.float64)) for i, l, e, _ in rows if i is not None and l is not None and e and None not in e and np.isfinite(np.array(e, dtype=float)).all() and any(e)]
    root, links = {i: i for i, *_ in good}, []

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, l, e) in enumerate(good):
        n = 0
        for j, (o, m, f) in enumerate(good):
            if j != k and l == m and len(e) == len(f) and e @ f / np.sqrt(e @ e) / np.sqrt(f @ f) >= 0.93:
                n += 1
                a, b = top(i), top(o)
                root[max(a, b)] = min(a, b)
        links.append((i, n))
    return sorted(links), {i: top(i) for i in root}


def test_probe(spark):
    rows = [(1, 0, [1.0, 0.0], ""), (1, 0, [0.0, 1.0], ""), (2, 0, [1.0, 0.0], ""), (3, 0, [1.0, 0.01], ""), (4, 0, [0.0, 1.0], ""), (9, 0, [-1.0, 0.0], "")]
    got = cover_tree.near_duplicates(spark.createDataFrame(rows, KIND)).collect()
    assert sorted((r.vec_id, r.n_links) for r in got) == [(1, 1), (1, 2), (2, 2), (3, 2), (4, 1), (9, 0)]
    assert {r.vec_id: r.component_id for r in got} == {1: 1, 2: 1, 3: 1, 4: 1, 9: 9}


@pytest.mark.parametrize("seed", range(2))
def test_repeated_ids(spark, monkeypatch, seed):
    monkeypatch.setattr(cover_tree, "CHUNK", 25)
    rng = random.Random(seed)
    base = [[rng.gauss(0, 1) for _ in range(4)] for _ in range(12)]
    rows = []
    for _ in range(160):
        e = [float(np.float32(x + rng.choice([0, 0, 0.15]) * rng.gauss(0, 1))) for x in rng.choice(base)]
        rows.append((rng.choice([None, *range(120)]), rng.choice([None, 0, 0, 0, 1]), rng.choice([e] * 12 + [None, [], [0.0] * 4, [1.0, None, 0.0, 0.0], [float("nan")] * 4, e[:3]]), "x"))
    got = cover_tree.near_duplicates(spark.createDataFrame(rows, KIND).repartition(3)).collect()
    assert len(got) == len(rows)
    links, classes = brute(rows)
    alone = {r.vec_id for r in got} - set(classes)
    assert sorted((r.vec_id, r.n_links) for r in got if r.n_links) == [x for x in links if x[1]]
    assert all(r.component_id == r.vec_id for r in got if r.vec_id in alone)
    # rows without a usable vector are their own component, whatever their id
    assert {(r.vec_id, r.component_id) for r in got if r.n_links} == {(i, classes[i]) for i, n in links if n}
