"""Rows that share a doc_id link each by its own text; components are those of brute force."""

import random

import pytest

from inclusion_engine.llm import components, ngram_join


def shingles(text):
    w = (text or "").lower().split()
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def classes(links):
    root = {}

    def top(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in links:
        x, y = top(a), top(b)
        root[max(x, y)] = min(x, y)
    return {x: top(x) for x in root}


def expected(rows):
    sets = [(i, shingles(t)) for i, t in rows if i is not None]
    links = [(i, i) for i, _ in sets]
    for k, (i, x) in enumerate(sets):
        links += [(i, j) for j, y in sets[k + 1 :] if x and y and 100 * len(x & y) >= 75 * len(x | y)]
    return classes(links)


@pytest.mark.parametrize("seed", range(3))
def test_repeated_ids(spark, seed):
    rng = random.Random(seed)
    base = [[f"w{rng.randint(0, 400)}" for _ in range(rng.choice([3, 8, 40, 90]))] for _ in range(12)]
    rows = []
    for _ in range(90):
        words = list(rng.choice(base))
        for _ in range(rng.randint(0, 2)):
            words[rng.randrange(len(words))] = f"n{rng.randint(0, 50)}"
        rows.append((rng.choice([None, *range(60)]) if seed else len(rows), rng.choice([" ".join(words)] * 9 + [None, "", " "])))
    got = ngram_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    assert sorted((str(r.doc_id), r.n_shingles) for r in got) == sorted((str(i), len(shingles(t))) for i, t in rows)
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == expected(rows)
    assert all(r.component_id is None for r in got if r.doc_id is None)


@pytest.mark.parametrize("most", [2_000_000, 50])
def test_components(spark, monkeypatch, most):
    monkeypatch.setattr(components, "MOST_EDGES", most)
    rng = random.Random(1)
    chains = [(2 * i, 2 * i + 2) for i in range(200)] + [(2 * i + 1, 2 * i + 3) for i in range(200)] + [(401, 400)]
    star = [(900, i) for i in range(500, 900)]
    pairs = [(rng.randint(1000, 1500), rng.randint(1000, 1500)) for _ in range(350)]
    edges = [*chains, *star, *pairs, (-3, 5000), (5000, -9), (6000, 6000), (None, 1), (1, None)]
    rng.shuffle(edges)
    got = components.components(spark.createDataFrame(edges, "a long, b long").repartition(3)).collect()
    assert {r.id: r.component_id for r in got} == classes([e for e in edges if None not in e and e[0] != e[1]]) and len(got) == len({r.id for r in got})
    assert components.components(spark.createDataFrame([], "a long, b long")).collect() == []
