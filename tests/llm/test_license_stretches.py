"""Licenses beside others, twice, with words strewn in; alignments never beat a longest common subsequence."""

import random

import pytest

from inclusion_engine.llm import licenses


@pytest.fixture(scope="module")
def scanner():
    return licenses.Scanner()


@pytest.mark.parametrize("name", sorted(licenses.TEMPLATES))
def test_found_whole_twice_and_strewn(scanner, name):
    text = licenses.TEMPLATES[name]
    assert [f[0] for f in scanner.scan(f"some words before it. {text} and after")] == [name]
    assert [f[0] for f in scanner.scan(text + " filler" * 40 + " " + text)] == [name, name]
    strewn = " ".join(w + (" zz qq" if k % 4 == 0 else "") for k, w in enumerate(text.split()))
    assert name in [f[0] for f in scanner.scan(strewn)]


def common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[-1]))
        row = new
    return row[-1]


def test_no_finding_below_the_threshold(scanner):
    # a text of which no stretch shares enough words in order has no finding; findings never claim more than it shares
    rng = random.Random(2)
    for _ in range(30):
        t = rng.choice(scanner.templates)
        words = [w for w in t.words if rng.random() < rng.choice([0.5, 0.75, 0.85, 1.0])]
        for _ in range(rng.randint(0, 6)):
            words.insert(rng.randint(0, len(words)), rng.choice(t.words))
        found = t.find(words)
        best = common(words, t.words)
        assert all(m <= best for *_, m in found)
        if best < t.least:
            assert not found
    assert not scanner.templates[0].possible(set())
