"""Copies of one license near each other, whole or edited, are all found: one must not hide or swallow another."""

import random

import pytest

from inclusion_engine.llm import licenses


@pytest.fixture(scope="module")
def scanner():
    return licenses.Scanner()


@pytest.mark.parametrize("name", sorted(licenses.TEMPLATES))
def test_every_copy_is_found(scanner, name):
    text = licenses.TEMPLATES[name]
    for between in (" ", " y ", ". Later: ", " one two three four five six seven "):
        for k in (2, 3, 7):
            found = scanner.scan("x " + between.join([text] * k) + " z")
            assert [(f[0], f[3]) for f in found] == [(name, 1.0)] * k
            assert all(a[2] <= b[1] for a, b in zip(found, found[1:], strict=False))


def test_edited_copies_are_found_apart(scanner):
    rng, all_of_them, apart = random.Random(5), 0, 0
    for _ in range(60):
        t = rng.choice(scanner.templates)
        text, places = [], []
        for _ in range(rng.randint(2, 4)):
            text += ["q"] * rng.choice([1, 2, 5, len(t.words)])
            copy = []
            for w in t.words:
                copy += rng.choices([[w], [], ["z"], ["z", w]], [91, 3, 3, 3])[0]
            if sum(w in t.count for w in copy) >= t.least and t.own & set(copy):
                places.append((len(text), len(text) + len(copy)))
            text += copy
        found = t.find([*text, "end"])
        all_of_them += len(places)
        apart += sum(any(a <= x and y < b for x, y, _ in found) for a, b in places)
    assert all_of_them > 100 and apart >= 0.95 * all_of_them


def test_findings_of_one_text_do_not_overlap(scanner):
    rng = random.Random(7)
    for _ in range(20):
        words = " ".join(licenses.TEMPLATES[rng.choice(sorted(licenses.TEMPLATES))] for _ in range(5)).split()
        found = scanner.scan(" ".join(w for w in words if rng.random() < 0.95))
        assert found and all(a[2] <= b[1] for a, b in zip(found, found[1:], strict=False))
