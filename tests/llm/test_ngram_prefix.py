"""Pairs at exactly the threshold whose segments are all filled: each keeps a segment that the other has."""

import random

import numpy as np
import pytest

from inclusion_engine.llm import ngram_join as nj


@pytest.mark.parametrize("percent", [75, 90])
def test_prefix_covers_every_partner(percent):
    for s in range(1, 500):
        for band, partner in nj.schemes(s, percent):
            m = nj.segments(band, percent)
            for y in range(-(-percent * s // 100), partner + 1):
                different = nj.most_different(s, y, percent)
                assert nj.most_in_scheme(s, partner, percent) >= different
                assert different < 2 * m if band <= nj.SMALL else different < m


@pytest.mark.parametrize("sizes", [(41, 43), (39, 45), (37, 47), (48, 47), (45, 46), (42, 42)])
def test_pairs_at_the_threshold_are_candidates(sizes):
    rng = random.Random(sum(sizes))
    band, m = 48, nj.segments(48, 75)
    a, b = sizes
    different = nj.most_different(a, b, 75)
    shared = (a + b - different) // 2
    for _ in range(20):
        at = [*range(m), *(rng.randrange(m) for _ in range(shared - m))]
        far = rng.sample(range(m), different)
        value = lambda k: -(-(k << 32) // m) + rng.randrange(2**32 // m - 1) << 32 | rng.randrange(2**32)  # noqa: B023, E731
        both = [value(k) for k in at]
        x, y = (np.unique(np.array(both + [value(k) for k in ks], dtype=np.uint64)) for ks in (far[: a - shared], far[a - shared :]))
        assert (len(x), len(y)) == sizes
        place = [[q[0] for q in nj.schemes(len(v), 75)].index(band) for v in (x, y)]
        common = np.intersect1d(*(nj.signatures(v)[p] for v, p in zip((x, y), place, strict=True)))
        # no other document shares a signature, so each may leave out as many of the common ones as it has to spare
        assert all(len(common) > nj.spare(v, 75)[p] for v, p in zip((x, y), place, strict=True))
