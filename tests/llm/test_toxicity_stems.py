"""Stems are learnt from training rows alone, find forms never seen there, and need density."""

import random
import zlib

import numpy as np
import pyarrow as pa

from inclusion_engine.llm import textblocks as tb
from inclusion_engine.llm import toxicity

ENDS = "a e i o ó an ent ung keit eux ñas ß elle".split()


def texts(rng, n):
    word = lambda: "".join(rng.choice("ba de ki lo mu ñe ré sä".split()) for _ in range(rng.randint(1, 3)))
    for i in range(n):
        body = [word() for _ in range(150)]
        kind = i % 6
        if kind == 0:  # toxic: one word in fifty begins with the stem, with an ending of its own
            for k in range(0, 150, 50):
                body[k] = "vröqu" + "".join(rng.choice(ENDS) for _ in range(3))
        elif kind == 1:  # clean: once only in six times as many words
            body += [word() for _ in range(750)]
            body[7] = "vröqu" + rng.choice(ENDS)
        yield " ".join(body), int(kind == 0)


def test_stems_by_density(spark):
    rows = [(i, t, y) for i, (t, y) in enumerate(texts(random.Random(3), 900))]
    # what is held out has the other label: were it learnt from, nothing would be found
    lie = lambda i, y: 1 - y if zlib.crc32(str(i).encode()) % 3 == 1 else y
    docs = spark.createDataFrame(rows, "doc_id long, text string, truth int").repartition(5)
    labels = spark.createDataFrame([(i, lie(i, y)) for i, _, y in rows], "doc_id long, toxic int")
    c = toxicity.fit(docs, labels)
    assert c.learnt.stems
    got = {r.doc_id: r for r in toxicity.scored(docs, c).collect()}
    held = [(got[i].predicted, y) for i, _, y in rows if got[i].held_out]
    assert len(held) > 200 and sum(p == y for p, y in held) >= 0.98 * len(held)
    assert any("s" in c.marks for r in got.values() for c in r.clauses)


def test_prefixes_against_words():
    words = ["Ärger", "ärgern", "ä", "abc", "abcd", "abcdé", "abcdê", "don't"]
    w = tb.words(toxicity.plain(pa.array([" ".join(words), None, "abcd"])), lower=True, letters=True)
    flat = [x.lower() for x in words] + ["abcd"]
    found = {}
    for length, at, h in tb.prefixes(w, 2, 6):
        for i, x in zip(at.tolist(), h.tolist(), strict=True):
            found.setdefault(x, []).append((length, i))
    expected = {}
    for i, x in enumerate(flat):
        for length in range(2, 7):
            begin = x.encode()[:length]
            if len(begin) == length and begin.decode(errors="ignore").encode() == begin:
                expected.setdefault(begin, []).append((length, i))
    assert sorted(map(sorted, found.values())) == sorted(map(sorted, expected.values()))


def test_chosen_stems_cover_what_others_leave():
    docs = lambda yes, no, share: [(m, 1, share) for m in yes] + [(m, 0, share) for m in no]
    found = {1: docs(range(40), [100], 0.02), 2: docs(range(38), [], 0.02), 3: docs(range(50, 60), [], 0.008), 4: docs(range(60, 64), [], 0.02), 5: docs(range(70, 80), range(200, 230), 0.02), 6: docs([], [], 0.02)}
    # 1 is nearly 2 and once wrong, 4 is too rare, 5 too often wrong; the least share does where none is wrong
    assert toxicity.choose_stems(found) == {2: 0.004, 3: 0.004}


def test_odd_texts():
    lexicon, machine = toxicity.Lexicon(toxicity.Learnt([], {5: 0.01})), toxicity.grammar()
    part = pa.record_batch([pa.array([None, "", "1 2 3", "é" * 300_000, "idiot"])], names=["text"])
    got = toxicity._reads(part, lexicon, machine, 0)
    assert [x.words for x in got] == [0, 0, 0, 1, 1] and [len(x.clauses) for x in got] == [0, 0, 0, 0, 1]
    assert all(np.isfinite(toxicity.features(x)).all() and 0 <= toxicity.Classifier().score(x) <= 1 for x in got)
