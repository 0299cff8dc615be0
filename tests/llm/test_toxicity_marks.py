"""Words beside typographic marks, and capitals beyond ASCII, are read like any others."""

import pyarrow as pa
import pytest

from inclusion_engine.llm import textblocks as tb
from inclusion_engine.llm import toxicity

TEXTS = ["¡Idiota!", "“idiot”", "«idiota»", "idiot—go", "idiot…", "connard !", "IMBÉCIL", "CRÉTIN", "'idiot'", "an idiot''s", "٣idiot", "​idiot"]


@pytest.mark.parametrize("text", TEXTS)
def test_matches_beside_marks(text):
    lexicon, machine = toxicity.Lexicon(), toxicity.grammar()
    words = {w for w in toxicity.WORD.findall(text.lower()) if w in lexicon.symbols}
    found = [x.clauses for x in toxicity._reads(pa.record_batch([pa.array(["x", text, None])], names=["text"]), lexicon, machine, 0)]
    assert words and found == [[], toxicity.clauses(text, words, lexicon, machine), []] and found[1]


def test_words_are_those_of_the_grammar():
    text = "Don't 'quote' rock''n'roll l’été ¿Qué? A_b a1b ÀÉÎ ß x'\n'y " + "".join(TEXTS)
    column = toxicity.plain(pa.array([text, None, "'a", "b'"]))
    w = tb.words(column, lower=True, letters=True)
    got = [w.buf[a:b].tobytes().decode().lower() for a, b in zip(w.start, w.end, strict=True)]
    assert got == [x for t in (text, "'a", "b'") for x in toxicity.WORD.findall(t.lower()) if x not in '"“”«»']
