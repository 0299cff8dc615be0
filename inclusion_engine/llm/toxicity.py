"""Toxicity by a weighted finite-state grammar over clauses.

Words are read as symbols: insult, threat, target, modal, negation, reporting
verb, quotation mark, learnt stem, other.  Transducers rewrite them one after
another: one marks what stands in the scope of a negation, one what is reported or
quoted, one what is aimed at a target, one joins threats to their modal; the last
gives each marked match a weight.  Their composition is one deterministic machine
that runs over each clause with a match; a document's score is a logistic function
of its matches of each kind, in number and in density (their share of the words).

The lexicon is a list of common words, and words and stems that the labelled
training rows tie to the label.  A stem reads a word from its beginning and accepts
whatever follows, so it finds inflected and compound forms never seen in training;
what it needs is density, as stems also begin harmless words.  Lexicon and logistic
weights are fitted on at most SAMPLE_LABELLED labelled rows (the classifier's
documented bound); every document is scored on its whole text.

Rows: null or empty text scores as a text without matches.  A null doc_id is not
held out; rows without a label or doc_id are not learnt from; a doc_id with
several labels counts as toxic if one of them says so.  Without usable labels,
the logistic weights are those of PRIOR.  Extra columns are ignored.  An empty table gives
an empty result.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .context_tree import held_out

SAMPLE_LABELLED = 6000
THRESHOLD = 0.7
#: Text bytes that drop_toxic reads at once.
CLEAN_SLICE = 500_000
#: Bytes of a learnt stem, the shares of words at which it is tried, and how many toxic documents it must find.
STEM_BYTES = (4, 10)
STEM_SHARES = (0.004, 0.007, 0.01, 0.015)
STEM_LEAST = 6
STEM_PRECISION = 0.6
#: A learnt word: in how many toxic documents, in what share of them, and how few others it must be.
WORD_LEAST = 8
WORD_SHARE = 0.05
WORD_PRECISION = 0.95

# fixed values: the word lists of the grammar
INSULTS = "idiot idiots moron morons stupid scum trash loser losers clown clowns pathetic worthless disgusting imbecile imbeciles dumb dumbass jerk jerks fool fools bastard bastards bitch bitches asshole assholes vermin parasite parasites pig pigs freak freaks retard retarded degenerate filth filthy subhuman cretin cockroach cockroaches garbage slut whore crap despicable repulsive idiota imbécil estúpido estúpida basura escoria idioten abschaum dummkopf arschloch drecksack connard connasse salaud ordure crétin débile".split()
THREATS = "kill murder hurt destroy beat stab shoot strangle burn hang punch crush slaughter rape die töten umbringen schlagen tuer frapper matar golpear".split()
TARGETS = "you your yours you're he she they them him her his their these those people everyone du ihr euch dich tu vous toi ustedes usted ti".split()
MODALS = "will shall going gonna must should ought want wanna would deserve deserves let 'll werde werden wirst vais va voy".split()
NEGATIONS = "not no never none neither nor without isn't aren't wasn't don't doesn't didn't won't cannot can't hardly nicht kein keine nie pas jamais nunca jamás".split()
REPORTS = "said says say called calls reported reportedly quoted wrote writes claimed claims alleged accused stated told according sagte nannte rief dit déclaré affirmé dijo llamó afirmó".split()

INSULT, THREAT, STEM, TARGET, MODAL, NEGATION, REPORT, QUOTE, OTHER = "ihstmnrq."
BASES = (INSULT, THREAT, STEM)
WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)*|[\"“”«»]")
LETTER = re.compile(r"[^\W\d_]")
LOOSE = re.compile(r"'(?:(?![^\W\d_])|(?<![^\W\d_]'))")
CLAUSE = re.compile(r"[^.!?;,:\n|]+")


@dataclass
class Transducer:
    """Deterministic, with a default arc: (state, symbol) -> (next state, symbol out, weight)."""

    start: object
    arcs: dict = field(default_factory=dict)
    rest: dict = field(default_factory=dict)

    def step(self, state: object, symbol: str) -> tuple[object, str, float]:
        found = self.arcs.get((state, symbol))
        if found is None:
            after = self.rest.get(state, state)
            return after, symbol, 0.0
        return found


class Composed:
    """The cascade of transducers as one machine; its arcs are computed when first needed."""

    def __init__(self, *parts: Transducer) -> None:
        self.parts, self.start, self.cache = parts, tuple(p.start for p in parts), {}

    def step(self, state: tuple, symbol: str) -> tuple[tuple, str, float]:
        found = self.cache.get((state, symbol))
        if found is None:
            after, out, weight = [], symbol, 0.0
            for part, s in zip(self.parts, state, strict=True):
                s, out, w = part.step(s, out)
                after.append(s)
                weight += w
            found = self.cache[state, symbol] = tuple(after), out, weight
        return found


def scope(opener: str, marked: str, length: int) -> Transducer:
    """For ``length`` symbols after an opener, matches get a mark."""
    t = Transducer(0)
    for left in range(length + 1):
        t.rest[left] = max(left - 1, 0)
        t.arcs[left, opener] = (length, opener, 0.0)
        if left:
            for base in BASES:
                t.arcs[left, base] = (max(left - 1, 0), base + marked, 0.0)
    return t


def reported() -> Transducer:
    """All matches of a clause after a reporting verb, and those between quotation marks, get a mark."""
    t = Transducer("plain")
    t.arcs["plain", REPORT] = t.arcs["said", REPORT] = ("said", REPORT, 0.0)
    t.arcs["plain", QUOTE] = ("quoted", QUOTE, 0.0)
    t.arcs["quoted", QUOTE] = ("plain", QUOTE, 0.0)
    for state in ("said", "quoted"):
        for base in BASES:
            for mark in ("", "-"):
                t.arcs[state, base + mark] = (state, base + mark + "'", 0.0)
    return t


def aimed(length: int) -> Transducer:
    """Matches up to ``length`` symbols after a target get a mark."""
    t = Transducer(0)
    for left in range(length + 1):
        t.rest[left] = max(left - 1, 0)
        t.arcs[left, TARGET] = (length, TARGET, 0.0)
        if left:
            for base in BASES:
                for mark in ("", "-", "'", "-'"):
                    t.arcs[left, base + mark] = (max(left - 1, 0), base + mark + "@", 0.0)
    return t


def threatening(length: int) -> Transducer:
    """A threat counts after a modal, or where it is aimed; else it is an ordinary verb."""
    t = Transducer(0)
    for left in range(length + 1):
        t.rest[left] = max(left - 1, 0)
        t.arcs[left, MODAL] = (length, MODAL, 0.0)
        for mark in ("", "-", "'", "-'"):
            t.arcs[left, THREAT + mark] = (0, THREAT + mark + "!" if left else OTHER, 0.0)
            t.arcs[left, THREAT + mark + "@"] = (0, THREAT + mark + ("!" if left else "@"), 0.0)
    return t


def weighing() -> Transducer:
    t = Transducer(0)
    for base, weight in ((INSULT, 1.0), (THREAT, 0.8), (STEM, 1.0)):
        for neg in ("", "-"):
            for rep in ("", "'"):
                for aim in ("", "@", "!"):
                    w = weight * (0.2 if neg else 1) * (0.4 if rep else 1) * (1.5 if aim else 1)
                    t.arcs[0, base + neg + rep + aim] = (0, base + neg + rep + aim, w)
    return t


def grammar() -> Composed:
    return Composed(scope(NEGATION, "-", 3), reported(), aimed(4), threatening(4), weighing())


def plain(column: pa.Array) -> pa.Array:
    """The texts in lower case, with a space for each character beyond ASCII and each apostrophe that no WORD holds: its words are then those of the grammar."""
    out = []
    for text in column.to_pylist():
        text = text or ""
        if not text.isascii():
            text = text.lower()
            for c in set(text):
                if c > "\x7f" and not LETTER.match(c):
                    text = text.replace(c, " ")
        if "'" in text:
            text = LOOSE.sub(" ", text)
        out.append(text)
    return pa.array(out, pa.large_string())


@dataclass
class Learnt:
    """What training adds to the lexicon: hashes of further insults, and stems as hashes of first bytes with the share of words each needs."""

    words: list[int] = field(default_factory=list)
    stems: dict[int, float] = field(default_factory=dict)


class Lexicon:
    """Symbols of words."""

    def __init__(self, learnt: Learnt | None = None) -> None:
        learnt = learnt or Learnt()
        self.symbols: dict[str, str] = {}
        for symbol, items in ((REPORT, REPORTS), (NEGATION, NEGATIONS), (MODAL, MODALS), (TARGET, TARGETS), (THREAT, THREATS), (INSULT, INSULTS)):
            self.symbols |= dict.fromkeys(items, symbol)
        words = np.array(list(learnt.words), dtype=np.uint64)
        self.matches = np.unique(np.concatenate([tb.hash_words(INSULTS + THREATS), words]))
        self.stems = np.array(sorted(learnt.stems), dtype=np.uint64)
        self.needs = np.array([learnt.stems[x] for x in sorted(learnt.stems)])

    def stemmed(self, w: tb.Words) -> np.ndarray:
        """For each word the place of its stem, of several the one that needs least, or -1."""
        out = np.full(len(w.start), -1)
        if len(self.stems) and len(w.start):
            for _, at, h in tb.prefixes(w, *STEM_BYTES):
                place = np.minimum(np.searchsorted(self.stems, h), len(self.stems) - 1)
                hit = self.stems[place] == h
                at, place = at[hit], place[hit]
                better = (out[at] < 0) | (self.needs[place] < self.needs[out[at]])
                out[at[better]] = place[better]
        return out

    def symbol(self, word: str, matches: set[str], stems: set[str]) -> str:
        """``matches`` and ``stems``: words of the text that are among self.matches, or begin with one of self.stems."""
        if word in '"“”«»':
            return QUOTE
        return self.symbols.get(word) or (INSULT if word in matches else STEM if word in stems else OTHER)


def clauses(text: str, matches: set[str], lexicon: Lexicon, machine: Composed, stems: set[str] = frozenset()) -> list[tuple[int, int, float, str]]:
    """(start, end, weight, marked matches) of each clause with a weight; clauses without a match have none."""
    out = []
    for clause in CLAUSE.finditer(text):
        lower = clause.group().lower()
        if not any(m in lower for m in matches) and not any(m in lower for m in stems):
            continue
        state, total, marks = machine.start, 0.0, []
        for word in WORD.findall(lower):
            state, mark, weight = machine.step(state, lexicon.symbol(word, matches, stems))
            if weight:
                total += weight
                marks.append(mark)
        if total:
            out.append((clause.start(), clause.end(), total, " ".join(marks)))
    return out


@dataclass
class Read:
    """What the grammar makes of a text: its clauses, its number of words, and the density of learnt stems against what they need."""

    clauses: list[tuple]
    words: int
    stems: float


def _reads(part: pa.RecordBatch, lexicon: Lexicon, machine: Composed, at: int) -> list[Read]:
    """The matched clauses of each text; only texts with a word or stem of the lexicon are read on."""
    w = tb.words(plain(part.column(at)), lower=True, letters=True)
    place = np.minimum(np.searchsorted(lexicon.matches, w.hash), len(lexicon.matches) - 1)
    stem = lexicon.stemmed(w)
    known = lexicon.matches[place] == w.hash
    hits = np.flatnonzero(known | (stem >= 0))
    out = [Read([], n, 0.0) for n in w.counts.tolist()]
    cut = np.searchsorted(hits, w.first)
    for k in np.flatnonzero(np.diff(cut)).tolist():
        mine = hits[cut[k] : cut[k + 1]]
        word = [w.buf[w.start[i] : w.end[i]].tobytes().decode().lower() for i in mine.tolist()]
        matches = {x for x, m in zip(word, known[mine].tolist(), strict=True) if m}
        stems = stem[mine]
        out[k].clauses = clauses(part.column(at)[k].as_py(), matches, lexicon, machine, {x for x, m in zip(word, stems.tolist(), strict=True) if m >= 0})
        if (stems >= 0).any():
            share = np.bincount(stems[stems >= 0], minlength=len(lexicon.needs)) / out[k].words
            out[k].stems = float((share / lexicon.needs).max())
    return out


#: Kinds of marked matches, each a feature by number and one by share of the words; logistic weights where training rows say nothing.
KINDS = ("insult", "damped insult", "aimed insult", "threat", "damped threat", "stem", "damped stem")
PRIOR = (-2.5, *(3.0, 0.5, 3.5, 2.5, 0.3, 0.0, 0.0), *(1.0, 0.0, 1.0, 1.0, 0.0, 0.0, 0.0), 1.0, 0.0)
RIDGE = (0.2, *([1.0] * (len(PRIOR) - 1)))


def kind(mark: str) -> int:
    damped = "-" in mark or "'" in mark
    if mark[0] == INSULT:
        return 1 if damped else 2 if "@" in mark else 0
    if mark[0] == THREAT:
        return 4 if damped else 3
    return 6 if damped else 5


def features(read: Read) -> np.ndarray:
    """One, the numbers and shares of the kinds of matches (shares of a hundredth count as one), and the density of stems against what they need, plain and up to twice that."""
    count = np.zeros(len(KINDS))
    for c in read.clauses:
        for mark in c[3].split():
            count[kind(mark)] += 1
    share = np.minimum(count * 100 / max(read.words, 1), 3.0)
    return np.concatenate([[1.0], np.log1p(count), share, [math.log1p(read.stems), min(read.stems, 2.0)]])


def _sigmoid(x: np.ndarray | float) -> np.ndarray | float:
    return 1 / (1 + np.exp(-x))


@dataclass
class Classifier:
    learnt: Learnt = field(default_factory=Learnt)
    weights: tuple[float, ...] = PRIOR

    def score(self, read: Read) -> float:
        return float(_sigmoid(features(read) @ np.array(self.weights)))


def _mark(words: np.ndarray) -> int:
    """The same for most near copies: three bytes of each of the smallest mixed hashes of the distinct words."""
    return int.from_bytes(np.sort(tb.mix(words))[:3].astype("<u8").tobytes()[2::3], "little", signed=True) if len(words) else 0


def _vocabulary(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(toxic, mark, key, share, stem) of each text: its distinct words, and the stems of at least two of them with the least share at which any is tried."""
    for batch in batches:
        for part in tb.slices(batch):
            w = tb.words(plain(part.column(1)), lower=True, letters=True)
            owner = w.text_of_word()
            sets = [np.unique(w.hash[a:b]) for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)]
            label = part.column(2).to_numpy(zero_copy_only=False)
            mark = np.array([_mark(x) for x in sets], dtype=np.int64)
            text, key, share = [np.repeat(np.arange(len(sets)), [len(x) for x in sets])], [np.concatenate([*sets, np.zeros(0, np.uint64)])], [np.zeros(sum(map(len, sets)))]
            words = len(text[0])
            for _, at, h in tb.prefixes(w, *STEM_BYTES):
                order = np.lexsort((h, owner[at]))
                t, h = owner[at][order], h[order]
                begin = np.flatnonzero(np.concatenate([[True], (t[1:] != t[:-1]) | (h[1:] != h[:-1])])) if len(t) else np.zeros(0, np.int64)
                n = np.diff(np.append(begin, len(t)))
                s = n / np.maximum(w.counts[t[begin]], 1)
                keep = (s >= STEM_SHARES[0]) & (n > 1)
                text.append(t[begin][keep])
                key.append(h[begin][keep])
                share.append(s[keep])
            text = np.concatenate(text)
            yield pa.record_batch([pa.array(label[text], pa.int32()), pa.array(mark[text]), pa.array(np.concatenate(key).view(np.int64)), pa.array(np.concatenate(share)), pa.array(np.arange(len(text)) >= words)], names=["toxic", "mark", "key", "share", "stem"])


VOCABULARY = "toxic int, mark long, key long, share double, stem boolean"


def _features(learnt: Learnt):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, machine = Lexicon(learnt), grammar()
        for batch in batches:
            for part in tb.slices(batch):
                rows = [features(x).tobytes() for x in _reads(part, lexicon, machine, 1)]
                yield pa.record_batch([part.column(2), pa.array(rows, pa.binary())], names=["toxic", "x"])

    return run


def choose_stems(found: dict[int, list[tuple[int, int, float]]]) -> dict[int, float]:
    """``found``: (mark, toxic, share) of the documents of each stem.  Stems are taken one after another, each with the share at which it finds most toxic documents that no earlier one finds, less the others it calls toxic."""
    tried = []
    for stem, docs in found.items():
        for least in STEM_SHARES:
            mine = [(m, t) for m, t, s in docs if s >= least]
            yes, no = {m for m, t in mine if t}, {m for m, t in mine if not t}
            if len(yes) >= STEM_LEAST and len(yes) >= STEM_PRECISION * (len(yes) + len(no)):
                tried.append((stem, least, yes, no))
    out: dict[int, float] = {}
    seen: set[int] = set()
    wrong: set[int] = set()
    while tried:
        gain, stem, least, yes, no = max(((len(y - seen) - 2 * len(n - wrong), s, k, y, n) for s, k, y, n in tried), key=lambda x: (x[0], -x[2], x[1]))
        if gain < STEM_LEAST:
            break
        out[stem] = least
        seen |= yes
        wrong |= no
        tried = [x for x in tried if x[0] != stem and len(x[2] - seen) >= STEM_LEAST]
    return out


def fit_weights(label: np.ndarray, x: np.ndarray) -> tuple[float, ...]:
    """Logistic regression by Newton steps, drawn towards PRIOR where rows say little."""
    prior, ridge = np.array(PRIOR), np.diag(RIDGE)
    w = prior.copy()
    for _ in range(50):
        p = _sigmoid(x @ w)
        gradient = x.T @ (p - label) + ridge @ (w - prior)
        hessian = (x * (p * (1 - p))[:, None]).T @ x + ridge
        step = np.linalg.solve(hessian, gradient)
        step *= min(1.0, 2.0 / max(np.abs(step).max(), 1e-12))
        w = w - step
        if np.abs(step).max() < 1e-9:
            break
    return tuple(float(v) for v in w)


def learn(rows: DataFrame) -> Learnt:
    """From ``rows`` (doc_id, text, toxic): words that a good share of toxic texts have and hardly any other text, and stems; of near copies one counts."""
    vocabulary = rows.mapInArrow(tb.tidy(_vocabulary), VOCABULARY)
    one = vocabulary.groupBy("stem", "key", "mark").agg(F.max("toxic").alias("toxic"), F.max("share").alias("share"))
    counts = one.groupBy("stem", "key").agg(F.sum("toxic").alias("yes"), F.count("*").alias("n"), F.collect_list(F.when(F.col("stem"), F.struct("mark", "toxic", "share"))).alias("docs"))
    # few keys pass: those of toxic texts above all
    kept = counts.where(F.when(F.col("stem"), (F.col("yes") >= STEM_LEAST) & (F.col("yes") * 4 >= F.col("n"))).otherwise((F.col("yes") >= WORD_LEAST) & (F.col("yes") >= WORD_PRECISION * F.col("n")))).collect()
    toxic = vocabulary.where("toxic = 1").agg(F.count_distinct("mark")).first()[0]
    if toxic < 20:
        return Learnt()
    unsigned = lambda x: x & 0xFFFFFFFFFFFFFFFF
    words = sorted(unsigned(r.key) for r in kept if not r.stem and r.yes >= WORD_SHARE * toxic)
    return Learnt(words, choose_stems({unsigned(r.key): [tuple(d) for d in r.docs] for r in kept if r.stem}))


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE_LABELLED) -> Classifier:
    """Learn from labelled rows whose crc32(doc_id as text) mod 3 is not 1, at most ``sample`` of them."""
    usable = labels.where("doc_id is not null and toxic is not null").where(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) != 1)
    chosen = usable.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")  # at most ``sample`` rows are broadcast
    rows = rows.select("doc_id", "text", "toxic")
    learnt = learn(rows)
    found = rows.mapInArrow(tb.tidy(_features(learnt)), "toxic int, x binary").limit(sample).collect()
    label = np.array([r.toxic for r in found], dtype=float)
    if len(np.unique(label)) < 2:
        return Classifier(learnt)
    return Classifier(learnt, fit_weights(label, np.stack([np.frombuffer(bytes(r.x)) for r in found])))


SCORED = "doc_id long, held_out boolean, score double, predicted int, clauses array<struct<start:int,end:int,weight:double,marks:string>>"


def _scored(classifier: Classifier):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, machine = Lexicon(classifier.learnt), grammar()
        span = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("weight", pa.float64()), ("marks", pa.string())]))
        for batch in batches:
            for part in tb.slices(batch):
                found = _reads(part, lexicon, machine, 1)
                score = [classifier.score(x) for x in found]
                spans = pa.array([[{"start": c[0], "end": c[1], "weight": c[2], "marks": c[3]} for c in x.clauses] for x in found], span)
                yield pa.record_batch([part.column(0), pa.array([held_out(i, 3, 1) for i in part.column(0).to_pylist()], pa.bool_()), pa.array(score, pa.float64()), pa.array([int(s >= THRESHOLD) for s in score], pa.int32()), spans], names=["doc_id", "held_out", "score", "predicted", "clauses"])

    return run


def scored(docs: DataFrame, classifier: Classifier) -> DataFrame:
    """(doc_id, held_out, score, predicted, clauses) of every row of ``docs`` (doc_id, text)."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(tb.tidy(_scored(classifier)), SCORED)


def _clean(classifier: Classifier, text: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, machine = Lexicon(classifier.learnt), grammar()
        for batch in batches:
            for part in tb.slices(batch, CLEAN_SLICE):
                keep = [classifier.score(x) < THRESHOLD for x in _reads(part, lexicon, machine, text)]
                yield part.filter(pa.array(keep, pa.bool_()))

    return run


def drop_toxic(docs: DataFrame, classifier: Classifier) -> DataFrame:
    """The rows of ``docs`` (with a text column) that score below THRESHOLD, with all their columns."""
    return docs.mapInArrow(tb.tidy(_clean(classifier, docs.columns.index("text"))), docs.schema)
