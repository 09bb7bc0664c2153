"""Toxicity by fuzzy lexicon matching in context.

A lexicon trie holds toxic terms and, marked ``stem``, word beginnings; both are learned from the labelled sample (terms whose documents are
almost always toxic, in a fair share of them) on top of a small fixed list. Levenshtein automata of all terms, intersected with the trie, run as one lazily built
deterministic automaton over the letters of a word: a state is the set of (trie node, edits used) pairs. Words within one edit of a term of four
letters or more are misspellings of it, unless they are words of their own: everyday neighbours of the fixed terms, and any word of a clean document of the
sample. Stems match exactly and accept any ending. Each distinct word is run once per worker and remembered.

Every hit is scored in a window of tokens around it: quotation marks and reporting verbs speak for a quotation, second-person words and
further hits for abuse. Counts of hits by kind and context feed a logistic regression fitted on the same sample.

Defined cases: null and empty texts are scored by the intercept alone; without labelled rows of both kinds only the fixed list speaks; labels
repeated for an id count once (the largest); very long texts are scored whole, word by word; ties and repeated rows get equal scores; extra columns
are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import short_batches

# Seed lexicon and context cues.
SEED_TERMS = "idiot moron stupid scum loser pathetic disgusting worthless trash clown imbecile bastard asshole bitch retard dumbass".split()
SECOND_PERSON = frozenset("you your yours yourself du dich dir dein deine tu te toi ton votre vous tus usted vosotros".split())
REPORTING = frozenset("said says wrote writes quoted quote called quoting sagte schrieb zitat dit écrit dijo escribió".split())
#: Everyday words one edit away from a seed term.
NEIGHBOURS = frozenset(
    "idiom moon moor maroon scam scums slum scud closer lover lower loner loses lose poser losers crown blown flown clowns crash brash thrash tract batch botch ditch hitch pitch witch birch itch butch "
    "regard regards rewards petard dastard stupor worthies".split()
)
QUOTES = frozenset("\"'“”„«»‘’`")

WINDOW = 8
FUZZY_LENGTH = 4  #: terms of so many letters may be misspelled by one edit
SAMPLE_PER_CLASS = 2500  #: labelled documents drawn for each label
SAMPLE_DOC_CHARS = 20_000
#: A learned term or stem needs so many toxic documents, and this share of all toxic ones in the sample: rare words are toxic by chance.
MIN_SUPPORT, STEM_SUPPORT, SUPPORT_SHARE = 3, 6, 0.02
MIN_PRECISION = 0.98
STEM_WORDS = 3  #: distinct words a stem must begin
STEM_LENGTHS = range(3, 10)
MAX_TERMS = 4000
MEMORY_WORDS = 400_000

_WORD = re.compile(r"[^\W\d_]+(?:[@0$!1*3][^\W\d_]+)*")
_LEET = str.maketrans("@0$!13", "aosiie")

EXACT, STEM, FUZZY = 1, 2, 3


class FuzzyLexicon:
    """Deterministic automaton of all terms within ``edits`` edits, built state by state as words reach it."""

    def __init__(self, terms: list[str], stems: list[str], edits: int = 1, words: frozenset[str] = frozenset()):
        self.edits = edits
        self.words = words  #: words of their own, never taken for misspellings
        self.nodes: list[dict[str, int]] = [{}]
        self.final: list[int] = [0]
        self.longest: list[int] = [0]  #: whether some term below the node is long enough to be misspelled
        for kind, words in ((STEM, stems), (EXACT, terms)):
            for w in words:
                at = 0
                self.longest[0] = max(self.longest[0], len(w) * (kind == EXACT))
                for ch in w:
                    nxt = self.nodes[at].get(ch)
                    if nxt is None:
                        nxt = self.nodes[at][ch] = len(self.nodes)
                        self.nodes.append({})
                        self.final.append(0)
                        self.longest.append(0)
                    at = nxt
                    self.longest[at] = max(self.longest[at], len(w) * (kind == EXACT))
                self.final[at] = max(self.final[at], kind) if self.final[at] != EXACT else EXACT
                if kind == EXACT:
                    self.final[at] = EXACT
        self._reset()

    def _reset(self) -> None:
        self.ids: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.steps: list[dict[str, int]] = []
        self.verdict: list[int] = []
        self._id(self._close({(0, 0)}))

    def __getstate__(self):
        return (self.edits, self.nodes, self.final, self.longest, self.words)

    def __setstate__(self, state):
        self.edits, self.nodes, self.final, self.longest, self.words = state
        self._reset()

    def _close(self, pairs: set[tuple[int, int]]) -> frozenset:
        """Add what deletions of term letters reach, and keep the least edits of each node."""
        best: dict[int, int] = {}
        todo = list(pairs)
        while todo:
            node, e = todo.pop()
            if best.get(node, 99) <= e:
                continue
            best[node] = e
            if e < self.edits:
                todo += [(n, e + 1) for n in self.nodes[node].values() if self.longest[n] >= FUZZY_LENGTH]
        return frozenset(best.items())

    def _id(self, pairs: frozenset) -> int:
        if pairs not in self.ids:
            self.ids[pairs] = len(self.sets)
            self.sets.append(pairs)
            self.steps.append({})
            kinds = {EXACT if not e and self.final[n] == EXACT else FUZZY if e and self.final[n] == EXACT and self.longest[n] >= FUZZY_LENGTH else 0 for n, e in pairs}
            self.verdict.append(EXACT if EXACT in kinds else FUZZY if FUZZY in kinds else 0)
        return self.ids[pairs]

    def _step(self, state: int, ch: str) -> int:
        out = set()
        for node, e in self.sets[state]:
            if (n := self.nodes[node].get(ch)) is not None:
                out.add((n, e))
            if e < self.edits and self.longest[node] >= FUZZY_LENGTH:
                out.add((node, e + 1))  # an extra letter
                out.update((n, e + 1) for n in self.nodes[node].values() if self.longest[n] >= FUZZY_LENGTH)  # another letter
        nxt = self._id(self._close(out)) if out else -1
        self.steps[state][ch] = nxt
        return nxt

    def match(self, word: str) -> int:
        """0, EXACT, STEM or FUZZY."""
        if len(self.sets) > 50_000:
            self._reset()
        at, node, stem = 0, 0, False
        for i, ch in enumerate(word):
            nxt = self.steps[at].get(ch)
            at = self._step(at, ch) if nxt is None else nxt
            if node >= 0:
                node = self.nodes[node].get(ch, -1)
                stem = stem or (node >= 0 and self.final[node] == STEM)
            if at < 0:
                break
        got = self.verdict[at] if at >= 0 else 0
        if got == FUZZY and word in self.words:
            got = 0
        return EXACT if got == EXACT else STEM if stem else got


def distance(a: str, b: str) -> int:
    """Plain Levenshtein distance (the reference of the tests)."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        prev, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            prev, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, prev + (x != y))
    return row[-1]


FEATURES = ("exact", "stem", "fuzzy", "abuse", "quoted", "dense", "any", "rate")


class ToxicityModel:
    def __init__(self, lexicon: FuzzyLexicon, weights: np.ndarray):
        self.lexicon, self.weights = lexicon, weights
        self.seen: dict[str, int] = {}

    def __getstate__(self):
        return (self.lexicon, self.weights)

    def __setstate__(self, state):
        self.lexicon, self.weights = state
        self.seen = {}

    def _kind(self, token: str) -> int:
        got = 0
        for w in _WORD.findall(token.lower()):
            kind = self.lexicon.match(w) or (self.lexicon.match(w.translate(_LEET)) if not w.isalpha() else 0)
            got = kind if not got or (kind and kind < got) else got
        return got

    def hits(self, text: str | None) -> tuple[list[str], list[tuple[int, int]]]:
        """Tokens, and (position, kind) of each token with a term."""
        tokens = (text or "").split()
        seen = self.seen
        for t in {t for t in tokens if t not in seen}:
            if len(seen) >= MEMORY_WORDS:
                seen.clear()
            seen[t] = self._kind(t)
        got = list(map(seen.get, tokens))
        if None in got:  # the memory was emptied meanwhile
            got = [self._kind(t) if k is None else k for t, k in zip(tokens, got)]
        return tokens, [(i, k) for i, k in enumerate(got) if k] if any(got) else []

    def context(self, tokens: list[str], at: int, positions: set[int]) -> tuple[bool, bool, bool]:
        """Whether a hit is quoted, addressed at somebody, and has another hit in its window."""
        near = range(max(0, at - WINDOW), min(len(tokens), at + WINDOW + 1))
        words = [tokens[i].lower().strip(".,;:!?()\"'") for i in near]
        left = any(tokens[i][:1] in QUOTES for i in near if i <= at)
        right = any(tokens[i].rstrip(".,;:!?")[-1:] in QUOTES for i in near if i >= at)
        return (left and right) or bool(REPORTING & set(words)), bool(SECOND_PERSON & set(words)), any(i in positions and i != at for i in near)

    def features(self, text: str | None) -> np.ndarray:
        tokens, found = self.hits(text)
        f = np.zeros(len(FEATURES))
        if found:
            positions = {i for i, _ in found}
            marks = [self.context(tokens, i, positions) for i, _ in found]
            kinds = Counter(k for (_, k), m in zip(found, marks) if not m[0])
            quoted = sum(m[0] for m in marks)
            f[:] = [math.log1p(kinds[EXACT]), math.log1p(kinds[STEM]), math.log1p(kinds[FUZZY]), math.log1p(sum(m[1] and not m[0] for m in marks)), math.log1p(quoted), math.log1p(sum(m[2] for m in marks)), float(quoted < len(found)), len(found) / len(tokens)]
        return f

    def score(self, text: str | None) -> float:
        z = float(self.features(text) @ self.weights[:-1] + self.weights[-1])
        return 1 / (1 + math.exp(-max(-50.0, min(50.0, z))))


#: Weights before any evidence (features, then the intercept); the ridge pulls towards them, so kinds of hits that the sample lacks still count.
PRIOR = np.array([2.5, 2.5, 1.5, 0.5, -0.5, 0.5, 2.0, 0.0, -3.0])


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.3, steps: int = 40) -> np.ndarray:
    """Newton steps of a logistic regression with a ridge around PRIOR; the last weight is the intercept."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w = PRIOR.copy()
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x.T * (p * (1 - p))) @ x + np.diag(penalty + 1e-9), x.T @ (p - y) + penalty * (w - PRIOR))
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w


def labelled_sample(docs: DataFrame, labels: DataFrame, keep: Column, per_class: int = SAMPLE_PER_CLASS) -> list[tuple[str, int]]:
    """At most ``per_class`` texts of each label, by a hash of the id; ids are drawn first, so the broadcast holds 2 * per_class rows at most."""
    marks = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & keep).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    first = lambda side: marks.filter(side).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
    drawn = first(F.col("toxic") > 0).unionByName(first(F.col("toxic") <= 0))
    rows = docs.filter(F.col("text").isNotNull() & (F.length("text") <= SAMPLE_DOC_CHARS)).select("doc_id", "text").join(F.broadcast(drawn), "doc_id")
    got = rows.dropDuplicates(["doc_id"]).orderBy("doc_id").collect()
    return [(r["text"], int(r["toxic"] > 0)) for r in got]


def learn_lexicon(sample: list[tuple[str, int]]) -> tuple[list[str], list[str]]:
    """Terms and stems whose documents are nearly all toxic. A stem must add words beyond one term and is dropped if a shorter one holds."""
    hit: list[Counter] = [Counter(), Counter()]
    starts: list[Counter] = [Counter(), Counter()]
    for text, y in sample:
        words = {w for w in _WORD.findall(text.lower())}
        hit[y].update(words)
        starts[y].update({w[:n] for w in words for n in STEM_LENGTHS if len(w) > n})
    toxic = sum(y for _, y in sample)
    scale = max(1, sum(1 - y for _, y in sample)) / max(1, sum(y for _, y in sample))
    sure = lambda c, w, support: c[1][w] >= max(support, SUPPORT_SHARE * toxic) and c[1][w] * scale >= MIN_PRECISION * (c[1][w] * scale + c[0][w])
    terms = [w for w in hit[1] if len(w) >= 3 and sure(hit, w, MIN_SUPPORT)]
    begun = Counter(w[:n] for w in hit[1] for n in STEM_LENGTHS if len(w) > n)
    stems: list[str] = []
    for s in sorted((s for s in starts[1] if begun[s] >= STEM_WORDS and sure(starts, s, STEM_SUPPORT)), key=lambda s: (len(s), s)):
        if any(s.startswith(t) for t in stems):
            continue
        while True:  # the longest stem of the same documents
            longer = [s + c for c in {w[len(s)] for w in hit[1] if len(w) > len(s) + 1 and w.startswith(s)} if starts[1][s + c] == starts[1][s] and begun[s + c] >= STEM_WORDS]
            if not longer:
                break
            s = longer[0]
        if not any(s.startswith(t) for t in stems):
            stems.append(s)
    top = sorted(terms, key=lambda w: (-hit[1][w], w))[:MAX_TERMS]
    return sorted({*top, *SEED_TERMS}), stems[:MAX_TERMS]


def lexicon_of(sample: list[tuple[str, int]]) -> FuzzyLexicon:
    """Lexicon of a sample; words of its clean documents that look like misspellings are words of their own."""
    terms, stems = learn_lexicon(sample)
    fuzzy = FuzzyLexicon(terms, stems)
    clean = {w for text, y in sample if not y for w in _WORD.findall(text.lower())}
    return FuzzyLexicon(terms, stems, words=frozenset(w for w in clean if fuzzy.match(w) == FUZZY) | NEIGHBOURS)


def fit(docs: DataFrame, labels: DataFrame, keep: Column, per_class: int = SAMPLE_PER_CLASS) -> ToxicityModel:
    """Lexicon on one half of the sample, weights on the other half, then the lexicon on all of it: weights are not fitted on memorised words."""
    sample = labelled_sample(docs, labels, keep, per_class)
    if len({y for _, y in sample}) < 2:
        return ToxicityModel(FuzzyLexicon(SEED_TERMS, [], words=NEIGHBOURS), PRIOR)
    x, y = [], []
    for fold in (0, 1):
        model = ToxicityModel(lexicon_of([s for i, s in enumerate(sample) if i % 2 == fold]), np.zeros(len(FEATURES) + 1))
        for i, (text, label) in enumerate(sample):
            if i % 2 != fold:
                x.append(model.features(text))
                y.append(label)
    return ToxicityModel(lexicon_of(sample), fit_logistic(np.array(x), np.array(y, float)))


def score_documents(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """``doc_id``, ``score``, ``predicted`` and the number of hits of every document."""
    spark = docs.sparkSession
    short_batches(spark)
    shared = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            got = [m.score(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.float64()), pa.array([int(s >= 0.5) for s in got], pa.int32())], ["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double, predicted int")
