"""Language identification by cross-parsing: a text is cut greedily into the longest phrases that occur in a language's labelled text, and the
language needing the fewest phrases, normalised, wins.

Labelled text of each language, as it runs (letters, and one gap between words), goes into a suffix automaton whose paths are all its
substrings. A document is read in its own order against each automaton; where there is no transition a phrase ends and the next starts at the same
letter, so phrases cross words. Documents are read in pieces of PIECE letters that advance together; a phrase ends at a piece's border, which adds
one phrase in PIECE letters to every language alike. The score of a language is ``phrases * log2(states) / letters``, an entropy estimate in bits a
letter; ``log2(states)`` makes languages of unequal training size comparable.

The automata are fitted on a bounded sample: of each language documents in the order of a hash of the id, up to SAMPLE_DOCS of them and until
SAMPLE_LETTERS characters are reached (a longer text gives its first ones); where there are so many languages that this would pass TOTAL_LETTERS, each gets an equal share. No language is left
out, and every document is classified over its whole text.

Defined cases: null, empty and letterless texts give ``und`` with score 0; ties go to the alphabetically first language; without any
training row every text is ``und``; a very long text is read in slices; repeated rows get equal answers; an empty table gives no rows; columns of the input
named like those of the answer are replaced.
"""

from __future__ import annotations

import math
import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import short_batches

SAMPLE_DOCS = 300
SAMPLE_LETTERS = 40_000
TOTAL_LETTERS = 4_000_000  #: characters of all languages together
LEAST_LETTERS = 400
PIECE = 256
SLICE = 1 << 20  #: characters of a text that are decoded at once
UNKNOWN = "und"

GAP = 1  #: code of whatever stands between words


@cache
def _kinds() -> np.ndarray:
    """For each code point: 2 a letter, 1 a mark that belongs to a word, 0 anything else."""
    out = np.zeros(0x110000, np.uint8)
    for i in range(0x110000):
        c = unicodedata.category(chr(i))[0]
        if c == "L":
            out[i] = 2
        elif c == "M":
            out[i] = 1
    return out


def word_points(text: str) -> tuple[np.ndarray, int]:
    """Code points of the words of a text in lower case, -1 for each gap between them, and the number of letters."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    kinds = _kinds()[points]
    inside = kinds > 0
    points[~inside] = -1
    keep = inside.copy()
    keep[1:] |= inside[:-1]  # of each run of other characters the first one
    return points[keep], int((kinds == 2).sum())


def suffix_automaton(texts: list[np.ndarray], letters: int) -> np.ndarray:
    """Dense transition table (states x codes, 0 = none; state 1 is the start) of the generalised suffix automaton of coded texts."""
    nexts: list[dict[int, int]] = [{}, {}]
    link, length = [0, 0], [0, 0]
    for w in texts:
        last = 1
        for c in w.tolist():
            if (q := nexts[last].get(c)) is not None:
                if length[q] == length[last] + 1:
                    last = q
                    continue
                clone = len(nexts)
                nexts.append(dict(nexts[q]))
                length.append(length[last] + 1)
                link.append(link[q])
                link[q] = clone
                p = last
                while p and nexts[p].get(c) == q:
                    nexts[p][c] = clone
                    p = link[p]
                last = clone
                continue
            cur = len(nexts)
            nexts.append({})
            length.append(length[last] + 1)
            link.append(0)
            p = last
            while p and c not in nexts[p]:
                nexts[p][c] = cur
                p = link[p]
            if not p:
                link[cur] = 1
            else:
                q = nexts[p][c]
                if length[q] == length[p] + 1:
                    link[cur] = q
                else:
                    clone = len(nexts)
                    nexts.append(dict(nexts[q]))
                    length.append(length[p] + 1)
                    link.append(link[q])
                    while p and nexts[p].get(c) == q:
                        nexts[p][c] = clone
                        p = link[p]
                    link[q] = link[cur] = clone
            last = cur
    dense = np.zeros((len(nexts), letters), np.int32)
    for s, edges in enumerate(nexts):
        for c, t in edges.items():
            dense[s, c] = t
    return dense


class CrossParser:
    """Automata of all languages."""

    def __init__(self, samples: dict[str, list[str]], letters: int = SAMPLE_LETTERS):
        self.languages = sorted(samples)
        chosen: dict[str, list[np.ndarray]] = {}
        for lang in self.languages:
            used, own = 0, []
            for text in samples[lang]:
                points, _ = word_points(text)
                points = points[: max(0, letters - used)]
                used += len(points)
                if len(points):
                    own.append(points)
            chosen[lang] = own
        known = np.unique(np.concatenate([p for own in chosen.values() for p in own] or [np.zeros(0, np.int64)]))
        self.points = known[known >= 0]  # code 0 is a letter of no language, 1 a gap, from 2 on the known letters
        self.size = len(self.points) + 2
        self.tables = [suffix_automaton([self.codes(p) for p in chosen[x]], self.size) for x in self.languages]
        self.bits = np.array([math.log2(max(2, len(t))) for t in self.tables])

    def codes(self, points: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.points, points), max(0, len(self.points) - 1))
        out = np.where(self.points[at] == points, at + 2, 0) if len(self.points) else np.zeros(len(points), np.int64)
        out[points < 0] = GAP
        return out

    def phrases(self, texts: list[np.ndarray]) -> np.ndarray:
        """Phrases (texts x languages) of coded texts; all pieces of all texts advance together."""
        out = np.zeros((len(texts), len(self.languages)), np.int64)
        length = np.array(list(map(len, texts)), np.int64)
        pieces = -(-length // PIECE)
        if not pieces.sum():
            return out
        owner = np.repeat(np.arange(len(texts)), pieces)
        nth = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = np.repeat(np.cumsum(length) - length, pieces) + nth * PIECE
        size = np.minimum(PIECE, length[owner] - nth * PIECE)
        order = np.argsort(-size, kind="stable")
        owner, start, size = owner[order], start[order], size[order]
        flat = np.concatenate(texts)
        alive = np.searchsorted(-size, -np.arange(1, int(size[0]) + 1), side="right")
        columns = [flat[start[:n] + pos] for pos, n in enumerate(alive)]
        for k, table in enumerate(self.tables):
            steps = table.ravel()
            state = np.ones(len(owner), np.int64)
            count = np.zeros(len(owner), np.int64)
            for c, n in zip(columns, alive):
                t = steps[state[:n] * self.size + c]
                broke = np.flatnonzero(t == 0)
                if len(broke):
                    # the phrase ends, the next starts here; a letter unknown to the language is a phrase of its own
                    fresh = table[1, c[broke]]
                    count[broke] += (state[broke] != 1).astype(np.int64) + (fresh == 0)
                    t[broke] = np.where(fresh == 0, 1, fresh)
                state[:n] = t
            count += state != 1
            out[:, k] = np.bincount(owner, count, len(texts))
        return out

    def entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Bits a letter of each text in each language, and its letters."""
        parts = [(i, t[x : x + SLICE]) for i, t in enumerate(texts) if t for x in range(0, len(t), SLICE)]
        total, letters = np.zeros((len(texts), len(self.languages))), np.zeros(len(texts), np.int64)
        group: list[tuple[int, np.ndarray]] = []
        waiting = 0
        for n, (i, part) in enumerate(parts):
            points, count = word_points(part)
            letters[i] += count
            group.append((i, self.codes(points)))
            waiting += len(points)
            if waiting >= SLICE or n == len(parts) - 1:
                np.add.at(total, [j for j, _ in group], self.phrases([c for _, c in group]))
                group, waiting = [], 0
        return total * self.bits / np.maximum(letters, 1)[:, None], letters

    def judge(self, texts: list[str | None]) -> list[tuple[str, float, float | None, float | None]]:
        """Of each text the language, a score (a logistic of the margin, 0.5 .. 1), bits a letter in it, and by how many bits the second needs more."""
        h, letters = self.entropies(texts)
        out = []
        for row, n in zip(h, letters):
            if not n or not self.languages:
                out.append((UNKNOWN, 0.0, None, None))
                continue
            best = int(np.argmin(row))
            if len(row) == 1:
                out.append((self.languages[0], 1.0, float(row[0]), None))
                continue
            margin = float(np.partition(row, 1)[1] - row[best])
            out.append((self.languages[best], float(1 / (1 + math.exp(-min(50.0, 4.0 * margin)))), float(row[best]), margin))
        return out

    def predict(self, text: str | None) -> tuple[str, float]:
        """Language and score."""
        return self.judge([text])[0][:2]


def training_sample(docs: DataFrame, keep: Column, per_language: int = SAMPLE_DOCS, letters: int = SAMPLE_LETTERS) -> tuple[dict[str, list[str]], int]:
    """Labelled texts of every language, by a hash of the id, and the characters each language may give. Only ids below a hash limit are ranked,
    about three times as many as are drawn; the texts of those drawn (bounded in characters) are fetched by a second scan."""
    labelled = docs.filter(keep & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()
    letters = max(LEAST_LETTERS, min(letters, TOTAL_LETTERS // max(1, len(counts))))
    rows = labelled.withColumn("_size", F.least(F.length("text"), F.lit(letters)))
    # below this hash lie about three times the documents wanted of a language, so few rows of it meet in the ranking
    share = F.lit(0)
    for r in counts:
        share = F.when(F.col("lang") == r["lang"], math.ceil(1e6 * min(1.0, 3 * per_language / r["n"]))).otherwise(share)
    near = rows.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share)
    ids = near.select("lang", "doc_id", F.xxhash64("text").alias("_h"), "_size").distinct()
    ordered = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id", "_h")
    drawn = ids.withColumn("r", F.row_number().over(ordered)).filter(F.col("r") <= per_language)
    before = F.sum("_size").over(ordered.rowsBetween(Window.unboundedPreceding, -1))
    drawn = drawn.withColumn("_before", F.coalesce(before, F.lit(0))).filter(F.col("_before") < letters)
    chosen = drawn.select(F.col("lang").alias("_l"), F.col("doc_id").alias("_d"), F.col("_h").alias("_dh"), "r")
    on = F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("lang") == F.col("_l")) & (F.xxhash64("text") == F.col("_dh"))
    found = rows.join(F.broadcast(chosen), on).select("lang", "r", F.substring("text", 1, letters).alias("text")).distinct()
    samples: dict[str, list[tuple[int, str]]] = {r["lang"]: [] for r in counts}
    for row in found.collect():
        samples[row["lang"]].append((row["r"], row["text"]))
    return {k: [t for _, t in sorted(v)] for k, v in samples.items() if v}, letters


def fit(docs: DataFrame, keep: Column, per_language: int = SAMPLE_DOCS) -> CrossParser:
    return CrossParser(*training_sample(docs, keep, per_language))


def identify(docs: DataFrame, model: CrossParser, carry: list[str] | None = None, detail: bool = False) -> DataFrame:
    """Columns ``carry`` of each document with ``lang_pred`` and ``score``; if ``detail``, also ``bits`` a letter and ``margin`` to the second."""
    spark = docs.sparkSession
    short_batches(spark)
    own = {"lang_pred": "string", "score": "double"} | ({"bits": "double", "margin": "double"} if detail else {})
    carry = [c for c in carry or ["doc_id"] if c not in own]
    shared = spark.sparkContext.broadcast(model)
    rows = docs.select(*carry, F.col("text").alias("_text"))
    schema = rows.drop("_text").schema
    for name, kind in own.items():
        schema = schema.add(name, kind)
    names = schema.fieldNames()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parser = shared.value
        for b in batches:
            told = list(zip(*parser.judge(b.column(b.num_columns - 1).to_pylist()))) or [()] * 4
            found = [pa.array(told[0], pa.string()), *[pa.array(x, pa.float64()) for x in told[1 : len(own)]]]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *found], names)

    return rows.mapInArrow(run, schema)
