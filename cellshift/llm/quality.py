"""Quality rules by distribution divergence: each document's character-class and common-word histograms are compared with language references.

1. Common words: of each value of ``lang`` the COMMON words that most documents of it hold, by exact counts over the whole corpus.
2. References: sums of the histograms over all documents that pass the base rules and the length guard, one pair for each language that has
   REF_WORDS words of them; junk does not shape what it is measured by.
3. The distance is Jensen-Shannon's (square root of the divergence in bits, 0 to 1) to the nearest reference, for classes and words apart.
4. Limits come from the corpus as well: documents of like length (a doubling of words is a band) have like noise, and a distance is far where it
   lies more than FENCE interquartile ranges above the third quartile of its band (an outer fence). Bands of fewer than BAND_DOCS documents take the
   limit of the next shorter one that has more.

A document is dropped if a base rule fails (fewer than 20 words, or words in repeated 8-word windows above 30 % of all) or a distance is far; below
GUARD_WORDS words no distance counts.

Defined cases: null text is empty (0 words, base_failed); a null lang joins the reference named ''; without any reference or limit the base
rules alone speak; ties of references go to the first name; repeated rows get equal verdicts; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, short_batches

SYMBOLS = b"#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
GUARD_WORDS = 50  #: no distance counts for a shorter document
COMMON = 100  #: common words of a language
VOCABULARY = 20_000  #: common words of all languages together, shared equally where languages are many
WORD_LETTERS = 15  #: a common word is no longer
REF_WORDS = 2_000  #: words that make a reference
BAND_DOCS = 50
FENCE = 4.0  #: interquartile ranges beyond the third quartile; three are usual, four reject half as many labelled clean documents
LEAST_LIMIT = 0.05  #: no limit is tighter
LEAST_SPREAD = 0.1  #: a range counts as this share of the third quartile at least, as documents may be all alike

CLASSES = ("lower", "upper", "digit", "space", "stop", "symbol", "other_ascii", "beyond_ascii")


def _class_table() -> np.ndarray:
    """Class of each byte value as a 256 x classes indicator; continuation bytes of UTF-8 count for nothing."""
    m = np.zeros((256, len(CLASSES)))
    for b in range(256):
        c = chr(b)
        if 0x80 <= b < 0xC0:
            continue
        k = 7 if b >= 0xC0 else 0 if c.islower() else 1 if c.isupper() else 2 if c.isdigit() else 3 if b in b" \t\n\r\x0b\x0c" else 4 if c in ".,;:!?" else 5 if b in SYMBOLS else 6
        m[b, k] = 1
    return m


_CLASS_OF = _class_table()
N_CLASS = len(CLASSES)


def word_index(vocabulary: list[str]) -> dict[bytes, int]:
    """Token forms, as they stand in texts, of each common word; slot 0 is every other word."""
    index: dict[bytes, int] = {}
    for i, w in enumerate(vocabulary, 1):
        for form in (w, w.capitalize(), w.upper()):
            for tail in ("", ",", ".", ";", ":", "!", "?"):
                index.setdefault((form + tail).encode(), i)
    return index


def repeat_words(words: list[bytes]) -> int:
    """Words that lie in an 8-word window found twice or more (the first included)."""
    n = len(words)
    if n <= WINDOW:
        return 0
    code = np.fromiter(map(hash, words), np.int64, n).view(np.uint64)
    m = n - WINDOW + 1
    roll = np.zeros(m, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(WINDOW):
            roll *= np.uint64(0x9E3779B97F4A7C15)
            roll += code[j : j + m]
    order = np.sort(roll)
    if not (order[1:] == order[:-1]).any():
        return 0  # equal windows have equal codes, so there is none
    ids: dict[bytes, int] = {}
    part = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    for step in (1, 2, 4):  # exact ids of windows of 2, 4, 8 words
        size = int(part.max()) + 1
        _, part = np.unique(part[:-step] * size + part[step:], return_inverse=True)
    twice = np.bincount(part)[part] > 1
    marks = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(marks, at, 1)
    np.add.at(marks, at + WINDOW, -1)
    return int((np.cumsum(marks[:-1]) > 0).sum())


def dup_lines(raw: bytes) -> int:
    lines = [x for x in raw.split(b"\n") if x.strip()]
    return len(lines) - len(set(lines))


def histograms(raw: bytes, words: list[bytes], index: dict[bytes, int], size: int) -> tuple[np.ndarray, np.ndarray]:
    by_byte = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    found = np.fromiter(map(index.get, words, (0,) * len(words)), np.int64, len(words))
    return by_byte @ _CLASS_OF, np.bincount(found, minlength=size).astype(float)


def base_failed(n: int, repeat: int) -> bool:
    return n < MIN_WORDS or 100 * repeat > MAX_REPEAT_PERCENT * n


def js_distance(p: np.ndarray, refs: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance (base 2) of a count vector to each row of ``refs`` (rows sum to 1)."""
    total = p.sum()
    if not total or not len(refs):
        return np.ones(max(1, len(refs)))
    p = p / total
    mid = (p + refs) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        a = np.where(p > 0, p * np.log2(p / mid), 0).sum(axis=1)
        b = np.where(refs > 0, refs * np.log2(refs / mid), 0).sum(axis=1)
    return np.sqrt(np.clip((a + b) / 2, 0, 1))


@dataclass
class References:
    """Vocabulary of common words, and normalised histograms of classes and words, one row a language."""

    vocabulary: list[str]
    names: list[str]
    classes: np.ndarray
    words: np.ndarray
    index: dict[bytes, int] = field(init=False, repr=False)

    def __post_init__(self):
        self.index = word_index(self.vocabulary)


def common_words(docs: DataFrame) -> list[str]:
    """Words held by most documents of each language, all languages together in one sorted list."""
    langs = docs.select(F.coalesce("lang", F.lit("")).alias("lang")).distinct().count()
    each = max(1, min(COMMON, VOCABULARY // max(1, langs)))
    word = F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))
    held = docs.select(F.coalesce("lang", F.lit("")).alias("lang"), F.explode(F.filter(word, lambda w: F.length(w).between(1, WORD_LETTERS))).alias("word"))
    counts = held.groupBy("lang", "word").agg(F.count("*").alias("n"))
    top = counts.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).filter(F.col("r") <= each)
    return sorted({r["word"] for r in top.select("word").distinct().collect()})


def language_references(docs: DataFrame) -> References:
    """References from all documents that pass the base rules; a few hundred numbers per language reach the driver."""
    short_batches(docs.sparkSession)
    vocabulary = common_words(docs)
    index = docs.sparkSession.sparkContext.broadcast(word_index(vocabulary))
    size = len(vocabulary) + 1

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for b in batches:
            for lang, raw in zip(b.column(0).to_pylist(), b.column(1).cast(pa.large_binary()).to_pylist()):
                words = (raw or b"").split()
                if len(words) >= GUARD_WORDS and not base_failed(len(words), repeat_words(words)):
                    v = np.concatenate(histograms(raw, words, index.value, size))
                    total[lang or ""] = total[lang or ""] + v if (lang or "") in total else v
        for lang, v in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(v)), pa.array(range(len(v)), pa.int32()), pa.array(v.astype(np.int64))], ["lang", "slot", "n"])

    parts = docs.select("lang", "text").mapInArrow(sums, "lang string, slot int, n long").groupBy("lang", "slot").agg(F.sum("n").alias("n"))
    enough = F.sum(F.when(F.col("slot") >= N_CLASS, F.col("n"))) >= REF_WORDS
    wide = parts.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("slot", "n"))).alias("v"), enough.alias("enough")).filter("enough")
    found = {r["lang"]: np.array([n for _, n in r["v"]], float) for r in wide.collect()}
    names = sorted(k for k, v in found.items() if v[:N_CLASS].sum())
    share = lambda v: v / v.sum()
    stack = lambda rows, n: np.array(rows).reshape(len(names), n)
    return References(vocabulary, names, stack([share(found[k][:N_CLASS]) for k in names], N_CLASS), stack([share(found[k][N_CLASS:]) for k in names], size))


MEASURES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, class_distance double, word_distance double, nearest_lang string"


def measures(docs: DataFrame, refs: References) -> DataFrame:
    """Base measures of every document and its distances (null below the guard or without references)."""
    spark = docs.sparkSession
    short_batches(spark)
    shared = spark.sparkContext.broadcast(refs)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        r = shared.value
        size = len(r.vocabulary) + 1
        for b in batches:
            rows = []
            for doc_id, raw in zip(b.column(0).to_pylist(), b.column(1).cast(pa.large_binary()).to_pylist()):
                raw = raw or b""
                words = raw.split()
                n, repeat = len(words), repeat_words(words)
                c, w = histograms(raw, words, r.index, size)
                dc = dw = near = None
                if n >= GUARD_WORDS and r.names:
                    by_class, by_word = js_distance(c, r.classes), js_distance(w, r.words)
                    dc, dw, near = float(by_class.min()), float(by_word.min()), r.names[int(np.argmin(by_class + by_word))]
                continuation = len(raw) - len(raw.translate(None, bytes(range(0x80, 0xC0))))
                rows.append((doc_id, n, len(raw) - continuation - int(c[3]), int(c[5]), dup_lines(raw), repeat, base_failed(n, repeat), dc, dw, near))
            kinds = [pa.int64()] * 6 + [pa.bool_()] + [pa.float64()] * 2 + [pa.string()]
            cols = list(zip(*rows)) or [()] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, kinds)], [x.split()[0] for x in MEASURES.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(measure, MEASURES)


def band_of(words):
    """Length band of a column of word counts: doublings."""
    return F.floor(F.log2(F.greatest(words, F.lit(1)))).cast("int")


def distance_limits(measured: DataFrame) -> dict[int, tuple[float, float]]:
    """(class, word) limits of each length band, from the quartiles of the documents that pass the base rules."""
    rows = measured.filter(~F.col("base_failed") & F.col("class_distance").isNotNull())
    quartiles = [F.percentile_approx(c, [0.25, 0.75], 10_000).alias(c) for c in ("class_distance", "word_distance")]
    found = rows.groupBy(band_of(F.col("n_words")).alias("band")).agg(F.count("*").alias("n"), *quartiles).orderBy("band").collect()
    out: dict[int, tuple[float, float]] = {}
    last = None
    for r in found:
        if r["n"] >= BAND_DOCS:
            last = tuple(max(LEAST_LIMIT, hi + FENCE * max(hi - lo, LEAST_SPREAD * hi)) for lo, hi in (r["class_distance"], r["word_distance"]))
        if last:
            out[r["band"]] = last
    return out


def quality_rules(docs: DataFrame, refs: References | None = None, limits: dict[int, tuple[float, float]] | None = None) -> DataFrame:
    """One row per document with the base measures, the two distances and the verdict."""
    refs = language_references(docs) if refs is None else refs
    measured = cut(measures(docs, refs))
    limits = distance_limits(measured) if limits is None else limits
    far = F.lit(False)
    for band, (by_class, by_word) in limits.items():
        beyond = (F.col("class_distance") > by_class) | (F.col("word_distance") > by_word)
        far = F.when(band_of(F.col("n_words")) == band, F.coalesce(beyond, F.lit(False))).otherwise(far)
    first = [c.split()[0] for c in MEASURES.split(", ")]
    return measured.select(*first[:7], (~F.col("base_failed") & ~far).alias("kept"), *first[7:])
