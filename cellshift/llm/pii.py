"""Personal data by candidate generation and gradient boosting (native: DataFrame functions only).

1. *Base spans* of four kinds (email, ip, card, phone) by fixed patterns and validity rules. They always stay.
2. *Generators* with high recall propose further, possibly overlapping spans: secrets and keys, spelled-out addresses, local phone numbers,
   social-security-like numbers, account numbers, IPv6 addresses, long digit groups.
3. Every candidate, base spans included, gets small integer features of its format and context. Labels come from evidence that no feature
   shows: check digits (IBAN, Luhn), numbering plans, known top-level domains, the entropy of a credential. Counts per feature vector, label and fold (a
   bounded table, the cells) are taken over all documents; gradient-boosted trees are grown on the cells of one fold.
4. A threshold per kind is calibrated for precision on the cells of the other fold, documents that the trees have not seen (``report`` has the
   figures); trees and thresholds are compiled into column expressions. Accepted spans that overlap no base span and win against overlapping
   candidates are added.

Positions are code points, end exclusive: ``split`` gives the text between matches and ``regexp_extract_all`` the matches, and lengths add up.
The patterns use possessive loops, so no input makes the matcher recurse or backtrack quadratically; they find what the plain ones find.

Defined cases: null and empty texts have no span; a table without candidates leaves the fixed seed cells to train on; repeated rows get
equal spans; of overlapping candidates with equal margins the earlier stays; columns of the input named like the answer's survive ``redact``;
an empty table gives no rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TREES, DEPTH, RATE = 24, 3, 0.3
PRECISION = 0.9

# Patterns of the base kinds. A match may start where the last one ended (\G) or at the start of a run.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# Patterns of the generators, by the kind they propose.
GENERATORS = {
    "secret": r"(?i)(?<![a-z])(?:api[_-]?key|access[_-]?key|auth|token|secret|passw(?:or)?d|pwd)[\"']?\s{0,3}[=:]\s{0,3}[\"']?[A-Za-z0-9_+/=.~-]{8,}+[\"']?",
    "key": r"(?<![A-Za-z0-9])(?:[0-9a-f]{32,}+|[0-9A-F]{32,}+|AKIA[0-9A-Z]{16}|ghp_[A-Za-z0-9]{36})(?![A-Za-z0-9])",
    "spelled": r"(?i)(?<![a-z0-9._%+-])[a-z0-9._%+-]{1,64}+\s?[\[({]\s?at\s?[\])}]\s?[a-z0-9-]{1,63}+(?:\s?(?:\.|[\[({]\s?dot\s?[\])}])\s?[a-z0-9-]{1,63}+){1,4}+",
    "local_phone": r"(?<![0-9+.])(?:\([0-9]{2,4}\)\s?|[0-9]{2,4}[\x20.-])[0-9]{3}[\x20.-][0-9]{4}(?![0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}+(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip6": r"(?i)(?<![0-9a-f:])(?:[0-9a-f]{1,4}:){3,7}[0-9a-f]{1,4}(?![0-9a-f:])",
    "number": r"(?<![0-9A-Za-z])[0-9]{4}[\x20.-]?[0-9]{4}[\x20.-]?[0-9]{4}[\x20.-]?[0-9]{1,7}(?![0-9A-Za-z])",
}
KINDS = [*BASE, *GENERATORS]
CUE_CHARS = 40
CUES = r"(?i)(?:e-?mail|mail|contact|write|ip|host|server|address|card|visa|pay|credit|phone|tel|call|mobile|fax|token|key|secret|passw|login|auth|ssn|social|iban|account|konto|compte|cuenta)[^\n]{0,20}$"


def _matches(text: Column, pattern: str, kind: str) -> Column:
    """array<struct<kind, start, end, m, before>> of all matches; ``kind`` is its index."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    pieces = F.split(text, pattern, -1)
    none = F.array().cast("array<struct<kind:int,start:int,end:int,m:string,before:string,after:string>>")
    after = F.slice(pieces, 2, F.greatest(F.size(found), F.lit(1)))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["p"])
        end = start + F.length(x["m"])
        span = F.struct(F.lit(KINDS.index(kind)).alias("kind"), start.cast("int").alias("start"), end.cast("int").alias("end"), x["m"].alias("m"), F.substring(x["p"], -CUE_CHARS, CUE_CHARS).alias("before"), F.substring(x["a"], 1, 1).alias("after"))
        return F.struct(end.cast("int").alias("at"), F.concat(acc["out"], F.array(span)).alias("out"))

    zipped = F.arrays_zip(F.slice(pieces, 1, F.size(found)).alias("p"), found.alias("m"), after.alias("a"))
    walked = F.aggregate(zipped, F.struct(F.lit(0).alias("at"), none.alias("out")), step)["out"]
    return F.when(F.size(found) > 0, walked).otherwise(none)


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    n = F.length(digits)

    def add(acc: Column, i: Column) -> Column:
        d = F.substr(digits, i, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return acc + F.when((n - i) % 2 == 1, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0


def _valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        parts = F.split(m, r"\.")
        return F.forall(parts, lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.try_to_number(F.ltrim(p, F.lit("0")), F.lit("999")), F.lit(0)) <= 255))
    if kind == "card":
        d = _digits(m)
        return F.when(F.length(d).between(16, 19), luhn(d)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(m)).between(8, 15)
    return F.lit(True)


def _validity(kind: str):
    return lambda x: _valid(kind, x["m"])


def base_spans(text: Column) -> Column:
    """Valid base spans, by kind as listed, then start. Cheap tests keep texts without a sign of a kind from the matcher."""
    signs = {"email": F.contains(text, F.lit("@")), "ip": text.rlike(r"[0-9]\.[0-9]"), "card": text.rlike(r"[0-9][0-9\x20-]{14}"), "phone": F.contains(text, F.lit("+"))}
    none = F.array().cast("array<struct<kind:int,start:int,end:int,m:string,before:string,after:string>>")
    return F.concat(*[F.when(signs[k], F.filter(_matches(text, p, k), _validity(k))).otherwise(none) for k, p in BASE.items()])


def candidates(text: Column) -> Column:
    """Spans of the generators, overlaps included."""
    digit = text.rlike(r"[0-9]{4}|[0-9]{3}[\x20.-]|:[0-9A-Fa-f]{1,4}:")
    signs = {
        "secret": text.rlike(r"[=:]\s{0,3}[\"']?[A-Za-z0-9_+/=.~-]{8}"), "key": text.rlike(r"[0-9a-fA-F]{32}|AKIA|ghp_"), "spelled": text.rlike(r"(?i)[\[({]\s?at\s?[\])}]"),
        "local_phone": digit, "ssn": digit, "iban": text.rlike("[A-Z]{2}[0-9]{2}"), "ip6": F.contains(text, F.lit(":")), "number": digit,
    }
    none = F.array().cast("array<struct<kind:int,start:int,end:int,m:string,before:string,after:string>>")
    return F.concat(*[F.when(signs[k], _matches(text, p, k)).otherwise(none) for k, p in GENERATORS.items()])


FEATURES = ("kind", "cue", "length", "digits", "edge", "breaks", "variety")


def features(x: Column) -> Column:
    """Small integers of a span's format and context."""
    m = x["m"]
    d = _digits(m)
    n = F.length(m)
    cue = x["before"].rlike(CUES) | (x["kind"] == KINDS.index("secret"))
    alnum = lambda c: F.coalesce(c.rlike("[A-Za-z0-9]"), F.lit(False)).cast("int")
    variety = F.size(F.array_distinct(F.split(m, "")))
    return F.struct(
        x["kind"].alias("kind"), cue.cast("int").alias("cue"), F.least(F.lit(7), F.floor(n / 6)).cast("int").alias("length"),
        F.floor(4 * F.length(d) / n).cast("int").alias("digits"), (alnum(F.substring(x["before"], -1, 1)) + 2 * alnum(x["after"])).alias("edge"),
        F.least(F.lit(3), F.length(F.regexp_replace(m, "[A-Za-z0-9]", ""))).cast("int").alias("breaks"), F.least(F.lit(3), F.floor(variety / 5)).cast("int").alias("variety"),
    )


# Top-level domains in wide use.
DOMAINS = "com org net edu gov mil int info biz io co ai app dev de fr es it uk eu us ca au jp cn in br nl be ch at se no dk fi pl ru mx ar pt ie nz za"
EVIDENCE_CHARS = 256  #: characters of a credential whose entropy is taken
LEAST_ENTROPY = 3.0  #: bits a character


def _entropy(text: Column) -> Column:
    """Bits a character of the first EVIDENCE_CHARS characters."""
    chars = F.split(F.substring(text, 1, EVIDENCE_CHARS), "")
    n = F.size(chars)
    share = lambda c: F.size(F.filter(chars, lambda x: x == c)) / n
    return F.aggregate(F.transform(F.array_distinct(chars), lambda c: -share(c) * F.log2(share(c))), F.lit(0.0), lambda a, b: a + b)


def iban_valid(m: Column) -> Column:
    """Check digits of an account number: 97 divides it with one left over."""
    flat = F.regexp_replace(m, " ", "")
    turned = F.concat(F.substr(flat, F.lit(5), F.length(flat)), F.substring(flat, 1, 4))
    value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
    rest = F.aggregate(F.split(turned, ""), F.lit(0), lambda a, c: (a * F.when(c.rlike("[0-9]"), 10).otherwise(100) + F.coalesce(value(c), F.lit(0))) % 97)
    return F.length(flat).between(15, 34) & (rest == 1)


def evidence(x: Column) -> Column:
    """1 or 0: whether a span is what its kind says, by rules that no feature shows."""
    m, of = x["m"], lambda k: x["kind"] == KINDS.index(k)
    d = _digits(m)
    mixed = m.rlike("[0-9]") & m.rlike("[A-Za-z]")
    value = F.when(of("secret"), F.regexp_extract(m, r"[=:]\s*[\"']?(.*)", 1)).otherwise(m)
    ok = F.when(of("number"), F.when(F.length(d).between(13, 19), luhn(d)).otherwise(False))
    ok = ok.when(of("secret") | of("key"), mixed & (_entropy(value) >= LEAST_ENTROPY))
    ok = ok.when(of("ssn"), ~m.rlike("^(?:000|666|9)|-00-|-0000$")).when(of("local_phone"), d.rlike("^[2-9][0-9]{2}[2-9]"))
    ok = ok.when(of("iban"), iban_valid(m)).when(of("ip6"), F.size(F.split(m, ":")) == 8)
    ok = ok.when(of("spelled"), F.lower(F.regexp_extract(m, r"([A-Za-z0-9-]+)$", 1)).isin(*DOMAINS.split()))
    return F.coalesce(ok.otherwise(True), F.lit(False)).cast("int")


# Seed cells (kind, cue, length, digits, edge, breaks, variety), label; each counts once.
SEED_CELLS = [
    ((4, 1, 7, 1, 0, 3, 3), 1), ((5, 0, 6, 2, 0, 0, 3), 1), ((6, 1, 4, 0, 0, 3, 2), 1), ((7, 1, 2, 3, 0, 2, 1), 1), ((8, 1, 1, 3, 0, 2, 1), 1),
    ((9, 1, 3, 3, 0, 0, 2), 1), ((10, 1, 5, 3, 0, 3, 2), 1), ((11, 1, 3, 3, 0, 3, 1), 1),
    ((4, 1, 2, 0, 0, 2, 1), 0), ((5, 0, 5, 4, 0, 0, 1), 0), ((7, 0, 2, 3, 0, 2, 1), 0), ((8, 0, 1, 3, 0, 2, 0), 0), ((9, 0, 3, 3, 0, 0, 2), 0), ((11, 0, 2, 4, 0, 0, 1), 0), ((10, 0, 3, 2, 1, 3, 1), 0),
]


@dataclass
class Boosted:
    """Trees as nested tuples (feature, limit, left, right) with numbers as leaves, a start value and a threshold per kind."""

    start: float
    trees: list
    thresholds: dict[int, float]

    def margin(self, f: Column) -> Column:
        def walk(node) -> Column:
            if isinstance(node, float):
                return F.lit(node)
            return F.when(f[FEATURES[node[0]]] <= node[1], walk(node[2])).otherwise(walk(node[3]))

        out = F.lit(self.start)
        for t in self.trees:
            out = out + walk(t)
        return out

    def margin_of(self, x: tuple) -> float:
        def walk(node) -> float:
            return node if isinstance(node, float) else walk(node[2] if x[node[0]] <= node[1] else node[3])

        return self.start + sum(map(walk, self.trees))


def boost(cells: list[tuple[tuple, int, int]], held: list[tuple[tuple, int, int]] | None = None, trees: int = TREES, depth: int = DEPTH, rate: float = RATE, precision: float = PRECISION) -> Boosted:
    """Gradient boosting of the logistic loss with second-order leaves on (features, label, count) cells; thresholds from the ``held`` cells (without
    any, from the same)."""
    positive = sum(n for _, y, n in cells if y)
    total = sum(n for *_, n in cells)
    start = math.log((positive + 1) / (total - positive + 1))
    margin = [start] * len(cells)

    def grow(rows: list[int], grad: list[float], hess: list[float], left_depth: int):
        g, h = sum(grad[i] for i in rows), sum(hess[i] for i in rows)
        best = (1e-6, None)
        if left_depth:
            for f in range(len(FEATURES)):
                sums: dict[int, list[float]] = {}
                for i in rows:
                    s = sums.setdefault(cells[i][0][f], [0.0, 0.0])
                    s[0] += grad[i]
                    s[1] += hess[i]
                lg = lh = 0.0
                for v in sorted(sums)[:-1]:
                    lg, lh = lg + sums[v][0], lh + sums[v][1]
                    gain = lg * lg / (lh + 1) + (g - lg) ** 2 / (h - lh + 1) - g * g / (h + 1)
                    if gain > best[0]:
                        best = (gain, (f, v))
        if best[1] is None:
            return -rate * g / (h + 1)
        f, v = best[1]
        return (f, v, grow([i for i in rows if cells[i][0][f] <= v], grad, hess, left_depth - 1), grow([i for i in rows if cells[i][0][f] > v], grad, hess, left_depth - 1))

    model = Boosted(start, [], {})
    for _ in range(trees):
        p = [1 / (1 + math.exp(-m)) for m in margin]
        tree = grow(list(range(len(cells))), [n * (q - y) for (_, y, n), q in zip(cells, p)], [n * q * (1 - q) for (*_, n), q in zip(cells, p)], depth)
        model.trees.append(tree)
        one = Boosted(0.0, [tree], {})
        margin = [m + one.margin_of(c[0]) for m, c in zip(margin, cells)]
    seen = [(model.margin_of(x), x, y, n) for x, y, n in (cells if held is None else held)]
    for kind in range(len(BASE), len(KINDS)):
        own = sorted(((m, y, n) for m, x, y, n in seen if x[0] == kind), reverse=True)
        good = bad = 0
        best, even = None, True
        for k, (m, y, n) in enumerate(own):
            good, bad = good + n * y, bad + n * (1 - y)
            if k + 1 == len(own) or own[k + 1][0] < m:
                enough = good >= precision * (good + bad)
                best = m if enough else best  # the lowest margin down to which enough are right
                even = enough if m >= 0 else even
        if best is None:
            limit = max(0.0, own[0][0]) + 1e-6 if own else 0.0
        else:  # even odds where they are good enough, less where that still is, more where they are not
            limit = max(-1.0, min(0.0, best)) if even else best
        model.thresholds[kind] = limit - 1e-9
    return model


def count_cells(docs: DataFrame) -> tuple[list, list]:
    """Cells (features, label, count) of the two folds of all documents; their number is bounded by the ranges of the features."""
    text = F.coalesce(F.col("text"), F.lit(""))
    fold = F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(2))
    seen = lambda x: F.struct(features(x).alias("f"), evidence(x).alias("y"))
    spans = docs.select(fold.alias("fold"), F.explode(F.transform(F.concat(base_spans(text), candidates(text)), seen)).alias("s")).select("fold", "s.f.*", "s.y")
    counted = spans.groupBy("fold", *FEATURES, "y").agg(F.count("*").alias("n")).orderBy("fold", *FEATURES, "y").collect()
    folds: tuple[list, list] = ([], [])
    for r in counted:
        folds[r["fold"]].append((tuple(r[f] for f in FEATURES), int(r["y"]), int(r["n"])))
    return folds


def fit(docs: DataFrame) -> Boosted:
    """Trees from one fold of the documents, thresholds from the other."""
    grown, held = count_cells(docs)
    seeds = [(x, y, 1) for x, y in SEED_CELLS]
    return boost(grown + seeds, held + seeds)


def report(model: Boosted, held: list[tuple[tuple, int, int]]) -> dict[str, tuple[int, int, int]]:
    """Of each kind in cells the trees have not seen: (accepted and right, accepted, right)."""
    out = {}
    for kind, limit in model.thresholds.items():
        own = [(model.margin_of(x) >= limit, y, n) for x, y, n in held if x[0] == kind]
        out[KINDS[kind]] = (sum(n for a, y, n in own if a and y), sum(n for a, _, n in own if a), sum(n for _, y, n in own if y))
    return out


def detect(docs: DataFrame, model: Boosted, base: str = "base", spans: str = "spans") -> DataFrame:
    """``docs`` with two columns (named ``base`` and ``spans``, in place of any of these names): arrays of structs (kind, start, end), the second with
    the accepted additions, by kind and start."""
    text = F.coalesce(F.col("text"), F.lit(""))
    prepared = docs.withColumn("_pii_base", base_spans(text)).withColumn("_pii_cand", candidates(text))
    limit = F.lit(0.0)
    plain = lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end"))

    def scored(x: Column) -> Column:
        f = features(x)
        least = limit
        for kind, t in model.thresholds.items():
            least = F.when(x["kind"] == kind, t).otherwise(least)
        return F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind"), (model.margin(f) - least).alias("over"))

    free = F.filter("_pii_cand", lambda x: ~F.exists("_pii_base", lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"])))
    passed = F.array_sort(F.filter(F.transform(free, scored), lambda x: x["over"] >= 0))

    def sweep(acc: Column, x: Column) -> Column:
        """Spans come by start; of two that overlap the better (then the earlier) stays."""
        last = F.try_element_at(acc, F.lit(-1))
        clash = F.coalesce(last["end"] > x["start"], F.lit(False))
        replaced = F.concat(F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0))), F.array(x))
        return F.when(~clash, F.concat(acc, F.array(x))).when(x["over"] > last["over"], replaced).otherwise(acc)

    empty = F.array().cast("array<struct<start:int,end:int,kind:int,over:double>>")
    added = F.when(F.size("_pii_cand") > 0, F.transform(F.aggregate(passed, empty, sweep), plain)).otherwise(F.array().cast("array<struct<kind:int,start:int,end:int>>"))
    found = F.transform("_pii_base", plain)
    return prepared.withColumns({base: found, spans: F.array_sort(F.concat(found, added))}).drop("_pii_base", "_pii_cand")


def of_kind(kind: int):
    return lambda x: x["kind"] == kind


def listed(spans: Column) -> Column:
    """kind:start:end, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")


def redact(docs: DataFrame, model: Boosted) -> DataFrame:
    """``docs`` with every span of ``text`` replaced by its kind in angle brackets; overlapping spans become one replacement."""
    columns = docs.columns
    found = detect(docs, model, "_pii_found", "_pii_spans")
    names = F.array(*[F.lit(f"<{k}>") for k in KINDS])
    by_start = F.array_sort(F.transform("_pii_spans", lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind"))))

    def step(acc: Column, x: Column) -> Column:
        inside = x["start"] < acc["at"]
        gap = F.substr(F.col("text"), acc["at"] + 1, F.greatest(x["start"] - acc["at"], F.lit(0)))
        out = F.when(inside, acc["out"]).otherwise(F.concat(acc["out"], F.array(gap, F.element_at(names, x["kind"] + 1))))
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), out.alias("out"))

    walked = F.aggregate(by_start, F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out")), step)
    clean = F.concat(F.array_join(walked["out"], ""), F.substr(F.col("text"), walked["at"] + 1, F.length("text")))
    redacted = found.withColumn("text", F.when(F.size("_pii_spans") > 0, clean).otherwise(F.col("text")))
    if "n_chars" in columns:
        redacted = redacted.withColumn("n_chars", F.when(F.size("_pii_spans") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return redacted.select(*columns)
