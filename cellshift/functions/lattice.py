"""Lattice geometry.

A cell is a packed key: every dimension owns a bit field of one of a few 62-bit words, code 0 stands for ``*`` and codes from 1 for the values in
order (a real NULL has a code of its own). Rolling a base row up to a group-by is a bitwise AND, so keys are cheap to make, join and group.

Dimension 0 is the leftmost; in a mask it owns the highest bit. A cell's tree parent drops its leftmost value, so each cell has one parent and
``lead`` free positions to its left; the rest is frozen in all its tree descendants.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import STAR
from ..plans.lineage import cut

WORD_BITS = 62
LITERAL_LABELS = 20_000  #: values of all dimensions that may stand in a plan as literals; larger dictionaries are joined
SEARCHED_VALUES = 256  #: values of a dimension that are coded by a search in a literal array
BROADCAST_ROWS = 500_000  #: rows of a lookup side that may be broadcast

RELATIONS = ("ancestor", "descendant", "sibling")
#: Other words for the relation of a gradient cell to its probe cell.
ALIASES = {"generalisation": "ancestor", "generalization": "ancestor", "specialisation": "descendant", "specialization": "descendant", "mutation": "sibling"}


def small(df: DataFrame, rows: int) -> DataFrame:
    """``df`` marked for broadcast if its counted ``rows`` allow it."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def total(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, columns) if columns else F.lit(0)


def lattice_size(cards: list[int]) -> int:
    """Cells of the full lattice, empty ones included (an exact integer of any size)."""
    return reduce(lambda a, c: a * (c + 1), cards, 1)


def order_dims(df: DataFrame, dims: list[str], exact: bool = True) -> list[str]:
    """Dimensions by ascending cardinality, ties by name; one aggregation."""
    count = F.countDistinct if exact else F.approx_count_distinct
    row = df.agg(*[count(d).alias(d) for d in dims]).first()
    return sorted(dims, key=lambda d: (row[d], d))


@dataclass
class Encoding:
    """Dictionaries and bit layout of the dimensions."""

    dims: tuple[str, ...]
    cards: tuple[int, ...]
    dictionary: DataFrame = field(repr=False)  # pos, code, value
    labels: list[list[str | None]] | None = field(default=None, repr=False)
    ends: tuple = (None, None)  # least and largest measure of the coded rows, where asked for

    def __post_init__(self):
        self.places: list[tuple[int, int, int]] = []
        word = shift = 0
        for c in self.cards:
            bits = max(1, c.bit_length())
            if shift + bits > WORD_BITS:
                word, shift = word + 1, 0
            self.places.append((word, shift, bits))
            shift += bits
        self.words = word + 1
        self.m = len(self.dims)
        self.full = (1 << self.m) - 1

    @property
    def keys(self) -> list[str]:
        return [f"k{w}" for w in range(self.words)]

    def bit(self, pos: int) -> int:
        return 1 << (self.m - 1 - pos)

    def field_mask(self, pos: int) -> int:
        _, shift, bits = self.places[pos]
        return ((1 << bits) - 1) << shift

    def word_masks(self, mask: int) -> list[int]:
        """For each word, the fields of the dimensions in ``mask``."""
        out = [0] * self.words
        for pos, (word, _, _) in enumerate(self.places):
            if mask & self.bit(pos):
                out[word] |= self.field_mask(pos)
        return out

    def code(self, pos: int, prefix: str = "") -> Column:
        word, shift, bits = self.places[pos]
        return F.shiftright(F.col(f"{prefix}k{word}"), shift).bitwiseAND(F.lit((1 << bits) - 1)).cast("int")

    def mask_of(self, prefix: str = "") -> Column:
        return total([F.when(self.code(i, prefix) != 0, self.bit(i)).otherwise(0) for i in range(self.m)]).cast("int")

    def lead_of(self, mask: Column) -> Column:
        """Free positions left of the leftmost value: all of them for the apex."""
        out = F.lit(self.m)
        for pos in range(self.m - 1, -1, -1):
            out = F.when(mask.bitwiseAND(F.lit(self.bit(pos))) != 0, pos).otherwise(out)
        return out.cast("int")

    def parent_keys(self, lead: Column, prefix: str = "") -> list[Column]:
        """Key words of the tree parent: the leftmost value removed."""
        out = []
        for w in range(self.words):
            drop = F.lit(0).cast("long")
            for pos, (word, _, _) in enumerate(self.places):
                if word == w:
                    drop = F.when(lead == pos, self.field_mask(pos)).otherwise(drop)
            out.append(F.col(f"{prefix}k{w}").bitwiseAND(F.bitwise_not(drop.cast("long"))))
        return out

    def packed(self, codes: list[Column]) -> list[Column]:
        """Key words of given codes."""
        out = []
        for w in range(self.words):
            parts = [F.shiftleft(codes[pos].cast("long"), shift) for pos, (word, shift, _) in enumerate(self.places) if word == w]
            out.append(reduce(lambda a, b: a.bitwiseOR(b), parts).alias(f"k{w}"))
        return out

    def decode(self, df: DataFrame, prefix: str = "", out: str | None = None) -> DataFrame:
        """Add a column of each dimension's value, ``*`` where rolled up; a real NULL stays null."""
        out = prefix if out is None else out
        if self.labels is not None:
            new = {f"{out}{d}": F.when(self.code(i, prefix) == 0, STAR).otherwise(F.element_at(F.array(*[F.lit(x) for x in self.labels[i]]), F.greatest(self.code(i, prefix), F.lit(1)))) for i, d in enumerate(self.dims)}
            return df.withColumns(new)
        for i, d in enumerate(self.dims):
            side = self.dictionary.filter(F.col("pos") == i).select(F.col("code").alias("_code"), F.col("value").alias("_value"))
            df = df.withColumn("_at", self.code(i, prefix)).join(small(side, self.cards[i]), F.col("_at") == F.col("_code"), "left")
            df = df.withColumn(f"{out}{d}", F.when(F.col("_at") == 0, STAR).otherwise(F.col("_value"))).drop("_at", "_code", "_value")
        return df


def numbered(df: DataFrame, order: list[Column], group: list[str], name: str) -> DataFrame:
    """1-based number of each row in its group by ``order``: rows are dealt by ranges of (group, order), numbered inside a range and group, and
    shifted by the rows of the ranges before, so a group of any size is no single task."""
    dealt = cut(df.repartitionByRange(*[F.col(g) for g in group], *order).withColumn("_part", F.spark_partition_id()))
    counts = dealt.groupBy(*group, "_part").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*group).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*[F.col(g).alias(f"_g_{g}") for g in group], F.col("_part").alias("_g_part"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    inside = dealt.withColumn("_r", F.row_number().over(Window.partitionBy(*group, "_part").orderBy(*order)))
    on = [F.col(g).eqNullSafe(F.col(f"_g_{g}")) for g in group] + [F.col("_part") == F.col("_g_part")]
    out = inside.join(offsets, on).withColumn(name, (F.col("_r") + F.col("_shift")).cast("int"))
    return out.select(*df.columns, name)


def encode_dims(df: DataFrame, dims: tuple[str, ...], measure: str | None = None) -> tuple[DataFrame, Encoding]:
    """``df`` with the key words of its full-detail cells in place of the dimensions, and the encoding (with the ends of ``measure``).

    Codes follow the order of the values as text (NULL first). One job collects the distinct values; only small dictionaries reach the driver,
    large ones are numbered by ranges. A dimension of at most SEARCHED_VALUES values is coded by its place in a literal array, a larger one by
    a join: every join adds constraints that the optimizer combines with those of all others, so ten joins in a row would take it minutes.
    """
    spark = df.sparkSession
    pairs = F.explode(F.array(*[F.struct(F.lit(i).alias("pos"), F.col(f"`{d}`").cast("string").alias("value")) for i, d in enumerate(dims)])).alias("v")
    x = F.lit(None).cast("double") if measure is None else F.col(measure).cast("double")
    values = df.select(pairs, x.alias("x")).groupBy("v.pos", "v.value").agg(F.min("x").alias("lo"), F.max("x").alias("hi")).persist()
    few = values.limit(LITERAL_LABELS + 1).collect()
    if len(few) <= LITERAL_LABELS:
        labels: list | None = [sorted((r["value"] for r in few if r["pos"] == i), key=lambda v: (v is not None, v or "")) for i in range(len(dims))]
        cards = tuple(map(len, labels))
        rows = [(i, k + 1, v) for i, own in enumerate(labels) for k, v in enumerate(own)]
        dictionary = spark.createDataFrame(rows, "pos int, code int, value string")
        lows, highs = [r["lo"] for r in few if r["lo"] is not None], [r["hi"] for r in few if r["hi"] is not None]
        ends = (min(lows, default=None), max(highs, default=None))
    else:
        labels = None
        dictionary = cut(numbered(values.select("pos", "value"), [F.col("value").asc_nulls_first()], ["pos"], "code"))
        found = {r["pos"]: r["n"] for r in dictionary.groupBy("pos").agg(F.count("*").alias("n")).collect()}
        cards = tuple(found.get(i, 0) for i in range(len(dims)))
        ends = tuple(values.agg(F.min("lo"), F.max("hi")).first())
    values.unpersist()
    enc = Encoding(tuple(dims), cards, dictionary, labels, ends)
    out = df
    codes = []
    for i, d in enumerate(dims):
        value = F.col(f"`{d}`").cast("string")
        if labels is not None and cards[i] <= SEARCHED_VALUES:
            known = F.array(*[F.lit(x) for x in labels[i]]).cast("array<string>")
            codes.append(F.when(value.isNull(), 1).otherwise(F.array_position(known, value)).cast("int"))
            continue
        side = dictionary.filter(F.col("pos") == i).select(F.col("value").alias("_value"), F.col("code").alias(f"_c{i}"))
        out = out.join(small(side, cards[i]), value.eqNullSafe(F.col("_value"))).drop("_value")
        codes.append(F.col(f"_c{i}"))
    out = out.select(*df.columns, *enc.packed(codes))
    return out, enc


# --- relations between a gradient cell (prefix g) and a probe cell (prefix p) ---------------------------------------------------------


def counters(enc: Encoding, g: str = "g_", p: str = "p_", lead: Column | None = None, within: int | None = None) -> dict[str, Column]:
    """Mismatch counters: ``s`` both have values that differ, ``a`` only g has a value, ``b`` only p has one; over all positions, or with
    ``lead`` over the frozen ones. ``pf`` and ``ps`` count values and ``*`` of p in free positions."""
    s, a, b, pf, ps = [], [], [], [], []
    for i in range(enc.m):
        x, y = enc.code(i, g), enc.code(i, p)
        free = F.lit(False) if lead is None or (within is not None and not within & enc.bit(i)) else lead > i
        one = lambda c, free=free: F.when(~free & c, 1).otherwise(0)
        s.append(one((x != 0) & (y != 0) & (x != y)))
        a.append(one((x != 0) & (y == 0)))
        b.append(one((x == 0) & (y != 0)))
        pf.append(F.when(free & (y != 0), 1).otherwise(0))
        ps.append(F.when(free & (y == 0), 1).otherwise(0))
    return {"s": total(s), "a": total(a), "b": total(b), "pf": total(pf), "ps": total(ps)}


def relation(enc: Encoding, g: str = "g_", p: str = "p_") -> Column:
    """'ancestor', 'descendant' or 'sibling': what the gradient cell is to the probe cell; null if none."""
    c = counters(enc, g, p)
    return F.when((c["s"] == 0) & (c["a"] == 0) & (c["b"] >= 1), "ancestor").when((c["s"] == 0) & (c["b"] == 0) & (c["a"] >= 1), "descendant").when((c["s"] == 1) & (c["a"] == 0) & (c["b"] == 0), "sibling")


def mutation(enc: Encoding, arity: int, g: str = "g_", p: str = "p_") -> Column:
    """'mutation' where exactly ``arity`` positions differ, both with values."""
    c = counters(enc, g, p)
    return F.when((c["a"] == 0) & (c["b"] == 0) & (c["s"] == arity), "mutation")


def matchable(enc: Encoding, g: str = "g_", p: str = "p_") -> Column:
    """Whether some descendant-or-self of g can be paired with p."""
    c = counters(enc, g, p)
    return (c["s"] == 0) | ((c["s"] == 1) & (c["a"] == 0))


def lattice_live(enc: Encoding, relations: tuple[str, ...] = RELATIONS, arity: int | None = None, g: str = "g_", p: str = "p_") -> Column:
    """Liveness of p at g over all descendants of g, for the relations asked for."""
    c = counters(enc, g, p)
    s, a, b = c["s"], c["a"], c["b"]
    if arity is not None:
        return (a == 0) & (s <= arity) & (s + b >= arity)
    if set(relations) == set(RELATIONS):
        return (s == 0) | ((s == 1) & (a == 0))
    both_star = total([F.when((enc.code(i, g) == 0) & (enc.code(i, p) == 0), 1).otherwise(0) for i in range(enc.m)])
    forms = {"ancestor": (s == 0) & (a == 0) & (b >= 1), "descendant": (s == 0) & ((a >= 1) | (both_star >= 1)), "sibling": (a == 0) & ((s == 1) | ((s == 0) & (b >= 1)))}
    return reduce(lambda x, y: x | y, [forms[r] for r in relations])


def tree_live(enc: Encoding, lead: Column, relations: tuple[str, ...] = RELATIONS, arity: int | None = None, within: int | None = None, g: str = "g_", p: str = "p_") -> Column:
    """Liveness of p at g over g and its tree descendants only: counters over frozen positions, and what p holds in the free ones."""
    c = counters(enc, g, p, lead, within)
    s, a, b, pf, ps = c["s"], c["a"], c["b"], c["pf"], c["ps"]
    if arity is not None:
        return (a == 0) & (b == 0) & (s <= arity) & (s + pf >= arity)
    if set(relations) == set(RELATIONS):
        return ((s == 0) & ((a == 0) | (b == 0))) | ((s == 1) & (a == 0) & (b == 0))
    forms = {
        "ancestor": (s == 0) & (a == 0) & ((b >= 1) | (pf >= 1)),
        "descendant": (s == 0) & (b == 0) & ((a >= 1) | (ps >= 1)),
        "sibling": (a == 0) & (b == 0) & ((s == 1) | ((s == 0) & (pf >= 1))),
    }
    return reduce(lambda x, y: x | y, [forms[r] for r in relations])


def normal_relations(relations) -> tuple[str, ...]:
    """Relations in a fixed order, aliases resolved."""
    got = {ALIASES.get(r, r) for r in (relations or RELATIONS)}
    if got - set(RELATIONS):
        raise ValueError(f"unknown relations {sorted(got - set(RELATIONS))}")
    return tuple(r for r in RELATIONS if r in got)


# --- masks ----------------------------------------------------------------------------------------------------------------------------


def tree_parent_mask(mask: int) -> int:
    return mask & ~(1 << (mask.bit_length() - 1)) if mask else 0


def child_masks(mask: int, m: int, allowed: int | None = None) -> list[int]:
    """Tree children: one more value left of the leftmost one."""
    return [mask | (1 << b) for b in range(mask.bit_length(), m) if allowed is None or allowed >> b & 1]


def submasks(mask: int) -> list[int]:
    """All submasks, the mask itself included."""
    out, s = [], mask
    while True:
        out.append(s)
        if not s:
            return out
        s = (s - 1) & mask
