"""Geometry against exhaustive enumeration, and the worked cell examples."""

from itertools import product

import pytest
from pyspark.sql import functions as F

from cellshift.functions import lattice as L
from cellshift.functions.lattice import Encoding
from cellshift.model import STAR
from tests import twin

VALUES = ("x", "y")
CELLS = list(product((STAR, *VALUES), repeat=3))


def frame(spark, enc, pairs, values):
    code = {STAR: 0, **{v: i + 1 for i, v in enumerate(values)}}
    rows = [(i, *[code[x] for x in g], *[code[x] for x in p]) for i, (g, p) in enumerate(pairs)]
    m = enc.m
    df = spark.createDataFrame(rows, ["i", *[f"g{j}" for j in range(m)], *[f"p{j}" for j in range(m)]])
    g = enc.packed([F.col(f"g{j}") for j in range(m)])
    p = enc.packed([F.col(f"p{j}") for j in range(m)])
    df = df.select("i", *[c.alias(f"g_k{w}") for w, c in enumerate(g)], *[c.alias(f"p_k{w}") for w, c in enumerate(p)])
    return df.withColumn("lead", enc.lead_of(enc.mask_of("g_")))


@pytest.fixture(scope="module")
def met(spark):
    enc = Encoding(("a", "b", "c"), (2, 2, 2), None)
    pairs = list(product(CELLS, CELLS))
    return enc, pairs, frame(spark, enc, pairs, VALUES).persist()


def answers(met, column):
    _, pairs, df = met
    got = dict(df.select("i", column.alias("v")).collect())
    return {pairs[i]: v for i, v in got.items()}


def test_relations(met):
    assert all(v == twin.relation(*k) for k, v in answers(met, L.relation(met[0])).items())


def test_matchable_is_exact_over_all_descendants(met):
    for (g, p), v in answers(met, L.matchable(met[0])).items():
        assert v == any(c == p or twin.relation(c, p) for c in twin.descendants(g, VALUES)), (g, p)


@pytest.mark.parametrize("which", [("ancestor",), ("descendant",), ("sibling",), ("ancestor", "sibling"), L.RELATIONS])
def test_tree_liveness_is_exact(met, which):
    got = answers(met, L.tree_live(met[0], F.col("lead"), which))
    for (g, p), v in got.items():
        want = any(twin.relation(c, p) in which for c in twin.tree_descendants(g, VALUES))
        if set(which) == set(L.RELATIONS):
            assert v or not want, (g, p)  # the general form also keeps a probe equal to a descendant
            assert v == any(c == p or twin.relation(c, p) for c in twin.tree_descendants(g, VALUES)), (g, p)
        else:
            assert v == want, (g, p)


@pytest.mark.parametrize("which", [("ancestor",), ("descendant",), ("sibling",)])
def test_lattice_liveness_is_exact(met, which):
    for (g, p), v in answers(met, L.lattice_live(met[0], which)).items():
        assert v == any(twin.relation(c, p) in which for c in twin.descendants(g, VALUES)), (g, p)


@pytest.mark.parametrize("r", [1, 2, 3])
def test_mutations(met, r):
    def mutated(c, p):
        return twin.counters(c, p) == (r, 0, 0)

    assert all((v == "mutation") == mutated(*k) for k, v in answers(met, L.mutation(met[0], r)).items())
    for (g, p), v in answers(met, L.tree_live(met[0], F.col("lead"), arity=r)).items():
        assert v == any(mutated(c, p) for c in twin.tree_descendants(g, VALUES)), (g, p)
    for (g, p), v in answers(met, L.lattice_live(met[0], arity=r)).items():
        assert v == any(mutated(c, p) for c in twin.descendants(g, VALUES)), (g, p)


def test_child_live_sets_shrink(met):
    live = answers(met, L.tree_live(met[0], F.col("lead")))
    for g in CELLS:
        for c in twin.tree_descendants(g, VALUES):
            assert all(live[g, p] for p in CELLS if live[c, p])


def test_each_cell_has_one_tree_parent():
    m = 5
    seen = [c for x in range(1 << m) for c in L.child_masks(x, m)]
    assert sorted(seen) == list(range(1, 1 << m))
    assert all(L.tree_parent_mask(c) == x for x in range(1 << m) for c in L.child_masks(x, m))
    assert L.tree_parent_mask(0) == 0 and sorted(L.submasks(0b101)) == [0, 1, 4, 5]


def test_wide_encodings_use_more_words(spark):
    enc = Encoding(tuple(f"d{i}" for i in range(12)), (1000,) * 12, None)
    assert enc.words == 2 and all(shift + bits <= 62 for _, shift, bits in enc.places)
    df = spark.createDataFrame([tuple(range(1, 13))], [f"c{i}" for i in range(12)])
    row = df.select(*enc.packed([F.col(f"c{i}") for i in range(12)])).select(*[enc.code(i).alias(f"x{i}") for i in range(12)], enc.mask_of().alias("m")).first()
    assert list(row)[:12] == list(range(1, 13)) and row["m"] == enc.full


def test_lattice_size_is_exact():
    assert L.lattice_size([99] * 20) == 10**40 and L.lattice_size([]) == 1


def test_star_is_no_null(spark):
    df = spark.createDataFrame([("a", None), ("a", "b"), (None, "b")], "x string, y string")
    coded, enc = L.encode_dims(df, ("x", "y"))
    assert enc.cards == (2, 2)
    assert {tuple(r) for r in enc.decode(coded.drop("x", "y")).select("x", "y").collect()} == {("a", None), ("a", "b"), (None, "b")}


def test_worked_cells(spark):
    """Matching of one probe with six cells, inheritance of a live set, and the relations of four sales cells."""
    enc = Encoding(("w", "x", "y", "z"), (9, 9, 9, 9), None)
    values = ("a", "b", "c", "d", "e", "f", "g", "b1", "c1")
    p = ("a", "b", "*", "d")
    cells = [("*", "*", "*", "d"), ("f", "b", "*", "d"), ("*", "g", "*", "d"), ("a", "*", "c", "d"), ("a", "b", "c", "d"), ("*", "c", "e", "d")]
    df = frame(spark, enc, [(g, p) for g in cells], values)
    assert [r["v"] for r in df.orderBy("i").select(L.matchable(enc).alias("v")).collect()] == [True] * 5 + [False]
    child = ("*", "b", "c", "*")
    parent_live = [("*", "*", "*", "*"), ("a", "b", "c", "*"), ("*", "b1", "c", "*"), ("a", "b1", "c", "*"), ("*", "b1", "c1", "*")]
    df = frame(spark, enc, [(child, q) for q in parent_live], values)
    assert [r["v"] for r in df.orderBy("i").select(L.matchable(enc).alias("v")).collect()] == [True] * 4 + [False]
    c1, c2, c3, c4 = ("00", "Vancouver", "Business", "PC"), ("*", "Vancouver", "Business", "PC"), ("*", "Toronto", "Business", "PC"), ("*", "*", "Business", "PC")
    assert twin.relation(c3, c2) == "sibling" and twin.relation(c4, c2) == "ancestor" and twin.relation(c1, c2) == "descendant"
    # live is wider than comparable: this pair must never be emitted
    assert twin.relation(("00", "Toronto", "*", "PC"), ("00", "Vancouver", "Education", "PC")) is None


def test_relation_words():
    assert L.normal_relations(["mutation", "specialisation"]) == ("descendant", "sibling")
    with pytest.raises(ValueError):
        L.normal_relations(["cousin"])
