"""All searches give the brute-force answer, and their costs are ordered as the cost model says."""

import random

import pytest
from pyspark.sql import functions as F

from cellshift.functions import lattice
from cellshift.functions.constraints import ALL, ANY, Gradient, Probe, Significance
from cellshift.model import CubeSpec
from cellshift.operators import baselines, branches, iceberg, miner, variants
from cellshift.operators.miner import PruneFlags
from tests import twin

DIMS = ("a", "b", "c")
AGG = {"avg": lambda v: sum(v) / len(v), "sum": sum, "count": len, "max": max, "min": min}


def table(seed, n=70, signed=False):
    rng = random.Random(seed)
    return [(*[rng.choice("xyz") for _ in DIMS], rng.choice((1, 5, 20, 100)) * rng.choice((-1, 1) if signed else (1,))) for _ in range(n)]


def brute(rows, k, agg, probe, test, keep=lambda g, p, r: r):
    cells = {c: v for c, v in twin.cube(rows, len(DIMS)).items() if len(v) >= k}
    m = {c: float(AGG[agg](v)) for c, v in cells.items()}
    out = set()
    for p in cells:
        if probe(p):
            for g in cells:
                r = twin.relation(g, p)
                if keep(g, p, r) and test(m[g], m[p]):
                    out.add((g, p))
    return out


def found(result):
    return {(tuple(r[f"g_{d}"] for d in DIMS), tuple(r[f"p_{d}"] for d in DIMS)) for r in result.pairs.collect()}


def ratio_test(theta, v):
    def t(g, p):
        if p == 0:
            return False
        up = {">=": g >= p * v, "<=": g <= p * v}[theta]
        down = {">=": g <= p * v, "<=": g >= p * v}[theta]
        return up if p > 0 else down

    return t


@pytest.fixture(scope="module")
def base(spark):
    rows = table(3)
    df = spark.createDataFrame(rows, "a string, b string, c string, v long")
    return rows, iceberg.base_cells(df, CubeSpec(DIMS, "v"))


PROBE = Probe.where("a = 'x'")


def is_probe(p):
    return p[0] == "x"


@pytest.mark.parametrize("agg", list(AGG))
@pytest.mark.parametrize("theta,v", [(">=", 1.3), ("<=", 0.7)])
def test_measures(spark, agg, theta, v):
    rows = table(11, 60, signed=agg in ("avg", "sum"))
    df = spark.createDataFrame(rows, "a string, b string, c string, v long")
    got = miner.mine_live_set(df, CubeSpec(DIMS, "v", agg), Significance.count(4), PROBE, Gradient.ratio(theta, v))
    assert found(got) == brute(rows, 4, agg, is_probe, ratio_test(theta, v))


SEARCHES = {
    "live_set": miner.mine_live_set,
    "no_gradient": lambda *a: miner.mine_live_set(*a, prune=PruneFlags(gradient=False)),
    "no_dimension": lambda *a: miner.mine_live_set(*a, prune=PruneFlags(dimension=False)),
    "no_tree": lambda *a: miner.mine_live_set(*a, prune=PruneFlags(tree=False)),
    "setwide": lambda *a: miner.mine_live_set(*a, prune=PruneFlags(setwide=True)),
    "array": lambda *a: miner.mine_live_set(*a, layout="array"),
    "bitmap": lambda *a: miner.mine_live_set(*a, layout="bitmap"),
    "batched": lambda *a: baselines.mine_per_probe(*a, mode="batched"),
    "directed": baselines.mine_directed,
    "materialized": baselines.mine_materialized,
}


@pytest.mark.parametrize("name", list(SEARCHES))
def test_searches_agree(base, name):
    rows, cells = base
    got = SEARCHES[name](cells, cells.spec, Significance.count(5), PROBE, Gradient.ratio(">=", 1.2))
    want = brute(rows, 5, "avg", is_probe, ratio_test(">=", 1.2))
    assert want and found(got) == want


def test_loop_and_costs(base):
    rows, cells = base
    args = (cells, cells.spec, Significance.count(5), PROBE.limit(5), Gradient.ratio(">=", 1.5))
    mined = miner.mine_live_set(*args)
    loop, batched, jobs = (baselines.mine_per_probe(*args, mode=m) for m in ("loop", "batched", "jobs"))
    assert found(loop) == found(batched) == found(jobs) == found(mined)
    assert loop.cells_explored == batched.cells_explored == jobs.cells_explored >= mined.cells_explored
    stats = mined.stats.collect()
    assert all(r["inherited"] == r["dropped_setwide"] + r["dropped_dimension"] + r["live_total"] for r in stats)
    # probes found once serve several searches
    shared = miner.probes_of(cells, Significance.count(5), PROBE.limit(5))
    assert found(miner.mine_live_set(*args[:3], shared, args[4])) == found(mined)
    assert sum(r["pairs"] for r in stats) == len(found(mined)) and stats[0]["cells_visited"] == 1
    # fewer cells where the thresholds are harder
    explored = [miner.mine_live_set(cells, cells.spec, Significance.count(k), PROBE, Gradient.ratio(">=", v)).cells_explored for k, v in ((3, 1.1), (8, 1.1), (3, 4.0))]
    assert explored[0] >= explored[1] and explored[0] >= explored[2]


@pytest.mark.parametrize("relations", [["ancestor"], ["descendant"], ["sibling"], ["ancestor", "descendant"]])
def test_relations(base, relations):
    rows, cells = base
    got = miner.mine_live_set(cells, cells.spec, Significance.count(3), PROBE, Gradient.ratio(">=", 1.2), relations=relations)
    assert found(got) == brute(rows, 3, "avg", is_probe, ratio_test(">=", 1.2), lambda g, p, r: r in relations)


def test_mutations_custom_and_subset(base):
    rows, cells = base
    sig, grad = Significance.count(3), Gradient.ratio(">=", 1.2)
    got = miner.mine_live_set(cells, cells.spec, sig, PROBE, grad, mutation_arity=2)
    assert found(got) == brute(rows, 3, "avg", is_probe, ratio_test(">=", 1.2), lambda g, p, r: twin.counters(g, p) == (2, 0, 0))
    got = miner.mine_live_set(cells, cells.spec, sig, PROBE, grad, comparable="g_b = p_c AND g_b <> '*'")
    assert found(got) == brute(rows, 3, "avg", is_probe, ratio_test(">=", 1.2), lambda g, p, r: g[1] == p[2] != "*")
    got = miner.mine_live_set(cells, cells.spec, sig, Probe.of(a="x", b=ALL, c=ANY), grad, within_dims=["a", "c"])
    assert found(got) == brute(rows, 3, "avg", lambda p: p[0] == "x" and p[1] == "*", ratio_test(">=", 1.2), lambda g, p, r: r and g[1] == "*")


@pytest.mark.parametrize("prune", ["both", "lower", "upper"])
def test_intervals_and_differences(base, prune):
    rows, cells = base
    got = miner.mine_live_set(cells, cells.spec, Significance.count(3), PROBE, Gradient.interval(1.1, 1.6, prune=prune))
    assert found(got) == brute(rows, 3, "avg", is_probe, lambda g, p: p > 0 and 1.1 * p <= g <= 1.6 * p)
    got = miner.mine_live_set(cells, cells.spec, Significance.count(3), PROBE, Gradient.difference(">=", 8))
    assert found(got) == brute(rows, 3, "avg", is_probe, lambda g, p: g >= p + 8)


def test_similar_cells_by_range_join(base):
    rows, cells = base
    got = variants.similar_range_join(cells, cells.spec, Significance.count(3), PROBE, 2.5)
    assert found(got) == brute(rows, 3, "avg", is_probe, lambda g, p: abs(g - p) <= 2.5)


@pytest.mark.parametrize("strategy", ["cube", "levelwise", "hypertree", "grouping_sets"])
@pytest.mark.parametrize("sig,ok", [(Significance.count(5), lambda v: len(v) >= 5), (Significance.avg(40, 3), lambda v: len(v) >= 3 and sum(v) / len(v) >= 40), (Significance.count(2) & Significance.sum(300), lambda v: len(v) >= 2 and sum(v) >= 300), (Significance.max(100), lambda v: max(v) >= 100), (Significance.min(1), lambda v: min(v) <= 1)])
def test_iceberg(spark, strategy, sig, ok):
    rows = table(21, 40)
    df = spark.createDataFrame(rows, "a string, b string, c string, v long")
    got = {tuple(r[d] for d in DIMS): (r["cnt"], r["m"]) for r in iceberg.iceberg_cube(df, CubeSpec(DIMS, "v"), sig, strategy).collect()}
    want = {c: (len(v), sum(v) / len(v)) for c, v in twin.cube(rows, 3).items() if ok(v)}
    assert got == want


def test_edges(spark):
    schema = "a string, b string, c string, v long"
    empty = spark.createDataFrame([], schema)
    got = miner.mine_live_set(empty, CubeSpec(DIMS, "v"), Significance.count(1), PROBE, Gradient.ratio(">=", 1.0))
    assert got.pairs.count() == 0
    # no probe; a null value is a value and not the star; repeated tuples; single-valued dimension; probe equal to the apex; no self pair
    rows = [("x", None, "u", 4), ("x", None, "u", 4), ("y", "q", "u", 8), ("y", None, "u", 2)]
    df = spark.createDataFrame(rows, schema)
    spec = CubeSpec(DIMS, "v")
    assert miner.mine_live_set(df, spec, Significance.count(1), Probe.where("a = 'none'"), Gradient.ratio(">=", 1.0)).pairs.count() == 0
    assert miner.mine_live_set(df, spec, Significance.count(9), PROBE, Gradient.ratio(">=", 1.0)).pairs.count() == 0
    pairs = miner.mine_live_set(df, spec, Significance.count(1), Probe.of(a=ALL, b=ALL, c=ALL), Gradient.ratio(">=", 1.0)).pairs.collect()
    assert pairs and all(r["p_a"] == r["p_b"] == r["p_c"] == "*" for r in pairs) and all((r["g_a"], r["g_b"], r["g_c"]) != ("*", "*", "*") for r in pairs)
    cells = {tuple(r[d] for d in DIMS) for r in iceberg.iceberg_cube(df, spec, Significance.count(1)).collect()}
    assert ("x", None, "u") in cells and ("x", "*", "u") in cells
    # weights: a row of 3 units is three tuples
    heavy = spark.createDataFrame([("x", "p", "u", 6, 3), ("y", "p", "u", 2, 1)], schema + ", w long")
    m = {r["a"]: r["m"] for r in iceberg.iceberg_cube(heavy, CubeSpec(("a",), "v", weight="w"), Significance.count(1)).collect()}
    assert m == {"*": 5.0, "x": 6.0, "y": 2.0}
    # zero measure of the probe: the ratio is undefined, so there is no pair
    zero = spark.createDataFrame([("x", "p", "u", 0), ("y", "p", "u", 5)], schema)
    assert miner.mine_live_set(zero, spec, Significance.count(1), PROBE, Gradient.ratio(">=", 0.0)).pairs.count() == 0


#: Ways to share the work between distributed levels and branches inside tasks: (largest tiny lattice, base rows that a task takes).
WAYS = {"one branch": (branches.TINY_WORK, None), "branches below the root": (0, None), "two levels, then branches": (0, 14), "levels only": (0, 0)}


@pytest.fixture(scope="module")
def dense(spark):
    rows = table(3, 150)
    return rows, iceberg.base_cells(spark.createDataFrame(rows, "a string, b string, c string, v long"), CubeSpec(DIMS, "v"))


@pytest.mark.parametrize("way", list(WAYS))
def test_branches_and_levels_agree(dense, monkeypatch, way):
    rows, cells = dense
    tiny, ship = WAYS[way]
    monkeypatch.setattr(branches, "TINY_WORK", tiny)
    sig, grad = Significance.count(6), Gradient.ratio(">=", 1.6)
    want = brute(rows, 6, "avg", is_probe, ratio_test(">=", 1.6))
    got = miner.mine_live_set(cells, cells.spec, sig, PROBE, grad, ship_rows=ship)
    assert found(got) == want and got.cells_explored == 58
    for flags in (PruneFlags(gradient=False), PruneFlags(dimension=False), PruneFlags(setwide=True, threshold=False), PruneFlags(exact_bound=True)):
        assert found(miner.mine_live_set(cells, cells.spec, sig, PROBE, grad, prune=flags, ship_rows=ship)) == want, flags
    some = miner.mine_live_set(cells, cells.spec, sig, PROBE, Gradient.ratio("<=", 0.8), relations=["descendant", "sibling"], ship_rows=ship)
    assert found(some) == brute(rows, 6, "avg", is_probe, ratio_test("<=", 0.8), lambda g, p, r: r in ("descendant", "sibling"))
    own = miner.mine_live_set(cells, cells.spec, sig, PROBE, grad, comparable="g_b = p_c AND g_b <> '*'", ship_rows=ship)
    assert found(own) == brute(rows, 6, "avg", is_probe, ratio_test(">=", 1.6), lambda g, p, r: g[1] == p[2] != "*")


def test_small_blocks_give_the_same_search(dense, monkeypatch):
    """Blocks are an internal matter: with a few entries each the answer and the counts are the same (the constants are read in the driver's copy)."""
    rows, cells = dense
    sig, grad = Significance.count(6), Gradient.ratio(">=", 1.6)
    keys, spec = cells.enc.keys, cells.spec
    probes, n = miner.probes_of(cells, sig, PROBE)
    task = branches.task_of(cells, sig, [grad], miner.Comparison(), PruneFlags(), cells.enc.full)
    zero = [F.lit(0).cast("long").alias(f"q_{k}") for k in keys]
    side = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"), *zero)
    left, right = branches.root_rows(cells).toArrow(), side.toArrow()
    whole = branches.search_bucket(task, left, right)
    monkeypatch.setattr(branches, "EXPAND", 40)
    monkeypatch.setattr(branches, "PAIRS", 7)
    parts = branches.search_bucket(task, left, right)
    rows_of = lambda t: sorted(map(str, t.to_pylist()))
    assert n and spec.bins and rows_of(whole) == rows_of(parts)


@pytest.mark.parametrize("shortcut", [True, False])
def test_hyper_tree_search(dense, shortcut):
    rows, cells = dense
    flags = None if shortcut else PruneFlags(setwide=True)
    got = miner.mine_live_set(cells, cells.spec, Significance.count(6), PROBE, Gradient.ratio(">=", 1.6), strategy="hypertree", prune=flags)
    assert found(got) == brute(rows, 6, "avg", is_probe, ratio_test(">=", 1.6))
    difference = miner.mine_live_set(cells, cells.spec, Significance.count(6), PROBE, Gradient.difference("<=", -5), strategy="hypertree")
    assert found(difference) == brute(rows, 6, "avg", is_probe, lambda g, p: g <= p - 5)


def test_climbing_to_ancestors(spark):
    rows = table(5, 80)
    df = spark.createDataFrame(rows, "a string, b string, c string, v long")
    for agg, v in (("count", 4.0), ("sum", 3.0)):
        got = baselines.mine_upward(df, CubeSpec(DIMS, "v", agg), Significance.count(4), PROBE, Gradient.ratio("<=", v))
        assert found(got) == brute(rows, 4, agg, is_probe, ratio_test("<=", v), lambda g, p, r: r == "ancestor")
    with pytest.raises(ValueError):
        baselines.mine_upward(df, CubeSpec(DIMS, "v"), Significance.count(4), PROBE, Gradient.ratio("<=", 2))


def test_measures_of_a_search(dense):
    rows, cells = dense
    args = (cells, cells.spec, Significance.count(6), PROBE, Gradient.ratio(">=", 1.6))
    truth = baselines.mine_materialized(*args).coded
    assert variants.exactness(miner.mine_live_set(*args).coded, truth).first()[:2] == (1.0, 1.0)
    assert variants.exactness(truth.limit(7), truth).first()[1] < 1
    spent = variants.cost_resources(cells.cells.sparkSession, lambda: miner.mine_live_set(*args))
    assert spent["pairs"] == truth.count() and spent["cpu_ns"] > 0 and spent["shuffle_write"] > 0 and spent["spilled"] == 0


def test_large_dictionaries_are_numbered_by_ranges(spark, monkeypatch):
    rows = [(f"v{i % 37:02}" if i % 5 else None, i % 11, i) for i in range(200)]
    df = spark.createDataFrame(rows, "p string, q int, v long")
    spec = CubeSpec(("p", "q"), "v")
    small = iceberg.base_cells(df, spec)
    monkeypatch.setattr(lattice, "LITERAL_LABELS", 10)
    large = iceberg.base_cells(df, spec)
    assert small.enc.labels and large.enc.labels is None and small.enc.cards == large.enc.cards and small.edges == large.edges
    sort = lambda d: sorted(map(tuple, d.select(*small.enc.keys, "cnt", "sum").collect()))
    assert sort(small.cells) == sort(large.cells)


def test_reserved_names_are_refused():
    with pytest.raises(ValueError):
        CubeSpec(("x", "y"), "v")


def test_top_gradients_and_inspection(base):
    rows, cells = base
    pairs = miner.mine_live_set(cells, cells.spec, Significance.count(3), PROBE, Gradient.ratio(">=", 1.1)).pairs
    top = variants.top_gradients(pairs, 1, [f"p_{d}" for d in DIMS]).collect()
    best = {}
    for r in pairs.collect():
        key = tuple(r[f"p_{d}"] for d in DIMS)
        best[key] = max(best.get(key, 0), r["gradient"])
    assert {tuple(r[f"p_{d}"] for d in DIMS): r["gradient"] for r in top} == best
    cube = twin.cube(rows, 3)
    got = {r["b"]: r["cnt"] for r in variants.drill(cells, {"a": "x"}, "b").collect()}
    assert got == {v: len(cube["x", v, "*"]) for v in "xyz" if ("x", v, "*") in cube}
    assert {r["a"] for r in variants.mutate(cells, {"a": "x"}, "a").collect()} == {"y", "z"}
    assert variants.roll_up_cell(cells, {"a": "x"}, "a").first()["cnt"] == len(rows)
