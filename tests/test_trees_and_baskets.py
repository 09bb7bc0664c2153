"""The four-tuple tree, baskets by brute force, generator, plans."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from cellshift.functions import quantinfo as Q
from cellshift.functions.constraints import Gradient, Probe, Significance
from cellshift.model import CubeSpec
from cellshift.operators import hypertree, iceberg, transactions
from cellshift.operators.probes import pushed_constants
from cellshift.plans import mining_sql
from cellshift.sources import datagen

TUPLES = [("Education", "Jan", "Toronto", 485), ("Household", "Jan", "Toronto", 1200), ("Education", "Jan", "Toronto", 1280), ("Education", "March", "Vancouver", 520)]


@pytest.fixture(scope="module")
def tree(spark):
    df = spark.createDataFrame(TUPLES, "cust_grp string, month string, city string, price long")
    return hypertree.htree(df, CubeSpec(("cust_grp", "month", "city"), "price"), ordered=False)


def test_small_tree(tree):
    nodes = {(r["level"], "/".join(r["path"])): (r["cnt"], r["sum"]) for r in hypertree.htree_nodes(tree).collect()}
    assert len(nodes) == 9 and nodes[3, "Education/Jan/Toronto"] == (2, 1765) and nodes[0, ""] == (4, 3485)
    header = {(r["dim"], r["value"]): (r["cnt"], r["sum"]) for r in hypertree.header_table(tree).collect()}
    assert header["city", "Toronto"] == (3, 2965)
    toronto = {(r["dim"], r["value"]): r["cnt"] for r in hypertree.conditional_header(tree, {"city": "Toronto"}).collect()}
    assert toronto == {("cust_grp", "Education"): 2, ("cust_grp", "Household"): 1, ("month", "Jan"): 3}
    every = {(r["of"], r["dim"], r["value"]): r["cnt"] for r in hypertree.all_headers(tree, 2).collect()}
    assert every["Toronto", "month", "Jan"] == 3 and every["Vancouver", "month", "March"] == 1
    city = iceberg.roll_up(tree.cells, tree.enc, tree.spec, [tree.enc.bit(2)])
    top = {r["city"]: r["t"] for r in tree.enc.decode(city.filter("cnt >= 2").withColumn("t", Q.topk_bin_bound(2, 3))).collect()}
    assert top["Toronto"] >= 1240  # the two highest prices


def test_rollup_round_trip_and_insert(tree):
    up = hypertree.roll_up_level(tree, tree.cells, 2)
    assert {(r["cust_grp"], r["month"], r["cnt"]) for r in tree.enc.decode(up).collect()} == {("Education", "Jan", 2), ("Household", "Jan", 1), ("Education", "March", 1)}
    back = hypertree.htree_to_base(hypertree.htree_nodes(tree), tree.spec.dims, ["cnt", "sum"])
    assert back.agg(F.sum("cnt"), F.sum("sum")).first()[:] == (4, 3485)
    doubled = hypertree.merge_nodes(tree, tree.cells, tree.cells)
    assert doubled.agg(F.sum("cnt")).first()[0] == 8 and doubled.count() == tree.rows
    stats = hypertree.htree_stats(tree).first()
    assert (stats["nodes"], stats["leaves"]) == (8, 3)
    flagged = hypertree.roll_up_level(tree, tree.cells, 2, F.col("mx") >= 1280)
    got = {(r["cust_grp"], r["month"]): (r["topk_ok"], r["bc0"]) for r in tree.enc.decode(flagged).collect()}
    assert got["Education", "Jan"] == (True, None) and got["Household", "Jan"][0] is False
    assert hypertree.side_links(hypertree.htree_nodes(tree), 3).count() == 9


def _tx(seed=4, n=60):
    rng = random.Random(seed)
    items = "ABCDE"
    return {t: {x: rng.randint(10, 99) for x in items if rng.random() < 0.6} for t in range(n)}


@pytest.mark.parametrize("agg", ["avg", "sum", "count"])
@pytest.mark.parametrize("probes,subsets", [([["A"], ["B"]], False), ([["A", "B"]], True)])
def test_itemsets(spark, agg, probes, subsets):
    baskets = _tx()
    tx = spark.createDataFrame([(t, x, p) for t, b in baskets.items() for x, p in b.items()], "tid long, item string, price long")
    support, v = 8, {"avg": 1.02, "sum": 0.4, "count": 0.4}[agg]
    m = {"avg": lambda s: sum(s) / len(s), "sum": sum, "count": len}[agg]
    want = {}
    for p in transactions.expand_probes(probes, subsets):
        held = [(b, sum(b[x] for x in p)) for b in baskets.values() if set(p) <= b.keys()]
        own = m([s for _, s in held])
        for size in (1, 2, 3):
            for s in combinations([x for x in "ABCDE" if x not in p], size):
                part = [sale for b, sale in held if set(s) <= b.keys()]
                if len(part) >= support and m(part) >= v * own:
                    want["|".join(p), "|".join(s)] = (len(part), pytest.approx(m(part)))
    grad = Gradient.ratio(">=", v)
    got = {(r["probe"], r["itemset"]): (r["support"], r["m"]) for r in transactions.mine_transactions(tx, probes, support, grad, 3, agg, subsets).collect()}
    assert got == want and want
    if agg == "avg":
        binned = transactions.mine_transactions(tx, probes, support, grad, 3, agg, subsets, bins=3)
        assert {(r["probe"], r["itemset"]) for r in binned.collect()} == set(want)
        if not subsets:
            assert {(r["probe"], r["itemset"]) for r in transactions.mine_by_item_groups(tx, probes, support, grad, 2, 3).collect()} == set(want)


def test_supports_against_library(spark):
    baskets = _tx(8)
    tx = spark.createDataFrame([(t, x, p) for t, b in baskets.items() for x, p in b.items()], "tid long, item string, price long")
    lib = {r["itemset"]: r["support"] for r in transactions.count_reference(tx, 12).collect()}
    for a, b in combinations("ABCDE", 2):
        n = sum({a, b} <= x.keys() for x in baskets.values())
        assert lib.get(f"{a}|{b}") == (n if n >= 12 else None)


def test_to_baskets_and_contexts(spark):
    rows = spark.createDataFrame([(1, "A", 5), (1, "A", 6), (1, "B", 1), (2, "A", 30), (2, "C", 1), (None, "A", 1), (3, None, 1)], "t long, i string, p long")
    tx = transactions.to_baskets(rows, "t", "i", "p")
    assert {tuple(r) for r in tx.collect()} == {(1, "A", 11), (1, "B", 1), (2, "A", 30), (2, "C", 1)}
    swaps = transactions.compare_contexts(tx, "A", 1, Gradient.ratio(">=", 2)).collect()
    assert [(r["x"], r["y"]) for r in swaps] == [("C", "B")]


def test_generator(spark):
    a = datagen.generate_cells(spark, 3000, m=4, card=5, seed=3)
    assert a.count() == 3000 and a.exceptAll(datagen.generate_cells(spark, 3000, m=4, card=5, seed=3)).count() == 0
    r = a.agg(*[F.countDistinct(f"d{i}").alias(f"c{i}") for i in range(1, 5)], F.min("d1"), F.max("d1")).first()
    assert all(r[f"c{i}"] == 5 for i in range(1, 5)) and r["min(d1)"] == 1 and r["max(d1)"] == 5
    quiet, loud = (datagen.generate_cells(spark, 4000, m=4, card=5, noise=x).groupBy("d1", "d2", "d3", "d4").count().agg(F.max("count")).first()[0] for x in (0.0, 1.0))
    assert quiet > 3 * loud  # runs repeat their values


def test_pushed_constants():
    dims = ("a", "b")
    assert pushed_constants("a = 'x' AND b='it''s'", dims) == {"a": "x", "b": "it's"}
    assert pushed_constants("a = 'x' OR b = 'y'", dims) == {} and pushed_constants("a = '*'", dims) == {} and pushed_constants("m > 3 and a = 'x'", dims) == {"a": "x"}


def test_planner(spark):
    rows = [(x, y, v) for x in "pq" for y in "rs" for v in (1, 9)]
    df = spark.createDataFrame(rows, "a string, b string, v long")
    plan = lambda s: mining_sql.MiningPlan(CubeSpec(("a", "b"), "v"), Significance.count(1), Probe.where("a = 'p'"), Gradient.ratio(">=", 1.0), s)
    assert plan("auto").needs_upper and not plan("auto").needs_lower
    counts = {s: mining_sql.run(plan(s), df).pairs.count() for s in ("auto", "live_set", "directed", "materialized", "per_probe")}
    assert len(set(counts.values())) == 1 and counts["auto"] > 0


def test_filters_reach_the_scan(spark):
    from tests.conftest import SF

    df = spark.read.parquet(f"{SF}/lineitem.parquet").filter("l_quantity > 49").select("l_orderkey")
    text = mining_sql.formatted_plan(df)
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,49.0)]" in text and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in text


def test_hot_shards_of_items_are_counted_by_an_aggregate(spark, monkeypatch):
    rng = random.Random(12)
    rows = [(t, x, rng.choice((2, 5, 9))) for t in range(120) for x in rng.sample("abcdefg", rng.randint(1, 5))]
    tx = spark.createDataFrame(rows, "tid long, item string, price long")
    args = (tx, [["a"], ["b"]], 4, Gradient.ratio(">=", 1.0))
    want = sorted(map(tuple, transactions.mine_transactions(*args).collect()))
    assert want and sorted(map(tuple, transactions.mine_by_item_groups(*args).collect())) == want
    monkeypatch.setattr(transactions, "SHARD_BASKETS", 10)
    assert sorted(map(tuple, transactions.mine_by_item_groups(*args).collect())) == want
