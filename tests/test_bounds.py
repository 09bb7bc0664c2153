"""Bounds are safe for every significant part of a cell, and worked values."""

import random

import pytest
from pyspark.sql import functions as F

from cellshift.functions import quantinfo as Q
from cellshift.functions.constraints import Gradient, Significance
from cellshift.model import CubeSpec


def test_top_three_mean(spark):
    df = spark.createDataFrame([(v, 1) for v in (2, 4, 5, 5, 8)], "x int, w int").withColumn("g", F.lit(1))
    assert Q.topk_average(df, ["g"], 3).first()["topk"] == 6
    assert Q.topk_average(df, ["g"], 3, largest=False).first()["topk"] == pytest.approx(11 / 3)
    assert Q.topk_average(df, ["g"], 6).count() == 0


@pytest.mark.parametrize("signed", [False, True])
def test_bin_bounds_are_safe(spark, signed):
    rng = random.Random(5)
    rows, k = [], 4
    for g in range(60):
        for _ in range(rng.randint(4, 12)):
            rows.append((g, rng.randint(-50 if signed else 0, 100), rng.randint(1, 3)))
    spec = CubeSpec(("g",), "x", weight="w", edges=(20.0, 60.0))
    df = spark.createDataFrame(rows, "g int, x long, w long")
    cells = df.groupBy("g").agg(*Q.summarise(spec, spec.edges))
    bounds = {r["g"]: (r["u"], r["l"]) for r in cells.select("g", Q.topk_bin_bound(k, 3).alias("u"), Q.topk_bin_bound(k, 3, largest=False).alias("l")).collect()}
    exact = {r["g"]: r["topk"] for r in Q.topk_average(df, ["g"], k).collect()}
    for g, (u, low) in bounds.items():
        units = sorted(x for h, x, w in rows if h == g for _ in range(w))
        if len(units) < k:
            continue
        assert exact[g] == pytest.approx(sum(units[-k:]) / k)
        assert u >= exact[g] - 1e-9 and low <= sum(units[:k]) / k + 1e-9
        for _ in range(20):
            part = rng.sample(units, rng.randint(k, len(units)))
            assert low - 1e-9 <= sum(part) / len(part) <= u + 1e-9


@pytest.mark.parametrize("agg", ["avg", "sum", "count", "max", "min"])
@pytest.mark.parametrize("signed", [False, True])
def test_all_measures_bounded(spark, agg, signed):
    rng = random.Random(9)
    k = 3
    rows = [(g, rng.randint(-40 if signed else 1, 90), 1) for g in range(40) for _ in range(rng.randint(3, 9))]
    spec = CubeSpec(("g",), "x", agg, edges=(0.0, 40.0))
    df = spark.createDataFrame(rows, "g int, x long, w long")
    got = df.groupBy("g").agg(*Q.summarise(spec, spec.edges)).select("g", Q.upper(spec, k).alias("u"), Q.lower(spec, k).alias("l")).collect()
    f = {"avg": lambda v: sum(v) / len(v), "sum": sum, "count": len, "max": max, "min": min}[agg]
    for r in got:
        units = [x for h, x, _ in rows if h == r["g"]]
        for _ in range(30):
            part = rng.sample(units, rng.randint(k, len(units)))
            assert r["l"] - 1e-9 <= f(part) <= r["u"] + 1e-9


def test_set_wide_threshold():
    assert Gradient.ratio(">=", 1.4).cell_threshold(1200, 3000) == (1680, None)
    assert Gradient.ratio("<=", 0.5).cell_threshold(1000, 3000) == (None, 1500)
    assert Gradient.difference(">=", 400).cell_threshold(1000, 3000) == (1400, None)
    assert Gradient.ratio(">=", 1.2).cell_threshold(1500, 9000)[0] == 1800


def test_probe_pruning_by_bound(spark):
    """Three probes against a bound of 2,500 (one stays) and 2,000 (none stays)."""
    p = spark.createDataFrame([(1500.0,), (3000.0,), (2000.0,)], "p double")
    for bound, left in ((2500.0, [1500.0]), (2000.0, [])):
        kept = p.filter(Gradient.ratio(">=", 1.4).possible(F.lit(bound), F.lit(0.0), F.col("p")))
        assert [r["p"] for r in kept.collect()] == left


def test_ratio_signs_and_strictness(spark):
    df = spark.createDataFrame([(6.0, 5.0), (-6.0, -5.0), (-4.0, -5.0), (1.0, 0.0)], "g double, p double")
    t = lambda grad: [r["t"] for r in df.select(grad.test(F.col("g"), F.col("p")).alias("t")).collect()]
    assert t(Gradient.ratio(">=", 1.2)) == [True, True, False, False]
    assert t(Gradient.ratio(">", 1.2)) == [False, False, False, False]
    assert t(Gradient.ratio("<", 1.0)) == [False, False, True, False]
    assert t(Gradient.similar_abs(1)) == [True, True, True, True]
    with pytest.raises(ValueError):
        Gradient.ratio("=", 1)


def test_strict_counts_are_whole_numbers():
    assert Significance.count(10, strict=True).k == 11 and (Significance.count(3) & Significance.avg(5, 7)).k == 7


def test_quantile_edges(spark):
    df = spark.range(100).select(F.col("id").alias("x"), F.lit(1).alias("d"))
    lo, hi = Q.bin_edges(df, CubeSpec(("d",), "x"), "quantile")
    assert 30 <= lo <= 36 and 63 <= hi <= 69
    assert Q.bin_edges(df.limit(0), CubeSpec(("d",), "x")) == (0.0, 0.0)
