"""Sweeps of the evaluation, and the coding of dimensions that they start from."""

from cellshift.functions import lattice
from cellshift.model import CubeSpec
from cellshift.plans import experiments
from cellshift.sources import datagen


def test_searched_codes_equal_joined_codes(spark, monkeypatch):
    rows = spark.createDataFrame([("b", 2, 1), (None, 10, 2), ("a", None, 3), ("it's", 1, 4), ("b", 2, 5)], "x string, y int, id int")
    searched, enc = lattice.encode_dims(rows, ("x", "y"))
    monkeypatch.setattr(lattice, "SEARCHED_VALUES", 0)
    joined, other = lattice.encode_dims(rows, ("x", "y"))
    assert enc.cards == other.cards
    assert sorted(searched.select("id", *enc.keys).collect()) == sorted(joined.select("id", *other.keys).collect())


def test_sweep_has_equal_answers_and_fewer_cells(spark):
    spec = CubeSpec(("d1", "d2", "d3"), "measure")
    sweep = experiments.Sweep("v", (1.2,), rows=600, probes=8, k=5)
    got = experiments.run_sweep(spark, "gradient", lambda n: datagen.generate_cells(spark, n, m=3, card=4), spec, sweep=sweep).collect()
    one, each = got
    assert (one["search"], each["search"]) == ("set", "per_probe")
    assert one["pairs"] == each["pairs"] > 0
    assert one["cells_explored"] < each["cells_explored"]
