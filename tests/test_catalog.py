"""Queries of the catalogue against their SQL twins on the smallest tables."""

import pytest

from cellshift.plans.catalog_methods import METHODS
from cellshift.plans.catalog_surface import SURFACE
from tests.conftest import SF

#: One of each family of searches; test_miner.py compares them all with brute force.
SLOW = [n for n in METHODS if n.startswith(("gradient_", "cost_", "association", "top_gradients", "tx_cube", "generator_gradient"))]
KEPT = {"gradient_ratio_ge", "gradient_weighted_base", "gradient_signed_measure", "gradient_expected_count", "gradient_custom", "gradient_similar_range"}
NAMES = [n for n in {**METHODS, **SURFACE} if n not in SLOW or n in KEPT]


def norm(v):
    return None if v is None else repr(round(v, 9)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, duck, name):
    build, sql = {**METHODS, **SURFACE}[name]
    df = build(spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=str)
    if sql is None:
        assert got or "sample" in name or name == "htree_shortcut_flag"
        return
    rel = duck.sql(sql)
    names = rel.columns
    assert sorted(names) == cols
    want = sorted((tuple(norm(dict(zip(names, r))[c]) for c in cols) for r in rel.fetchall()), key=str)
    assert got == want


def test_entry_without_training_data_operators():
    import subprocess
    import sys
    import textwrap

    code = textwrap.dedent(
        """
        import sys
        class Block:
            def find_spec(self, name, path=None, target=None):
                if name.startswith(("cellshift.llm", "corpus_pipeline")):
                    raise ImportError(name)
        sys.meta_path.insert(0, Block())
        import __spark_entry__ as e
        q = e.queries()
        assert "pipeline" not in q and not any(n[:2] == "op" and n[2].isdigit() for n in q) and len(q) > 200
        assert set(e.oracle_sql()) <= set(q)
        """
    )
    from tests.conftest import ROOT

    assert subprocess.run([sys.executable, "-c", code], cwd=ROOT).returncode == 0
