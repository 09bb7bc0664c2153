"""SQL surface: a mining call that registers its pairs and stats as temporary views, and plan compilation checks."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..functions.constraints import Gradient, Probe, Significance
from ..model import CubeSpec
from ..operators.baselines import mine_directed, mine_materialized, mine_per_probe
from ..operators.iceberg import base_cells
from ..operators.miner import MineResult, mine_live_set
from ..operators.probes import probe_cells

FEW_PROBES = 4
CUBE_ROWS = 50_000_000


@dataclass(frozen=True)
class MiningPlan:
    """A compiled request: which bounds the gradient needs, and which search runs."""

    spec: CubeSpec
    sig: Significance
    probe: Probe
    grad: Gradient
    strategy: str = "auto"

    @property
    def needs_upper(self) -> bool:
        return self.grad.low is not None and self.grad.prune in ("both", "lower")

    @property
    def needs_lower(self) -> bool:
        return self.grad.high is not None and self.grad.prune in ("both", "upper")


def run(plan: MiningPlan, df: DataFrame) -> MineResult:
    """``auto`` takes the directed search for a few deep probes, else the live-set search."""
    searches = {"live_set": mine_live_set, "directed": mine_directed, "materialized": mine_materialized, "per_probe": mine_per_probe}
    args = (plan.spec, plan.sig, plan.probe, plan.grad)
    if plan.strategy != "auto":
        return searches[plan.strategy](df, *args)
    base = base_cells(df, plan.spec)
    few = probe_cells(base, plan.sig, plan.probe).limit(FEW_PROBES + 1).collect()
    deep = all(bin(r["mask"]).count("1") * 2 >= len(plan.spec.dims) for r in few)
    return (mine_directed if len(few) <= FEW_PROBES and deep else mine_live_set)(base, *args)


def mine(spark: SparkSession, table: str, dims: list[str], measure: str, having: int, probe: str, theta: str, v: float, view: str = "mined", agg: str = "avg") -> DataFrame:
    """``spark.sql``-friendly call: mines ``table`` and registers ``<view>`` and ``<view>_stats``."""
    got = mine_live_set(spark.table(table), CubeSpec(tuple(dims), measure, agg), Significance.count(having), Probe.where(probe), Gradient.ratio(theta, v))
    got.pairs.createOrReplaceTempView(view)
    got.stats.createOrReplaceTempView(f"{view}_stats")
    return spark.table(view)


def formatted_plan(df: DataFrame) -> str:
    """The formatted physical plan as text."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def plan_operators(df: DataFrame) -> DataFrame:
    """Operators of the physical plan, how often each occurs and, from a run of the plan, how many rows they put out in all (null where Spark
    counts none). The rows are counted inside the tasks and dropped there."""
    import re
    from collections import Counter

    df = df.select("*")  # an execution of its own: the counts of a plan add up over its runs
    planned = Counter(m[1].strip() for m in re.finditer(r"^\(\d+\) ([A-Za-z ]+?)(?: \[codegen.*)?$", formatted_plan(df), re.M))
    df._jdf.queryExecution().toRdd().count()
    rows = Counter()
    for name, n in _rows_out(df._jdf.queryExecution().executedPlan()):
        rows[name] += n
    found = [(name, n, rows.get(name)) for name, n in sorted(planned.items())]
    return df.sparkSession.createDataFrame(found or [("none", 0, None)], "operator string, n long, rows long")


def _rows_out(node) -> Iterator[tuple[str, int]]:
    """(operator, rows put out) of every operator of an executed plan for which Spark counts rows; an exchange puts out what it writes."""
    name = node.nodeName().strip()
    counted = node.metrics()
    for metric in ("numOutputRows", "shuffleRecordsWritten"):
        if counted.contains(metric):
            yield name, counted.apply(metric).value()
            break
    if name == "AdaptiveSparkPlan":
        below = [node.executedPlan()]
    elif name.endswith("QueryStage"):
        below = [node.plan()]
    else:
        below = [seq.apply(i) for seq in (node.children(), node.subqueries()) for i in range(seq.size())]
    for x in below:
        yield from _rows_out(x)
