"""User-defined functions where no built-in says it: Arrow-batched, grouped, and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


def mask_text(dims: tuple[str, ...]):
    """Arrow UDF: a mask as the names of its dimensions."""
    m = len(dims)

    @pandas_udf("string")
    def render(masks: pd.Series) -> pd.Series:
        return masks.map(lambda x: ",".join(d for i, d in enumerate(dims) if int(x) >> (m - 1 - i) & 1))

    return render


def weighted_topk(k: int):
    """Grouped-aggregate pandas UDF: exact mean of the k largest units of a group."""

    @pandas_udf("double")
    def topk(x: pd.Series, w: pd.Series) -> float:
        order = x.argsort()[::-1]
        xs, ws = x.to_numpy()[order].astype(float), w.to_numpy()[order]
        before = ws.cumsum() - ws
        take = (k - before).clip(0, ws)
        return float((take * xs).sum() / k) if take.sum() >= k else float("nan")

    return topk


def cell_neighbours():
    """Table function: tree parent and tree children of a mask over m dimensions. Defined here in whole, so that workers need no import."""

    @udtf(returnType="mask int, kind string, neighbour int")
    class CellNeighbours:
        def eval(self, mask: int, m: int):
            top = mask.bit_length()
            if mask:
                yield mask, "parent", mask & ~(1 << (top - 1))
            for b in range(top, m):
                yield mask, "child", mask | (1 << b)

    return CellNeighbours


def register(spark: SparkSession) -> None:
    """Names for SQL."""
    spark.udtf.register("cell_neighbours", cell_neighbours())
    spark.udf.register("ratio_change", F.udf(lambda g, p: None if not p or g is None else float(g) / float(p), "double"))
