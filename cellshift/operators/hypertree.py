"""The hyper-tree as relations.

Base cells sorted by an order of dimensions share prefixes; a node is a prefix with the summary of the cells below it. Level ``j`` of the tree
holds the distinct prefixes of ``j`` dimensions, so it is the group-by of the first ``j`` dimensions, and one grouping-sets job makes all levels.
Side links become hash partitioning by label; header tables are group-bys of single dimensions, for all cells of a level at once.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Significance
from ..functions.lattice import order_dims, small, submasks
from ..model import CubeSpec
from ..plans.lineage import cut
from .iceberg import BaseCells, base_cells, roll_up, with_shape


def prefix_mask(base: BaseCells, length: int) -> int:
    return sum(base.enc.bit(i) for i in range(length))


def htree(df: DataFrame, spec: CubeSpec, ordered: bool = True) -> BaseCells:
    """Base cells with the dimensions in tree order (ascending cardinality), ready for the functions below."""
    dims = tuple(order_dims(df, list(spec.dims))) if ordered else spec.dims
    return base_cells(df, replace(spec, dims=dims))


def htree_nodes(base: BaseCells) -> DataFrame:
    """All nodes from one scan: ``level``, key words, ``label`` (value of the node's own dimension), ``path`` (values from the root) and summary."""
    enc, spec = base.enc, base.spec
    nodes = with_shape(roll_up(base.cells, enc, spec, [prefix_mask(base, j) for j in range(enc.m + 1)]), enc)
    level = F.bit_count(F.col("mask")).cast("int")
    named = enc.decode(nodes.filter(F.col("cnt") > 0).withColumn("level", level))
    path = F.slice(F.array(*[F.col(d) for d in spec.dims]), 1, F.col("level"))
    label = F.when(F.col("level") > 0, F.try_element_at(path, F.col("level")))
    return named.withColumn("path", path).withColumn("label", label).select("level", *enc.keys, "path", "label", *Q.columns(spec))


def header_table(base: BaseCells) -> DataFrame:
    """Top header: ``dim``, ``value`` and the summary of each value."""
    return conditional_header(base, {})


def conditional_header(base: BaseCells, cell: dict[str, str]) -> DataFrame:
    """Header of one cell: values of the dimensions left of its leftmost one, among the base cells below it (all dimensions for the apex)."""
    enc, spec = base.enc, base.spec
    rows = base.cells
    first = enc.m
    for d, v in cell.items():
        pos = enc.dims.index(d)
        first = min(first, pos)
        code = enc.dictionary.filter((F.col("pos") == pos) & (F.col("value") == v)).select(F.col("code").alias("_code"))
        rows = rows.join(F.broadcast(code), enc.code(pos) == F.col("_code"), "left_semi")
    found = roll_up(rows, enc, spec, [enc.bit(i) for i in range(first)])
    named = enc.decode(with_shape(found, enc))
    dim = F.lit(None).cast("string")
    value = F.lit(None).cast("string")
    for i in range(first):
        dim = F.when(F.col("mask") == enc.bit(i), enc.dims[i]).otherwise(dim)
        value = F.when(F.col("mask") == enc.bit(i), F.col(enc.dims[i])).otherwise(value)
    return named.select(dim.alias("dim"), value.alias("value"), *Q.columns(spec))


def all_headers(base: BaseCells, length: int) -> DataFrame:
    """Headers of every group of cells that fix dimension ``length`` (0-based): one job for all its values instead of one per value.

    ``of`` is the fixed value, ``dim`` and ``value`` the row of its header.
    """
    enc, spec = base.enc, base.spec
    own = enc.bit(length)
    named = enc.decode(with_shape(roll_up(base.cells, enc, spec, [own | enc.bit(i) for i in range(length)]), enc))
    dim, value = F.lit(None).cast("string"), F.lit(None).cast("string")
    for i in range(length):
        dim = F.when(F.col("mask") == (own | enc.bit(i)), enc.dims[i]).otherwise(dim)
        value = F.when(F.col("mask") == (own | enc.bit(i)), F.col(enc.dims[i])).otherwise(value)
    return named.select(F.col(enc.dims[length]).alias("of"), dim.alias("dim"), value.alias("value"), *Q.columns(spec))


def side_links(nodes: DataFrame, partitions: int) -> DataFrame:
    """Nodes of one level and label in one partition, in path order: what following a queue of equal labels gives."""
    return nodes.repartition(partitions, "level", "label").sortWithinPartitions("level", "label", "path")


def roll_up_level(base: BaseCells, cells: DataFrame, length: int, passes: Column | None = None, flagged: bool = False) -> DataFrame:
    """Tree cut one level shorter: leaves merge into their parents, which are built anew (reset, then merged).

    With ``passes`` (a test of a child's summary) parents of a passing or flagged child carry ``topk_ok`` and only count and sum: their
    ranges are null, as no bound is needed above a cell that has passed already.
    """
    enc, spec = base.enc, base.spec
    rows = roll_keys(cells, enc, prefix_mask(base, length))
    if passes is None:
        return rows.groupBy(*enc.keys).agg(*Q.merge(spec))
    flag = (F.col("topk_ok") | F.coalesce(passes, F.lit(False))) if flagged else F.coalesce(passes, F.lit(False))
    merged = rows.withColumn("_ok", flag).groupBy(*enc.keys).agg(*Q.merge(spec), F.bool_or("_ok").alias("topk_ok"))
    return merged.withColumns({c: F.when(~F.col("topk_ok"), F.col(c)) for c in Q.bin_columns(spec.bins)})


def roll_keys(cells: DataFrame, enc, mask: int) -> DataFrame:
    return cells.withColumns({k: F.col(k).bitwiseAND(F.lit(v).cast("long")) for k, v in zip(enc.keys, enc.word_masks(mask))})


def htree_to_base(nodes: DataFrame, spec_dims: tuple[str, ...], columns: list[str]) -> DataFrame:
    """The base cells read back from the leaves."""
    m = len(spec_dims)
    return nodes.filter(F.col("level") == m).select(*[F.element_at("path", i + 1).alias(d) for i, d in enumerate(spec_dims)], *columns)


def htree_stats(base: BaseCells) -> DataFrame:
    """``nodes`` (without the root), ``leaves``, ``header_rows`` and ``compression`` = nodes / (leaves x dimensions)."""
    nodes = htree_nodes(base)
    counted = nodes.agg(F.count_if(F.col("level") > 0).alias("nodes"), F.count_if(F.col("level") == base.enc.m).alias("leaves"))
    return counted.select("nodes", "leaves", F.lit(sum(base.enc.cards)).cast("long").alias("header_rows"), (F.col("nodes") / (F.col("leaves") * base.enc.m)).alias("compression"))


def merge_nodes(base: BaseCells, a: DataFrame, b: DataFrame) -> DataFrame:
    """Insert more tuples: two sets of coded cells become one; summaries merge, nothing is rebuilt."""
    return a.unionByName(b).groupBy(*base.enc.keys).agg(*Q.merge(base.spec))


def hypertree_cells(base: BaseCells, sig: Significance, allowed: int | None = None) -> DataFrame:
    """Significant cells by the tree: group-bys whose last value is in dimension j come from the tree cut after j.

    The cut trees shrink from level to level, each made from the one before, and header values that fail the antimonotone test remove all
    tree rows below them before these fan out.
    """
    enc, spec = base.enc, base.spec
    allowed = enc.full if allowed is None else allowed
    tree = base.cells
    parts = [with_shape(roll_up(tree, enc, spec, [0]), enc)]
    for j in range(enc.m - 1, -1, -1):
        if j < enc.m - 1:
            tree = cut(roll_up_level(base, tree, j + 1))
        own = enc.bit(j)
        if not allowed & own:
            continue
        header = roll_up(tree, enc, spec, [own]).filter(sig.prune(spec)).select(*[F.col(k).alias(f"h_{k}") for k in enc.keys])
        kept = tree.join(small(header, enc.cards[j]), [F.col(k).bitwiseAND(F.lit(v).cast("long")) == F.col(f"h_{k}") for k, v in zip(enc.keys, enc.word_masks(own))], "left_semi")
        masks = [own | s for s in submasks(prefix_mask(base, j) & allowed)]
        parts.append(with_shape(roll_up(kept, enc, spec, masks), enc))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.filter(F.col("cnt") > 0).filter(sig.exact())


def branch_rows(base: BaseCells, sig: Significance, probes: DataFrame, gradients: list[Gradient], allowed: int, shortcut: bool = True) -> DataFrame:
    """Rows of the branches below the root, from the tree: those that start in dimension j are the leaves of the tree cut after j, grouped by their
    label (what following a side-link collects).

    Each cut tree is made from the one before. With ``shortcut`` a node whose child's bound already reaches what the weakest probe asks for
    carries ``topk_ok`` and only count and sum; the search then cuts no probe by the bounds of a cell above such a node.
    """
    enc, spec = base.enc, base.spec
    passes = _reaches_all(base, sig, probes, gradients) if shortcut else None
    tree = base.cells if passes is None else base.cells.withColumn("topk_ok", F.lit(False))
    out = None
    zero = F.lit(0).cast("long")
    for j in range(enc.m - 1, -1, -1):
        if j < enc.m - 1:
            tree = cut(roll_up_level(base, tree, j + 1, passes, flagged=True))
        own, keep = enc.bit(j), (prefix_mask(base, j) & allowed) | enc.bit(j)
        if not allowed & own:
            continue
        root = [F.col(k).bitwiseAND(F.lit(v).cast("long")).alias(f"r_{k}") for k, v in zip(enc.keys, enc.word_masks(own))]
        kept = [F.col(k).bitwiseAND(F.lit(v).cast("long")).alias(k) for k, v in zip(enc.keys, enc.word_masks(keep))]
        flag = [F.col("topk_ok").cast("int").alias("topk_ok")] if passes is not None else []
        part = tree.select(*[zero.alias(f"q_{k}") for k in enc.keys], *root, F.lit(j).alias("start"), *kept, *Q.columns(spec), *flag)
        out = part if out is None else out.unionByName(part)
    return out


def _reaches_all(base: BaseCells, sig: Significance, probes: DataFrame, gradients: list[Gradient]) -> Column | None:
    """Test of a node's bound against the weakest demand of the probe set; None where no single limit stands for it (several ends, signs)."""
    spec = base.spec
    if spec.agg != "avg" or len(gradients) != 1 or not spec.bins or sig.k <= 1:
        return None
    grad = gradients[0]
    if grad.expected or (grad.low is None) == (grad.high is None):
        return None
    ends = probes.agg(F.min("m").alias("lo"), F.max("m").alias("hi")).first()
    if ends["lo"] is None or (grad.kind == "ratio" and ends["lo"] <= 0):
        return None
    low, high = grad.cell_threshold(ends["lo"], ends["hi"])
    enough = F.col("cnt") >= sig.k
    return enough & (Q.topk_bin_bound(sig.k, spec.bins) >= low if low is not None else Q.topk_bin_bound(sig.k, spec.bins, False) <= high)
