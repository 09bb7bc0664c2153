"""Changes in transactions: itemsets in whose company a probe's price differs from its usual one.

Transactions are rows (tid, item, price). For each probe itemset p the *conditional baskets* are the transactions that hold all of p, with p's
sales (the sum of its items' prices there) and their other frequent items in the order of the frequent-item list. Itemsets grow along that
order, level by level: a frontier row is (probe, itemset, transaction), extended by later items of its transaction, and an itemset goes on
only if its support passes (and, with bins, if the bound of its best supported part can still reach the gradient).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.constraints import Gradient
from ..functions.lattice import BROADCAST_ROWS, numbered, small
from ..functions.quantinfo import topk_bin_bound
from ..plans.lineage import cut, cut_counted

SEPARATOR = "|"
SHARD_BASKETS = 200_000  #: conditional baskets that end in one item and are mined by one task


def to_baskets(rows: DataFrame, tid: str, item: str, price: str) -> DataFrame:
    """Distinct (tid, item) rows with summed prices; rows without transaction or item are dropped."""
    good = rows.filter(F.col(tid).isNotNull() & F.col(item).isNotNull())
    return good.groupBy(F.col(tid).alias("tid"), F.col(item).cast("string").alias("item")).agg(F.sum(price).alias("price"))


def frequent_items(tx: DataFrame, min_support: int) -> DataFrame:
    """``item, support, rank``: items of at least ``min_support`` transactions, rank 1 the most frequent (ties by name).

    Items are numbered by ranges, so no task ranks them all.
    """
    counts = tx.groupBy("item").agg(F.count("*").alias("support")).filter(F.col("support") >= min_support)
    return numbered(counts.withColumn("_one", F.lit(0)), [F.desc("support"), F.col("item")], ["_one"], "rank").drop("_one")


def _counted(df: DataFrame) -> tuple[DataFrame, int]:
    """A table of ``df`` and its number of rows."""
    table, seen = cut_counted(df, F.count(F.lit(1)).alias("n"))
    return table, seen["n"]


def expand_probes(probes: list[list[str]], include_subsets: bool = False) -> list[tuple[str, ...]]:
    """Probe itemsets as sorted tuples, each once; with ``include_subsets`` also all their non-empty subsets."""
    out: dict[tuple[str, ...], None] = {}
    for p in probes:
        items = tuple(sorted(set(p)))
        out[items] = None
        if include_subsets:
            for bits in range(1, 1 << len(items)):
                out[tuple(x for i, x in enumerate(items) if bits >> i & 1)] = None
    return sorted(out)


def probe_frame(tx: DataFrame, probes: list[tuple[str, ...]]) -> DataFrame:
    spark = tx.sparkSession
    rows = [(SEPARATOR.join(p), x, len(p)) for p in probes for x in p]
    return spark.createDataFrame(rows, "probe string, p_item string, p_size int")


def conditional_baskets(tx: DataFrame, probes: list[tuple[str, ...]], flist: DataFrame, n_items: int = BROADCAST_ROWS + 1) -> tuple[DataFrame, DataFrame]:
    """(baskets, sales): baskets are (probe, tid, psale, item, rank) of the frequent items besides the probe; sales are (probe, tid, psale).
    ``n_items`` is the counted length of the list, which is broadcast only if that is small."""
    p = small(probe_frame(tx, probes), sum(map(len, probes)))
    hits = tx.join(p, tx["item"] == p["p_item"]).groupBy("probe", "tid").agg(F.count("*").alias("n"), F.max("p_size").alias("size"), F.sum("price").alias("psale"))
    sales = hits.filter(F.col("n") == F.col("size")).select("probe", "tid", "psale")
    inside = F.split(F.col("probe"), "\\|")
    baskets = tx.select("tid", "item").join(sales, "tid").join(small(flist.select("item", "rank"), n_items), "item").filter(~F.array_contains(inside, F.col("item")))
    return baskets, sales


def probe_tree(tx: DataFrame, probe: list[str], flist: DataFrame) -> DataFrame:
    """Nodes of a probe's prefix tree: ``path`` (items joined in list order), ``depth``, ``count`` and ``psum`` (the probe's sales below)."""
    baskets, _ = conditional_baskets(tx, [tuple(sorted(probe))], flist)
    ordered = baskets.groupBy("tid").agg(F.first("psale").alias("psale"), F.array_sort(F.collect_list(F.struct("rank", "item"))).alias("items"))
    prefixes = ordered.select("psale", F.explode(F.transform(F.sequence(F.lit(1), F.size("items")), lambda n: F.transform(F.slice("items", 1, n), lambda x: x["item"]))).alias("nodes"))
    return prefixes.groupBy(F.array_join("nodes", SEPARATOR).alias("path"), F.size("nodes").alias("depth")).agg(F.count("*").alias("count"), F.sum("psale").alias("psum"))


def _measure(agg: str) -> Column:
    return {"avg": F.col("total").cast("double") / F.col("support"), "sum": F.col("total").cast("double"), "count": F.col("support").cast("double")}[agg]


def grow_itemsets(baskets: DataFrame, min_support: int, max_items: int, bins: int = 0, keep: Column | None = None, n_probes: int = BROADCAST_ROWS + 1) -> list[DataFrame]:
    """Frequent companion itemsets of each probe, a DataFrame per size: ``probe, items, support, total``.

    ``keep`` is a test of a frontier itemset's summary (with bins) that decides whether its projected baskets are mined on.
    """
    occurrences = cut(baskets.select("probe", "tid", "psale", "item", "rank"))
    summary = [F.count("*").alias("support"), F.sum("psale").alias("total")]
    if bins:
        x = F.col("psale").cast("double")
        for j in range(bins):
            inside = F.lit(True)
            if j:
                inside = inside & (x >= F.col(f"_e{j}"))
            if j < bins - 1:
                inside = inside & (x < F.col(f"_e{j + 1}"))
            summary += [F.count_if(inside).alias(f"bc{j}"), F.coalesce(F.sum(F.when(inside, F.col("psale"))), F.lit(0)).alias(f"bs{j}"), F.max(F.when(inside, F.col("psale"))).alias(f"bh{j}"), F.min(F.when(inside, F.col("psale"))).alias(f"bl{j}")]
        occurrences = _with_edges(occurrences, bins, n_probes)
    out = []
    frontier = occurrences.select("*", F.col("item").alias("items"), F.col("rank").alias("last"))
    for size in range(1, max_items + 1):
        found = frontier.groupBy("probe", "items").agg(*summary).filter(F.col("support") >= min_support)
        found = cut(found)
        out.append(found.select("probe", "items", "support", "total"))
        if size == max_items:
            break
        on = found.filter(keep) if keep is not None and bins else found
        if on.limit(1).count() == 0:
            break
        alive = frontier.join(on.select("probe", "items"), ["probe", "items"], "left_semi").select("probe", "tid", "items", "last")
        more = occurrences.withColumnRenamed("item", "_next").withColumnRenamed("rank", "_rank")
        frontier = alive.join(more, ["probe", "tid"]).filter(F.col("_rank") > F.col("last")).withColumn("items", F.concat_ws(SEPARATOR, "items", "_next")).withColumn("last", F.col("_rank")).drop("_next", "_rank")
        frontier = cut(frontier)
    return out


def _with_edges(rows: DataFrame, bins: int, n_probes: int) -> DataFrame:
    """Equal-width range borders of each probe's sales."""
    ends = rows.groupBy("probe").agg(F.min("psale").cast("double").alias("_lo"), F.max("psale").cast("double").alias("_hi"))
    edges = ends.select("probe", *[(F.col("_lo") + (F.col("_hi") - F.col("_lo")) * j / bins).alias(f"_e{j}") for j in range(1, bins)])
    return rows.join(small(edges, n_probes), "probe")


def sorted_name(items: Column) -> Column:
    return F.array_join(F.array_sort(F.split(items, "\\|")), SEPARATOR)


def mine_transactions(
    tx: DataFrame,
    probes: list[list[str]],
    min_support: int,
    grad: Gradient,
    max_items: int = 3,
    agg: str = "avg",
    include_subsets: bool = False,
    bins: int = 0,
) -> DataFrame:
    """``probe, itemset, support, m, probe_m, gradient`` of the companion itemsets whose measure, against the probe's own, passes the gradient."""
    wanted = expand_probes(probes, include_subsets)
    flist, n_items = _counted(frequent_items(tx, min_support))
    baskets, sales = conditional_baskets(tx, wanted, flist, n_items)
    own = sales.groupBy("probe").agg(F.count("*").alias("support"), F.sum("psale").alias("total")).withColumn("probe_m", _measure(agg)).select("probe", "probe_m")
    own = cut(own)
    keep = None
    if bins and agg == "avg":
        baskets = baskets.join(small(own, len(wanted)), "probe")
        means = {r["probe"]: r["probe_m"] for r in own.collect()}
        p = reduce(lambda a, kv: F.when(F.col("probe") == kv[0], kv[1]).otherwise(a), means.items(), F.lit(None).cast("double"))
        keep = grad.possible(topk_bin_bound(min_support, bins, True), topk_bin_bound(min_support, bins, False), p)
    parts = grow_itemsets(baskets, min_support, max_items, bins if keep is not None else 0, keep, len(wanted))
    found = reduce(lambda a, b: a.unionByName(b), parts).join(small(own, len(wanted)), "probe").withColumn("m", _measure(agg))
    passed = found.filter(grad.test(F.col("m"), F.col("probe_m")))
    return passed.select("probe", sorted_name(F.col("items")).alias("itemset"), F.col("support").cast("long"), "m", "probe_m", grad.value(F.col("m"), F.col("probe_m")).alias("gradient"))


def compare_contexts(tx: DataFrame, target: str, min_support: int, grad: Gradient, size: int = 1) -> DataFrame:
    """Pairs of companion itemsets of one target that differ in one item: ``base`` (shared items), ``x``, ``y`` and the two means.

    The mean with x against the mean with y must pass the gradient.
    """
    flist, n_items = _counted(frequent_items(tx, min_support))
    baskets, _ = conditional_baskets(tx, [(target,)], flist, n_items)
    found = grow_itemsets(baskets, min_support, size)[-1].withColumn("m", _measure("avg"))
    items = F.array_sort(F.split("items", "\\|"))
    split = found.select("support", "m", F.explode(items).alias("own"), items.alias("all"))
    split = split.select(F.array_join(F.array_remove("all", F.col("own")), SEPARATOR).alias("base"), "own", "support", "m")
    a, b = split.select("base", F.col("own").alias("x"), F.col("support").alias("x_support"), F.col("m").alias("x_m")), split.select("base", F.col("own").alias("y"), F.col("support").alias("y_support"), F.col("m").alias("y_m"))
    pairs = a.join(b, "base").filter((F.col("x") != F.col("y")) & grad.test(F.col("x_m"), F.col("y_m")))
    return pairs.select("base", "x", "y", "x_support", "y_support", "x_m", "y_m", grad.value(F.col("x_m"), F.col("y_m")).alias("gradient"))


def pivot_baskets(tx: DataFrame, items: list[str], probe: str) -> DataFrame:
    """The cube view of transactions that hold ``probe``: a yes/no dimension per item, the probe's price as measure. For a handful of items."""
    held = tx.filter(F.col("item") == probe).select("tid", F.col("price").alias("psale"))
    flags = tx.join(held, "tid").groupBy("tid", "psale").agg(*[F.max((F.col("item") == x).cast("int")).alias(f"has_{i}") for i, x in enumerate(items)])
    return flags.drop("tid")


def count_reference(tx: DataFrame, min_support: int) -> DataFrame:
    """Supports of all frequent itemsets by Spark's own pattern-growth library (counts only): ``itemset, support``."""
    from pyspark.ml.fpm import FPGrowth

    baskets = tx.groupBy("tid").agg(F.collect_set("item").alias("items"))
    n = baskets.count()
    model = FPGrowth(itemsCol="items", minSupport=(min_support - 0.5) / max(1, n)).fit(baskets)
    return model.freqItemsets.select(F.array_join(F.array_sort("items"), SEPARATOR).alias("itemset"), F.col("freq").alias("support"))


def mine_by_item_groups(tx: DataFrame, probes: list[list[str]], min_support: int, grad: Gradient, groups: int = 8, max_items: int = 3) -> DataFrame:
    """The same answer as ``mine_transactions`` (mean), by shards of items: a shard gets, for each conditional basket, the prefix that ends with the
    last item the shard owns, and grows the itemsets that end there. Shards are independent; each holds only its own prefixes.

    A shard is one end item of one probe. One with more than SHARD_BASKETS baskets is no task of its own: the supports of what ends there are
    added up over parts of its baskets, so a hot probe or item spreads.
    """
    import pandas as pd

    wanted = expand_probes(probes)
    flist, n_items = _counted(frequent_items(tx, min_support))
    baskets, sales = conditional_baskets(tx, wanted, flist, n_items)
    own = cut(sales.groupBy("probe").agg(F.count("*").alias("support"), F.sum("psale").alias("total")).withColumn("probe_m", _measure("avg")).select("probe", "probe_m"))
    ordered = baskets.groupBy("probe", "tid").agg(F.first("psale").alias("psale"), F.array_sort(F.collect_list(F.struct("rank", "item"))).alias("items"))
    ends = ordered.select("probe", "tid", "psale", F.posexplode("items").alias("at", "end"), "items")
    prefix = F.transform(F.slice("items", 1, F.col("at")), lambda x: x["item"])
    rows = ends.select("probe", "tid", "psale", F.pmod(F.col("end.rank"), F.lit(groups)).alias("shard"), F.col("end.item").alias("last"), prefix.alias("before"))
    sizes = rows.groupBy("probe", "last").agg(F.count("*").alias("n")).filter(F.col("n") >= min_support)
    rows = cut(rows.join(sizes, ["probe", "last"]))

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []

        def extend(name: list[str], part: list[tuple[list[str], int]]) -> None:
            if len(part) < min_support:
                return
            out.append((pdf["probe"].iloc[0], SEPARATOR.join(name), len(part), sum(s for _, s in part)))
            if len(name) == max_items:
                return
            projected: dict[str, list] = {}
            for items, s in part:
                for i, x in enumerate(items):
                    projected.setdefault(x, []).append((items[:i], s))
            for x, sub in projected.items():
                extend([x, *name], sub)

        for last, part in pdf.groupby("last"):
            extend([last], [(list(b), int(s)) for b, s in zip(part["before"], part["psale"])])
        return pd.DataFrame(out, columns=["probe", "items", "support", "total"])

    light = rows.filter(F.col("n") <= SHARD_BASKETS).groupBy("probe", "shard", "last").applyInPandas(grow, "probe string, items string, support long, total long")
    # subsets of the prefix, the end item last, counted by an aggregate over all baskets
    heavy = rows.filter(F.col("n") > SHARD_BASKETS).select("probe", "psale", F.explode(_endings(F.col("before"), F.col("last"), max_items)).alias("items"))
    heavy = heavy.groupBy("probe", "items").agg(F.count("*").alias("support"), F.sum("psale").cast("long").alias("total")).filter(F.col("support") >= min_support)
    found = light.unionByName(heavy).join(small(own, len(wanted)), "probe").withColumn("m", _measure("avg"))
    passed = found.filter(grad.test(F.col("m"), F.col("probe_m")))
    return passed.select("probe", sorted_name(F.col("items")).alias("itemset"), "support", "m", "probe_m", grad.value(F.col("m"), F.col("probe_m")).alias("gradient"))


def _endings(before: Column, last: Column, max_items: int) -> Column:
    """Names of all itemsets of at most ``max_items`` items that end with ``last`` and take the others from ``before``."""
    sets = F.array(F.array(last))
    out = sets
    for _ in range(max_items - 1):
        # put each earlier item in front of the sets that start behind it
        sets = F.flatten(F.transform(sets, lambda x: F.transform(_earlier(before, x, last), lambda y: F.concat(F.array(y), x))))
        out = F.concat(out, sets)
    return F.transform(out, lambda x: F.array_join(x, SEPARATOR))


def _earlier(before: Column, chosen: Column, last: Column) -> Column:
    """Items of ``before`` that stand ahead of the first of ``chosen``."""
    at = F.array_position(before, chosen[0])
    return F.when(F.size(chosen) == 1, before).otherwise(F.slice(before, 1, F.greatest(at.cast("int") - 1, F.lit(0))))
