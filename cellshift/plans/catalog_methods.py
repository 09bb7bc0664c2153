"""Queries of the mining methods over the given tables, with their SQL twins.

Twins compute the whole cube with GROUP BY CUBE and test all pairs; measures are integer cents, means one division, so both sides agree to the bit.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import lattice as L
from ..functions import quantinfo as Q
from ..functions.constraints import ALL, ANY, Gradient, Probe, Significance
from ..model import CubeSpec
from ..operators import baselines, hypertree, iceberg, miner, transactions, variants
from ..operators.miner import PruneFlags
from ..operators.probes import probe_cells
from ..sources import datagen, views
from ..streaming import windows

D4 = ("c_region", "s_region", "ptype", "ship_year")
ASIA = Probe.where("c_region = 'ASIA'")
EDGES = (3_500_000.0, 7_000_000.0)

SALES_SQL = """sales10 AS (
  SELECT l_linestatus AS linestatus, l_returnflag AS returnflag, o_orderstatus AS orderstatus, o_orderpriority AS orderpriority, c_mktsegment AS mktsegment,
    cr.r_name AS c_region, sr.r_name AS s_region, p_type AS ptype, CAST(year(l_shipdate) AS VARCHAR) AS ship_year, CAST(l_linenumber AS VARCHAR) AS linenumber,
    CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, CAST(l_quantity AS BIGINT) AS qty
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation cn ON c_nationkey = cn.n_nationkey
    JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey
    JOIN region sr ON sn.n_regionkey = sr.r_regionkey JOIN part ON l_partkey = p_partkey)"""
MEASURE_SQL = {"avg": "CAST(s AS DOUBLE) / cnt", "sum": "CAST(s AS DOUBLE)", "count": "CAST(cnt AS DOUBLE)", "max": "CAST(mx AS DOUBLE)", "min": "CAST(mn AS DOUBLE)"}


def cells_sql(dims=D4, k: int = 100, agg: str = "avg", table: str = "sales10", with_: str = SALES_SQL, measure: str = "cents", having: str = "", weight: str | None = None) -> str:
    """WITH clause that defines ``cells``: dimension texts, mask, cnt, s, mn, mx, m."""
    m = len(dims)
    named = ", ".join(f"CASE WHEN grouping({d}) = 1 THEN '*' ELSE {d} END AS {d}" for d in dims)
    mask = " + ".join(f"(1 - grouping({d})) * {1 << (m - 1 - i)}" for i, d in enumerate(dims))
    cnt, total = ("count(*)", f"sum({measure})") if weight is None else (f"CAST(sum({weight}) AS BIGINT)", f"sum({measure} * {weight})")
    return f"""WITH {with_}, raw AS (
  SELECT {named}, CAST({mask} AS INTEGER) AS mask, {cnt} AS cnt, CAST({total} AS BIGINT) AS s, min({measure}) AS mn, max({measure}) AS mx
  FROM {table} GROUP BY CUBE({", ".join(dims)})), cells AS (
  SELECT *, {MEASURE_SQL[agg]} AS m FROM raw WHERE cnt >= {k}{having})"""


def counters_sql(dims=D4) -> str:
    t = lambda c: " + ".join(f"CAST({c.format(d=d)} AS INTEGER)" for d in dims)
    return f"""{t("(g.{d} <> '*' AND p.{d} <> '*' AND g.{d} <> p.{d})")} AS s_, {t("(g.{d} <> '*' AND p.{d} = '*')")} AS a_, {t("(g.{d} = '*' AND p.{d} <> '*')")} AS b_"""


RELATION_SQL = "CASE WHEN s_ = 0 AND a_ = 0 AND b_ >= 1 THEN 'ancestor' WHEN s_ = 0 AND b_ = 0 AND a_ >= 1 THEN 'descendant' WHEN s_ = 1 AND a_ = 0 AND b_ = 0 THEN 'sibling' END"


def pairs_sql(test: str, dims=D4, k: int = 100, agg: str = "avg", probe: str = "c_region = 'ASIA'", relation: str = RELATION_SQL, only: str = "relation IS NOT NULL", value: str = "g_m / p_m", cells: str | None = None, extra: str = "", tail: str = "") -> str:
    cols = ", ".join(f"g.{d} AS g_{d}, p.{d} AS p_{d}" for d in dims)
    names = ", ".join(f"g_{d}, p_{d}" for d in dims)
    return f"""{cells or cells_sql(dims, k, agg)}, both_ AS (
  SELECT {cols}, g.cnt AS g_cnt, p.cnt AS p_cnt, g.m AS g_m, p.m AS p_m, {counters_sql(dims)}{extra}
  FROM cells g, (SELECT * FROM cells WHERE {probe}) p), tested AS (
  SELECT *, {relation} AS relation, {value} AS gradient FROM both_)
SELECT {names}, CAST(g_cnt AS BIGINT) AS g_cnt, CAST(p_cnt AS BIGINT) AS p_cnt, g_m, p_m, relation, gradient FROM tested WHERE {only} AND ({test}) {tail}"""


def d4(agg: str = "avg", bins: int = 3, edges=None) -> CubeSpec:
    return CubeSpec(D4, "cents", agg, bins=bins, edges=edges)


def mined(grad: Gradient, k: int = 100, agg: str = "avg", probe: Probe = ASIA, how=miner.mine_live_set, **options):
    """Query: pairs of the D4 workload by some search."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return how(views.sales10(spark, sf_dir), d4(agg), Significance.count(k), probe, grad, **options).pairs

    return run


def _cube(strategy: str, sig: Significance = Significance.count(100)):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cells = iceberg.iceberg_cube(views.sales10(spark, sf_dir), d4(), sig, strategy)
        return cells.select(*D4, "mask", "cnt", F.col("sum").cast("long").alias("sum"), "mn", "mx", "m")

    return run


def cube_sql(having: str = "") -> str:
    return cells_sql(having=having) + f" SELECT {', '.join(D4)}, mask, CAST(cnt AS BIGINT) AS cnt, s AS sum, mn, mx, m FROM cells"


def _probes(probe: Probe, k: int = 100):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
        got = base.enc.decode(probe_cells(base, Significance.count(k), probe))
        return got.select(*D4, "cnt", F.col("sum").cast("long").alias("sum"), "m")

    return run


def probes_sql(where: str, k: int = 100) -> str:
    return cells_sql(k=k) + f" SELECT {', '.join(D4)}, CAST(cnt AS BIGINT) AS cnt, s AS sum, m FROM cells WHERE {where}"


# --- bounds ---------------------------------------------------------------------------------------------------------------------------


def _coded_units(base: iceberg.BaseCells, rows: DataFrame) -> DataFrame:
    """Raw units of every cell of the cube: coded rows rolled up to all masks."""
    enc = base.enc
    for i, d in enumerate(enc.dims):
        side = enc.dictionary.filter(F.col("pos") == i).select(F.col("value").alias("_v"), F.col("code").alias(f"_c{i}"))
        rows = rows.join(F.broadcast(side), F.col(f"`{d}`").cast("string").eqNullSafe(F.col("_v"))).drop("_v")
    coded = rows.select("x", "w", *enc.packed([F.col(f"_c{i}") for i in range(enc.m)]), F.explode(iceberg.mask_table(enc, sorted(L.submasks(enc.full)))).alias("_m"))
    return coded.select("x", "w", *[F.col(c).bitwiseAND(F.col(f"_m.v{i}")).alias(c) for i, c in enumerate(enc.keys)])


def _topk(largest: bool, k: int = 100, weighted: bool = False):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = CubeSpec(D4, "cents", weight="qty" if weighted else None)
        df = views.sales10(spark, sf_dir)
        base = iceberg.base_cells(df, spec)
        rows = Q.base_rows(df, spec)
        got = Q.topk_average(_coded_units(base, rows), base.enc.keys, k, largest, "topk")
        return base.enc.decode(got).select(*D4, "topk")

    return run


def topk_sql(largest: bool, k: int = 100, weighted: bool = False) -> str:
    w = "qty" if weighted else "1"
    order = "DESC" if largest else "ASC"
    sets = " UNION ALL ".join("SELECT " + ", ".join(d if mask >> (3 - i) & 1 else f"'*' AS {d}" for i, d in enumerate(D4)) + f", cents AS x, CAST({w} AS BIGINT) AS w FROM sales10" for mask in range(16))
    return f"""WITH {SALES_SQL}, units AS ({sets}), run AS (
  SELECT *, sum(w) OVER (PARTITION BY {", ".join(D4)} ORDER BY x {order}, w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS run FROM units), part AS (
  SELECT *, greatest(0, least(w, {k} - (run - w))) AS take FROM run)
SELECT {", ".join(D4)}, CAST(sum(take * x) AS DOUBLE) / {k} AS topk FROM part GROUP BY {", ".join(D4)} HAVING sum(take) >= {k}"""


def topk_bin_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4(edges=EDGES))
    cells = iceberg.significant_cells(base, Significance.count(100))
    return base.enc.decode(cells).select(*D4, Q.topk_bin_bound(100, 3).alias("upper"), Q.topk_bin_bound(100, 3, largest=False).alias("lower"))


def _bin_bound_sql() -> str:
    named = ", ".join(f"CASE WHEN grouping({d}) = 1 THEN '*' ELSE {d} END AS {d}" for d in D4)
    lo, hi = (int(e) for e in EDGES)
    tests = [f"cents < {lo}", f"cents >= {lo} AND cents < {hi}", f"cents >= {hi}"]
    bins = ", ".join(f"CAST(count(*) FILTER ({t}) AS DOUBLE) AS n{j}, coalesce(CAST(sum(cents) FILTER ({t}) AS DOUBLE), 0) AS s{j}, CAST(max(cents) FILTER ({t}) AS DOUBLE) AS h{j}, CAST(min(cents) FILTER ({t}) AS DOUBLE) AS l{j}" for j, t in enumerate(tests))

    def walk(order, near, far, pick):
        out, rest = "0.0", "100.0"
        for j in order:
            out = f"({out} + CASE WHEN n{j} <= {rest} THEN s{j} WHEN {rest} > 0 THEN {pick}({rest} * {near}{j}, s{j} - (n{j} - {rest}) * {far}{j}) ELSE 0.0 END)"
            rest = f"greatest({rest} - n{j}, 0.0)"
        return f"{out} / 100.0"

    return f"""WITH {SALES_SQL}, c AS (SELECT {named}, {bins} FROM sales10 GROUP BY CUBE({", ".join(D4)}) HAVING count(*) >= 100)
SELECT {", ".join(D4)}, {walk((2, 1, 0), "h", "l", "least")} AS upper, {walk((0, 1, 2), "l", "h", "greatest")} AS lower FROM c"""


# --- geometry -------------------------------------------------------------------------------------------------------------------------


def _met(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, L.Encoding]:
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
    cells = iceberg.significant_cells(base, Significance.count(100))
    probes = probe_cells(base, Significance.count(100), ASIA)
    keys = base.enc.keys
    g = cells.select("lead", *[F.col(k).alias(f"g_{k}") for k in keys])
    p = probes.select(*[F.col(k).alias(f"p_{k}") for k in keys])
    both = base.enc.decode(base.enc.decode(g.crossJoin(F.broadcast(p)), "g_"), "p_")
    return both, base.enc


_NAMES = [f"{s}_{d}" for d in D4 for s in "gp"]


def mismatch_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    both, enc = _met(spark, sf_dir)
    c = L.counters(enc)
    return both.select(*_NAMES, c["s"].alias("solid"), c["a"].alias("star"), c["b"].alias("lacking"))


def matchable_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    both, enc = _met(spark, sf_dir)
    return both.filter(L.matchable(enc)).select(*_NAMES)


def relation_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    both, enc = _met(spark, sf_dir)
    return both.withColumn("relation", L.relation(enc)).filter("relation is not null").select(*_NAMES, "relation")


def tree_live_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    both, enc = _met(spark, sf_dir)
    return both.filter(L.tree_live(enc, F.col("lead"))).select(*_NAMES)


def _geometry_sql(select: str, where: str = "TRUE", frozen: bool = False) -> str:
    cols = ", ".join(f"g.{d} AS g_{d}, p.{d} AS p_{d}" for d in D4)
    counters = counters_sql()
    if frozen:
        lead = "CASE " + " ".join(f"WHEN g.{d} <> '*' THEN {i}" for i, d in enumerate(D4)) + " ELSE 4 END"
        t = lambda c: " + ".join(f"CAST(({lead}) <= {i} AND {c.format(d=d)} AS INTEGER)" for i, d in enumerate(D4))
        counters = f"""{t("(g.{d} <> '*' AND p.{d} <> '*' AND g.{d} <> p.{d})")} AS s_, {t("(g.{d} <> '*' AND p.{d} = '*')")} AS a_, {t("(g.{d} = '*' AND p.{d} <> '*')")} AS b_"""
    return f"""{cells_sql()}, both_ AS (SELECT {cols}, {counters} FROM cells g, (SELECT * FROM cells WHERE c_region = 'ASIA') p)
SELECT {", ".join(_NAMES)}{select} FROM both_ WHERE {where}"""


def lattice_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of the full lattice of all ten dimensions."""
    base = iceberg.base_cells(views.sales10(spark, sf_dir), CubeSpec(views.SALES_DIMS, "cents", bins=0), keep=False)
    rows = [(d, c) for d, c in zip(base.enc.dims, base.enc.cards)]
    cards = spark.createDataFrame(rows, "dim string, card long")
    return cards.withColumn("cells", F.lit(L.lattice_size(list(base.enc.cards))).cast("long"))


def dimension_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = L.order_dims(views.sales10(spark, sf_dir), list(views.SALES_DIMS))
    return spark.createDataFrame([(i + 1, d) for i, d in enumerate(order)], "place long, dim string")


_CARDS_SQL = f"WITH {SALES_SQL}, cards AS (" + " UNION ALL ".join(f"SELECT '{d}' AS dim, count(DISTINCT {d}) AS card FROM sales10" for d in views.SALES_DIMS) + ")"


# --- hyper-tree -----------------------------------------------------------------------------------------------------------------------


def _tree(spark: SparkSession, sf_dir: str) -> iceberg.BaseCells:
    return hypertree.htree(views.sales10(spark, sf_dir), d4(bins=0))


TREE = ("c_region", "s_region", "ptype", "ship_year")  #: D4 by cardinality 5, 5, 6, 7


def htree_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hypertree.htree_nodes(_tree(spark, sf_dir)).select("level", F.array_join("path", "/").alias("path"), "label", F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))


def _header(cell: dict[str, str]):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return hypertree.conditional_header(_tree(spark, sf_dir), cell).select("dim", "value", F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))

    return run


def header_sql(dims, where: str = "TRUE") -> str:
    return f"WITH {SALES_SQL} " + " UNION ALL ".join(f"SELECT '{d}' AS dim, {d} AS value, count(*) AS cnt, CAST(sum(cents) AS BIGINT) AS sum FROM sales10 WHERE {where} GROUP BY {d}" for d in dims)


def htree_headers_of_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hypertree.all_headers(_tree(spark, sf_dir), 3).select("of", "dim", "value", F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))


def htree_rollup_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = _tree(spark, sf_dir)
    cut3 = hypertree.roll_up_level(base, base.cells, 3)
    return base.enc.decode(hypertree.roll_up_level(base, cut3, 2)).select("c_region", "s_region", F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))


def htree_to_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = _tree(spark, sf_dir)
    return hypertree.htree_to_base(hypertree.htree_nodes(base), base.spec.dims, ["cnt", "sum"]).select(*TREE, F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))


def htree_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hypertree.htree_stats(_tree(spark, sf_dir))


def htree_side_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes of one level and label in the order of their queue."""
    nodes = hypertree.htree_nodes(_tree(spark, sf_dir)).filter("level > 0")
    linked = hypertree.side_links(nodes, 8).withColumn("path", F.array_join("path", "/"))
    place = F.row_number().over(Window.partitionBy("level", "label").orderBy("path"))
    return linked.select("level", "label", "path", place.alias("place"), F.col("cnt").cast("long").alias("cnt"))


def htree_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two halves of the rows as two sets of base cells, merged: the same base cells."""
    base = _tree(spark, sf_dir)
    half = base.cells.withColumn("_h", F.pmod(F.xxhash64(*base.enc.keys), F.lit(2)))
    merged = hypertree.merge_nodes(base, half.filter("_h = 0").drop("_h"), half.filter("_h = 1").drop("_h"))
    return base.enc.decode(merged).select(*TREE, F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"))


def htree_shortcut_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prefixes of two dimensions and whether some child's bound passes 6,500,000 already."""
    base = hypertree.htree(views.sales10(spark, sf_dir), d4(edges=EDGES))
    leaf = hypertree.roll_up_level(base, base.cells, 3)
    flagged = hypertree.roll_up_level(base, leaf, 2, Q.topk_bin_bound(20, 3) >= 6_500_000)
    return base.enc.decode(flagged).select("c_region", "s_region", F.col("cnt").cast("long").alias("cnt"), F.col("sum").cast("long").alias("sum"), "topk_ok", F.col("bc2").isNull().alias("bins_dropped"))


_BASE_SQL = f"WITH {SALES_SQL} SELECT {', '.join(TREE)}, count(*) AS cnt, CAST(sum(cents) AS BIGINT) AS sum FROM sales10 GROUP BY ALL"
_NODES_SQL = f"""WITH {SALES_SQL} SELECT CAST(4 - (grouping({TREE[0]}) + grouping({TREE[1]}) + grouping({TREE[2]}) + grouping({TREE[3]})) AS INTEGER) AS level,
  concat_ws('/', {", ".join(TREE)}) AS path, coalesce({TREE[3]}, {TREE[2]}, {TREE[1]}, {TREE[0]}) AS label, count(*) AS cnt, CAST(sum(cents) AS BIGINT) AS sum FROM sales10 GROUP BY ROLLUP({", ".join(TREE)})"""


# --- further cubes --------------------------------------------------------------------------------------------------------------------


def gradient_signed_measure(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec(("c_mktsegment", "c_nationkey"), "centred")
    return miner.mine_live_set(views.accounts(spark, sf_dir), spec, Significance.count(10), Probe.where("c_mktsegment = 'BUILDING'"), Gradient.ratio(">=", 1.2)).pairs


_ACCOUNTS_SQL = "accounts AS (SELECT c_mktsegment, CAST(c_nationkey AS VARCHAR) AS c_nationkey, CAST(round(c_acctbal * 100) AS BIGINT) - 450000 AS centred FROM customer)"


def gradient_weighted_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base cells as input: each row stands for its number of line items at their (rounded) mean price."""
    rows = views.sales10(spark, sf_dir).groupBy(*D4).agg(F.count("*").alias("n"), F.sum("cents").alias("total")).withColumn("price", F.floor(F.col("total") / F.col("n")).cast("long"))
    return miner.mine_live_set(rows, CubeSpec(D4, "price", weight="n"), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1)).pairs


_WEIGHTED_SQL = SALES_SQL + f", packed AS (SELECT {', '.join(D4)}, n, CAST(floor(CAST(total AS DOUBLE) / n) AS BIGINT) AS price FROM (SELECT {', '.join(D4)}, count(*) AS n, sum(cents) AS total FROM sales10 GROUP BY ALL))"


def _small_cube(view, dims, measure: str, k: int, probe: Probe, grad: Gradient):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return miner.mine_live_set(view(spark, sf_dir), CubeSpec(dims, measure), Significance.count(k), probe, grad).pairs

    return run


_EVENTS_SQL = """events4 AS (SELECT event_type, CAST(user_id % 10 AS VARCHAR) AS ub, CAST(CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS VARCHAR) AS kb,
  CAST(hour(ts) // 6 AS VARCHAR) AS hb, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"""
_DOCS_SQL = "doc_cube AS (SELECT lang, source, CAST(quality AS VARCHAR) AS quality, CAST(toxic AS VARCHAR) AS toxic, n_chars FROM documents JOIN labels USING (doc_id))"
_TALK_SQL = "talk_cube AS (SELECT role, CAST(turn AS VARCHAR) AS turn, CAST(length(text) AS BIGINT) AS n_chars FROM conversations)"


def association_confidence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mined(Gradient.ratio(">=", 0.2), agg="count", relations=["descendant"])(spark, sf_dir)


def top_gradients_per_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = mined(Gradient.ratio(">=", 1.02))(spark, sf_dir)
    return variants.top_gradients(pairs, 2, [f"p_{d}" for d in D4])


def union_of_gradients(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mined([Gradient.ratio(">=", 1.1), Gradient.ratio("<=", 0.9)])(spark, sf_dir)


def _similar_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return variants.similar_range_join(views.sales10(spark, sf_dir), d4(), Significance.count(100), ASIA, 5000).pairs


def _year_trend(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every significant sector of 2000 against the same sector of another year."""
    found = miner.mine_live_set(views.sales10(spark, sf_dir), d4(), Significance.count(100), Probe.where("ship_year = '1999'"), Gradient.ratio(">=", 1.03), relations=["sibling"], comparable=None)
    return found.pairs.filter("g_ship_year = '2000'")


def _inspect(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
        cell = {"c_region": "ASIA", "ptype": "PROMO"}
        f = {"drill": lambda: variants.drill(base, cell, "ship_year"), "roll_up": lambda: variants.roll_up_cell(base, cell, "ptype"), "mutate": lambda: variants.mutate(base, cell, "c_region")}
        return f[kind]()

    return run


def _inspect_sql(select: dict[str, str], where: str) -> str:
    cols = ", ".join(f"{select.get(d, chr(39) + '*' + chr(39))} AS {d}" for d in D4)
    return f"WITH {SALES_SQL} SELECT {cols}, count(*) AS cnt, CAST(sum(cents) AS DOUBLE) / count(*) AS m FROM sales10 WHERE {where} GROUP BY ALL"


def bound_tightness(spark: SparkSession, sf_dir: str) -> DataFrame:
    return variants.bound_tightness(views.sales10(spark, sf_dir), d4(edges=EDGES), 100)


def sparsity(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
    return variants.sparsity(base, Significance.count(100))


# --- transactions ---------------------------------------------------------------------------------------------------------------------

BASKETS_SQL = "tx AS (SELECT l_orderkey AS tid, p_brand AS item, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS price FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2)"
PROBES = [[f"Brand#{i}"] for i in range(1, 26)]  #: every brand


def tx_frequent_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return transactions.frequent_items(views.baskets(spark, sf_dir), 20).select("item", F.col("support").cast("long").alias("support"), F.col("rank").cast("long").alias("rank"))


def tx_probe_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    tx = views.baskets(spark, sf_dir)
    tree = transactions.probe_tree(tx, ["Brand#1"], transactions.frequent_items(tx, 20))
    return tree.select("path", F.col("depth").cast("long").alias("depth"), F.col("count").cast("long").alias("count"), F.col("psum").cast("long").alias("psum"))


def _tx(agg: str, theta: str, v: float, probes=PROBES, subsets: bool = False, bins: int = 0, shards: bool = False, max_items: int = 3):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        tx = views.baskets(spark, sf_dir)
        if shards:
            return transactions.mine_by_item_groups(tx, probes, 20, Gradient.ratio(theta, v), max_items=max_items)
        return transactions.mine_transactions(tx, probes, 20, Gradient.ratio(theta, v), max_items, agg, subsets, bins)

    return run


def tx_sql(agg: str, test: str, probes: list[list[str]] = PROBES) -> str:
    """Companion itemsets of one to three items by self-joins."""
    m = {"avg": "CAST(total AS DOUBLE) / support", "sum": "CAST(total AS DOUBLE)", "count": "CAST(support AS DOUBLE)"}[agg]
    parts = ", ".join(f"('{'|'.join(sorted(p))}', '{x}', {len(p)})" for p in probes for x in p)
    step = "JOIN co {y} ON {x}.probe = {y}.probe AND {x}.tid = {y}.tid AND {x}.item < {y}.item"
    return f"""WITH {BASKETS_SQL}, sales AS (
  SELECT probe, tid, sum(price) AS psale FROM tx JOIN (VALUES {parts}) q(probe, p_item, size) ON item = p_item GROUP BY probe, tid HAVING count(*) = max(size)), own AS (
  SELECT probe, {m} AS probe_m FROM (SELECT probe, count(*) AS support, sum(psale) AS total FROM sales GROUP BY probe)), good AS (
  SELECT item FROM tx GROUP BY item HAVING count(*) >= 20), co AS (
  SELECT probe, tid, psale, item FROM sales JOIN tx USING (tid) JOIN good USING (item) WHERE NOT list_contains(string_split(probe, '|'), item)), sets AS (
  SELECT probe, item AS itemset, count(*) AS support, sum(psale) AS total FROM co GROUP BY 1, 2 UNION ALL
  SELECT a.probe, a.item || '|' || b.item, count(*), sum(a.psale) FROM co a {step.format(x="a", y="b")} GROUP BY 1, 2 UNION ALL
  SELECT a.probe, a.item || '|' || b.item || '|' || c.item, count(*), sum(a.psale) FROM co a {step.format(x="a", y="b")} {step.format(x="b", y="c")} GROUP BY 1, 2)
SELECT probe, itemset, CAST(support AS BIGINT) AS support, {m} AS m, probe_m, {m} / probe_m AS gradient FROM sets JOIN own USING (probe) WHERE support >= 20 AND {m} {test} * probe_m"""


def tx_context_swap(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = transactions.compare_contexts(views.baskets(spark, sf_dir), "Brand#1", 20, Gradient.ratio(">=", 1.1))
    return got.select("base", "x", "y", F.col("x_support").cast("long").alias("x_support"), F.col("y_support").cast("long").alias("y_support"), "x_m", "y_m", "gradient")


_SWAP_SQL = f"""WITH {BASKETS_SQL}, held AS (SELECT tid, price AS psale FROM tx WHERE item = 'Brand#1'), co AS (
  SELECT item, count(*) AS n, CAST(sum(psale) AS DOUBLE) / count(*) AS m FROM tx JOIN held USING (tid) WHERE item <> 'Brand#1' GROUP BY item HAVING count(*) >= 20)
SELECT '' AS base, a.item AS x, b.item AS y, a.n AS x_support, b.n AS y_support, a.m AS x_m, b.m AS y_m, a.m / b.m AS gradient FROM co a JOIN co b ON a.item <> b.item AND a.m >= 1.1 * b.m"""


def tx_cube_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Few items as yes/no dimensions: the cube search on baskets."""
    flags = transactions.pivot_baskets(views.baskets(spark, sf_dir), ["Brand#2", "Brand#3", "Brand#4"], "Brand#1")
    return miner.mine_live_set(flags, CubeSpec(("has_0", "has_1", "has_2"), "psale"), Significance.count(20), Probe.of(has_0=ALL, has_1=ALL, has_2=ALL), Gradient.ratio(">=", 1.0)).pairs


_FLAGS_SQL = f"""{BASKETS_SQL}, flags AS (SELECT CAST(max(CAST(t.item = 'Brand#2' AS INTEGER)) AS VARCHAR) AS has_0, CAST(max(CAST(t.item = 'Brand#3' AS INTEGER)) AS VARCHAR) AS has_1,
  CAST(max(CAST(t.item = 'Brand#4' AS INTEGER)) AS VARCHAR) AS has_2, h.price AS psale FROM tx t JOIN (SELECT * FROM tx WHERE item = 'Brand#1') h ON t.tid = h.tid GROUP BY t.tid, h.price)"""


def tx_count_reference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supports of frequent pairs by the library's pattern growth."""
    tx = views.baskets(spark, sf_dir)
    return transactions.count_reference(tx, 300).filter(F.size(F.split("itemset", "\\|")) == 2)


# --- costs, generator, streams --------------------------------------------------------------------------------------------------------


def _stats(spark: SparkSession, sf_dir: str) -> miner.MineResult:
    return miner.mine_live_set(views.sales10(spark, sf_dir), d4(), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1))


def cost_cells_explored(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stats(spark, sf_dir).stats


def cost_rp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Visits of the per-probe search, with repeats, against those of the set search."""
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
    args = (base, d4(), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1))
    a, b = miner.mine_live_set(*args), baselines.mine_per_probe(*args, mode="batched")
    rows = [("set", a.cells_explored), ("per_probe", b.cells_explored)]
    return spark.createDataFrame(rows, "search string, cells long").withColumn("rp", F.lit(b.cells_explored / a.cells_explored))


def cost_live_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stats(spark, sf_dir).stats.select("level", "live_total", "dropped_gradient", "dropped_dimension", (F.col("live_total") / F.greatest("cells_visited", F.lit(1))).alias("mean_live"))


def cost_speedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = variants.cost_comparison(views.sales10(spark, sf_dir), d4(), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1))
    return spark.createDataFrame([(k, float(v)) for k, v in got.items()], "measure string, value double")


def cost_pairs_by_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mined(Gradient.ratio(">=", 1.1), k=10)(spark, sf_dir).groupBy("relation").agg(F.count("*").alias("pairs"))


def cost_exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision and recall of the set search against the whole cube."""
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
    args = (base, d4(), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1))
    return variants.exactness(miner.mine_live_set(*args).coded, baselines.mine_materialized(*args).coded)


def cost_resources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shuffle, spill, CPU and task memory of the set search and of the whole cube."""
    base = iceberg.base_cells(views.sales10(spark, sf_dir), d4())
    args = (base, d4(), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1))
    rows = []
    for name, run in (("set", miner.mine_live_set), ("materialized", baselines.mine_materialized)):
        rows += [(name, k, int(v)) for k, v in variants.cost_resources(spark, lambda run=run: run(*args)).items()]
    return spark.createDataFrame(rows, "search string, measure string, value long")


def _sweep(name: str, values: tuple | None = None, searches: tuple = ("set", "per_probe_loop"), dims: int = 10):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        from . import experiments

        table, spec = experiments.generated(spark, dims)
        return experiments.run_sweep(spark, name, table, spec, values, searches)

    return run


def sample_quick_look(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A first look at a tenth of the rows."""
    return variants.quick_look(views.sales10(spark, sf_dir), d4(), 100, ASIA, Gradient.ratio(">=", 1.1), 0.1).pairs


def generator_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Profile of ten dimensions and a measure: rows, distinct values and range, over the given sales."""
    g = views.sales10(spark, sf_dir)
    return g.agg(F.count("*").alias("rows"), *[F.countDistinct(x).alias(f"card{i}") for i, x in enumerate(views.SALES_DIMS, 1)], F.min("cents").alias("low"), F.max("cents").alias("high"))


def generator_gradient(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The set search on the evaluation's table: 10,000 generated rows of ten dimensions, 50 probes."""
    g = datagen.generate_cells(spark, 10_000)
    return miner.mine_live_set(g, CubeSpec(tuple(f"d{i}" for i in range(1, 11)), "measure"), Significance.count(10), Probe.where("true").limit(50), Gradient.ratio(">=", 1.2)).pairs


def stream_window_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Batch twin of the streamed window cells (tests run the stream and compare)."""
    e = views.load(spark, sf_dir, "events", ["ts", "event_type", "value"]).withColumn("ts", F.col("ts").cast("timestamp"))
    return windows.window_cells(e).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "cnt", "sum", "mn", "mx")


def stream_window_gradient(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = views.load(spark, sf_dir, "events", ["ts", "event_type", "value"]).withColumn("ts", F.col("ts").cast("timestamp"))
    got = windows.window_gradients(windows.window_cells(e), Gradient.ratio(">=", 1.1))
    stamp = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)
    return got.select("event_type", stamp("start"), stamp("p_start"), "cnt", "m", "p_m", "gradient")


_WINDOWS_SQL = """w AS (SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS cnt, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS sum,
  min(CAST(round(value * 100) AS BIGINT)) AS mn, max(CAST(round(value * 100) AS BIGINT)) AS mx FROM events GROUP BY 1, 2)"""

_GE = "g_m >= 1.1 * p_m"
_SUM = "{g} >= {v} * {p}"
_W7 = ("ship_year", "c_region", "mktsegment", "ptype")


def _w7(relations=None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return miner.mine_live_set(views.sales10(spark, sf_dir), CubeSpec(_W7, "cents"), Significance.count(10), Probe.of(c_region="ASIA", mktsegment="BUILDING", ptype=ANY, ship_year=ANY), Gradient.ratio(">=", 1.1), relations=relations).pairs

    return run


def _share_sql(side: str) -> str:
    """Product of marginal shares of a cell's values."""
    return " * ".join(f"(CASE WHEN {side}.{d} = '*' THEN 1.0 ELSE (SELECT CAST(count(*) AS DOUBLE) FROM sales10 x WHERE x.{d} = {side}.{d}) / (SELECT count(*) FROM sales10) END)" for d in D4)


EXPECTED_COUNT_CELLS = cells_sql(agg="count") + ", shares AS (" + " UNION ALL ".join(f"SELECT '{d}' AS dim, {d} AS value, CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM sales10) AS share FROM sales10 GROUP BY {d}" for d in D4) + ")"


def _expected_count_sql() -> str:
    share = lambda side: " * ".join(["1.0", *[f"coalesce((SELECT share FROM shares WHERE dim = '{d}' AND value = {side}.{d}), 1.0)" for d in D4]])
    extra = f", {share('g')} AS g_share, {share('p')} AS p_share"
    e = "(p_m * g_share / p_share)"
    return pairs_sql(f"g_m >= {e} * 1.1", value=f"g_m / {e}", cells=EXPECTED_COUNT_CELLS, extra=extra)


_ANC, _DESC, _SIB = (f"relation = '{r}'" for r in L.RELATIONS)
_MUT2 = "CASE WHEN a_ = 0 AND b_ = 0 AND s_ = 2 THEN 'mutation' END"
_CUSTOM = "g_c_region = p_c_region AND g_ship_year = p_ship_year AND g_ship_year <> '*'"
_WITHIN = Probe.of(c_region="ASIA", s_region=ALL, ptype=ALL, ship_year=ANY)

#: name -> (query, SQL twin or None)
METHODS: dict[str, tuple] = {
    "iceberg_cube_oneshot": (_cube("cube"), cube_sql()),
    "iceberg_cube_levelwise": (_cube("levelwise"), cube_sql()),
    "iceberg_cube_hypertree": (_cube("hypertree"), cube_sql()),
    "iceberg_cube_grouping_sets": (_cube("grouping_sets"), cube_sql()),
    "iceberg_sum": (_cube("levelwise", Significance.count(100) & Significance.sum(2_000_000_000)), cube_sql(" AND s >= 2000000000")),
    "iceberg_avg_weak": (_cube("levelwise", Significance.avg(5_300_000, 100)), cube_sql(" AND CAST(s AS DOUBLE) / cnt >= 5300000")),
    "iceberg_max": (_cube("levelwise", Significance.count(100) & Significance.max(10_450_000)), cube_sql(" AND mx >= 10450000")),
    "iceberg_min": (_cube("levelwise", Significance.count(100) & Significance.min(95_000)), cube_sql(" AND mn <= 95000")),
    "probe_cells_any": (_probes(Probe.of(c_region="ASIA", s_region=ANY, ptype=ANY, ship_year=ANY)), probes_sql("c_region = 'ASIA'")),
    "probe_cells_all": (_probes(Probe.of(c_region="ASIA", s_region=ALL, ptype=ALL, ship_year=ANY)), probes_sql("c_region = 'ASIA' AND s_region = '*' AND ptype = '*'")),
    "probe_cells_measure": (_probes(Probe.where("c_region = 'ASIA' AND m > 5250000")), probes_sql("c_region = 'ASIA' AND m > 5250000")),
    "topk_avg_exact": (_topk(True), topk_sql(True)),
    "bottomk_avg_exact": (_topk(False), topk_sql(False)),
    "topk_avg_weighted": (_topk(True, 1000, True), topk_sql(True, 1000, True)),
    "topk_bin_bound": (topk_bin_bound, _bin_bound_sql()),
    "bound_tightness": (bound_tightness, None),
    "gradient_ratio_ge": (mined(Gradient.ratio(">=", 1.1)), pairs_sql(_GE)),
    "gradient_ratio_gt": (mined(Gradient.ratio(">", 1.1)), pairs_sql("g_m > 1.1 * p_m")),
    "gradient_ratio_le": (mined(Gradient.ratio("<=", 0.9)), pairs_sql("g_m <= 0.9 * p_m")),
    "gradient_ratio_lt": (mined(Gradient.ratio("<", 0.9)), pairs_sql("g_m < 0.9 * p_m")),
    "gradient_per_probe": (mined(Gradient.ratio(">=", 1.1), how=partial(baselines.mine_per_probe, mode="loop")), pairs_sql(_GE)),
    "gradient_per_probe_batched": (mined(Gradient.ratio(">=", 1.1), how=partial(baselines.mine_per_probe, mode="batched")), pairs_sql(_GE)),
    "gradient_directed": (mined(Gradient.ratio(">=", 1.1), how=baselines.mine_directed), pairs_sql(_GE)),
    "gradient_materialized": (mined(Gradient.ratio(">=", 1.1), how=baselines.mine_materialized), pairs_sql(_GE)),
    "gradient_ablate_nogradient": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(gradient=False)), pairs_sql(_GE)),
    "gradient_ablate_nodimension": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(dimension=False)), pairs_sql(_GE)),
    "gradient_ablate_notree": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(tree=False)), pairs_sql(_GE)),
    "gradient_ablate_setwide_only": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(setwide=True)), pairs_sql(_GE)),
    "gradient_ablate_nobins": (lambda spark, d: miner.mine_live_set(views.sales10(spark, d), d4(bins=0), Significance.count(100), ASIA, Gradient.ratio(">=", 1.1)).pairs, pairs_sql(_GE)),
    "gradient_ablate_exact_bound": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(exact_bound=True)), pairs_sql(_GE)),
    "gradient_live_array": (mined(Gradient.ratio(">=", 1.1), layout="array"), pairs_sql(_GE)),
    "gradient_live_bitmap": (mined(Gradient.ratio(">=", 1.1), layout="bitmap"), pairs_sql(_GE)),
    "gradient_hypertree": (mined(Gradient.ratio(">=", 1.1), strategy="hypertree"), pairs_sql(_GE)),
    "gradient_levels": (mined(Gradient.ratio(">=", 1.1), strategy="levels"), pairs_sql(_GE)),
    "gradient_levels_then_branches": (mined(Gradient.ratio(">=", 1.1), ship_rows=250), pairs_sql(_GE)),
    "gradient_ablate_nothreshold": (mined(Gradient.ratio(">=", 1.1), prune=PruneFlags(threshold=False)), pairs_sql(_GE)),
    "gradient_upward_rule": (mined(Gradient.ratio("<=", 20), agg="count", how=baselines.mine_upward), pairs_sql("g_m <= 20.0 * p_m", agg="count", only=_ANC)),
    "gradient_quantile_bins": (mined(Gradient.ratio(">=", 1.1), edge_kind="quantile"), pairs_sql(_GE)),
    "gradient_ancestors": (mined(Gradient.ratio(">=", 1.1), k=10, relations=["ancestor"]), pairs_sql(_GE, k=10, only=_ANC)),
    "gradient_descendants": (mined(Gradient.ratio(">=", 1.1), k=10, relations=["specialisation"]), pairs_sql(_GE, k=10, only=_DESC)),
    "gradient_siblings": (mined(Gradient.ratio(">=", 1.1), k=10, relations=["sibling"]), pairs_sql(_GE, k=10, only=_SIB)),
    "gradient_mutation2": (mined(Gradient.ratio(">=", 1.1), mutation_arity=2), pairs_sql(_GE, relation=_MUT2)),
    "gradient_custom": (mined(Gradient.ratio(">=", 1.05), comparable=_CUSTOM), pairs_sql("g_m >= 1.05 * p_m", relation=f"CASE WHEN {_CUSTOM} THEN 'custom' END")),
    "gradient_within_dims": (mined(Gradient.ratio(">=", 1.0), probe=_WITHIN, within_dims=["c_region", "ship_year"]), pairs_sql("g_m >= 1.0 * p_m AND g_s_region = '*' AND g_ptype = '*'", probe="c_region = 'ASIA' AND s_region = '*' AND ptype = '*'")),
    "gradient_interval": (mined(Gradient.interval(1.05, 1.15)), pairs_sql("g_m >= 1.05 * p_m AND g_m <= 1.15 * p_m")),
    "gradient_interval_lower_only": (mined(Gradient.interval(1.05, 1.15, prune="lower")), pairs_sql("g_m >= 1.05 * p_m AND g_m <= 1.15 * p_m")),
    "gradient_interval_upper_only": (mined(Gradient.interval(1.05, 1.15, prune="upper")), pairs_sql("g_m >= 1.05 * p_m AND g_m <= 1.15 * p_m")),
    "gradient_difference": (mined(Gradient.difference(">=", 40_000)), pairs_sql("g_m >= p_m + 40000.0", value="g_m - p_m")),
    "gradient_difference_le": (mined(Gradient.difference("<=", -400_000)), pairs_sql("g_m <= p_m + -400000.0", value="g_m - p_m")),
    "gradient_similar_abs": (mined(Gradient.similar_abs(5000)), pairs_sql("g_m >= p_m + -5000.0 AND g_m <= p_m + 5000.0", value="g_m - p_m")),
    "gradient_similar_rel": (mined(Gradient.similar_rel(0.001)), pairs_sql("g_m >= 0.999 * p_m AND g_m <= 1.001 * p_m")),
    "gradient_similar_range": (_similar_range, pairs_sql("g_m >= p_m + -5000.0 AND g_m <= p_m + 5000.0", value="g_m - p_m")),
    "gradient_similar_where": (mined(Gradient.similar_rel(0.001).and_where("g_cnt < p_cnt AND g_ship_year = '2000'")), pairs_sql("g_m >= 0.999 * p_m AND g_m <= 1.001 * p_m AND g_cnt < p_cnt AND g_ship_year = '2000'")),
    "gradient_sum": (mined(Gradient.ratio(">=", 1.3), agg="sum", relations=["sibling"]), pairs_sql("g_m >= 1.3 * p_m", agg="sum", only=_SIB)),
    "gradient_count": (mined(Gradient.ratio(">=", 1.3), agg="count", relations=["sibling"]), pairs_sql("g_m >= 1.3 * p_m", agg="count", only=_SIB)),
    "gradient_max": (mined(Gradient.ratio(">=", 1.01), agg="max"), pairs_sql("g_m >= 1.01 * p_m", agg="max")),
    "gradient_min": (mined(Gradient.ratio("<=", 0.5), agg="min"), pairs_sql("g_m <= 0.5 * p_m", agg="min")),
    "gradient_size_band": (mined(Gradient.ratio(">=", 1.1).with_size_band(0.2), agg="sum"), pairs_sql("g_m >= 1.1 * p_m AND g_cnt >= 0.8 * p_cnt AND g_cnt <= 1.2 * p_cnt", agg="sum")),
    "gradient_expected_sum": (mined(Gradient.vs_expected(">=", 1.05), agg="sum"), pairs_sql("g_m >= (p_m * g_cnt / p_cnt) * 1.05", agg="sum", value="g_m / (p_m * g_cnt / p_cnt)")),
    "gradient_expected_count": (mined(Gradient.vs_expected(">=", 1.1), agg="count"), _expected_count_sql()),
    "gradient_signed_measure": (gradient_signed_measure, pairs_sql("CASE WHEN p_m > 0 THEN g_m >= p_m * 1.2 WHEN p_m < 0 THEN g_m <= p_m * 1.2 ELSE FALSE END", dims=("c_mktsegment", "c_nationkey"), probe="c_mktsegment = 'BUILDING'", cells=cells_sql(("c_mktsegment", "c_nationkey"), 10, table="accounts", with_=_ACCOUNTS_SQL, measure="centred"))),
    "gradient_weighted_base": (gradient_weighted_base, pairs_sql(_GE, cells=cells_sql(table="packed", with_=_WEIGHTED_SQL, measure="price", weight="n"))),
    "gradient_region_segment": (_w7(), pairs_sql(_GE, dims=_W7, k=10, probe="c_region = 'ASIA' AND mktsegment = 'BUILDING'")),
    "gradient_region_segment_siblings": (_w7(["mutation"]), pairs_sql(_GE, dims=_W7, k=10, probe="c_region = 'ASIA' AND mktsegment = 'BUILDING'", only=_SIB)),
    "gradient_year_trend": (_year_trend, pairs_sql("g_m >= 1.03 * p_m AND g_ship_year = '2000'", probe="ship_year = '1999'", only=_SIB)),
    "gradient_events": (_small_cube(views.events4, ("event_type", "ub", "kb", "hb"), "cents", 30, Probe.where("event_type = 'purchase'"), Gradient.ratio(">=", 1.2)), pairs_sql("g_m >= 1.2 * p_m", dims=("event_type", "ub", "kb", "hb"), probe="event_type = 'purchase'", cells=cells_sql(("event_type", "ub", "kb", "hb"), 30, table="events4", with_=_EVENTS_SQL))),
    "gradient_documents": (_small_cube(views.doc_cube, ("lang", "source", "quality", "toxic"), "n_chars", 5, Probe.where("lang = 'en'"), Gradient.ratio(">=", 1.5)), pairs_sql("g_m >= 1.5 * p_m", dims=("lang", "source", "quality", "toxic"), probe="lang = 'en'", cells=cells_sql(("lang", "source", "quality", "toxic"), 5, table="doc_cube", with_=_DOCS_SQL, measure="n_chars"))),
    "gradient_conversations": (_small_cube(views.talk_cube, ("role", "turn"), "n_chars", 5, Probe.where("role = 'user'"), Gradient.ratio(">=", 1.1)), pairs_sql(_GE, dims=("role", "turn"), probe="role = 'user'", cells=cells_sql(("role", "turn"), 5, table="talk_cube", with_=_TALK_SQL, measure="n_chars"))),
    "gradient_union": (lambda spark, d: union_of_gradients(spark, d).drop("passed"), pairs_sql("g_m >= 1.1 * p_m OR g_m <= 0.9 * p_m")),
    "association_confidence": (association_confidence, pairs_sql("g_m >= 0.2 * p_m", agg="count", only=_DESC)),
    "top_gradients_per_probe": (top_gradients_per_probe, f"SELECT *, CAST(row_number() OVER (PARTITION BY {', '.join('p_' + d for d in D4)} ORDER BY gradient DESC, {', '.join('g_' + d for d in D4)}) AS INTEGER) AS rank FROM ({pairs_sql('g_m >= 1.02 * p_m')}) QUALIFY rank <= 2"),
    "cell_drill": (_inspect("drill"), _inspect_sql({"c_region": "c_region", "ptype": "ptype", "ship_year": "ship_year"}, "c_region = 'ASIA' AND ptype = 'PROMO'")),
    "cell_roll_up": (_inspect("roll_up"), _inspect_sql({"c_region": "c_region"}, "c_region = 'ASIA'")),
    "cell_mutate": (_inspect("mutate"), _inspect_sql({"c_region": "c_region", "ptype": "ptype"}, "c_region <> 'ASIA' AND ptype = 'PROMO'")),
    "htree_nodes": (htree_nodes, _NODES_SQL),
    "htree_header": (_header({}), header_sql(TREE)),
    "htree_conditional_header": (_header({"ship_year": "2000"}), header_sql(TREE[:3], "ship_year = '2000'")),
    "htree_headers_of_level": (htree_headers_of_level, f"WITH {SALES_SQL} " + " UNION ALL ".join(f"SELECT ship_year AS of, '{d}' AS dim, {d} AS value, count(*) AS cnt, CAST(sum(cents) AS BIGINT) AS sum FROM sales10 GROUP BY ship_year, {d}" for d in TREE[:3])),
    "htree_rollup_level": (htree_rollup_level, f"WITH {SALES_SQL} SELECT c_region, s_region, count(*) AS cnt, CAST(sum(cents) AS BIGINT) AS sum FROM sales10 GROUP BY ALL"),
    "htree_side_links": (htree_side_links, f"SELECT level, label, path, CAST(row_number() OVER (PARTITION BY level, label ORDER BY path) AS INTEGER) AS place, cnt FROM ({_NODES_SQL}) WHERE level > 0"),
    "htree_shortcut_flag": (htree_shortcut_flag, None),
    "htree_to_base": (htree_to_base, _BASE_SQL),
    "htree_insert": (htree_insert, _BASE_SQL),
    "htree_compression": (htree_compression, f"WITH {SALES_SQL}, n AS (SELECT 4 - (grouping({TREE[0]}) + grouping({TREE[1]}) + grouping({TREE[2]}) + grouping({TREE[3]})) AS level FROM sales10 GROUP BY ROLLUP({', '.join(TREE)})) SELECT count(*) FILTER (level > 0) AS nodes, count(*) FILTER (level = 4) AS leaves, (SELECT count(DISTINCT c_region) + count(DISTINCT s_region) + count(DISTINCT ptype) + count(DISTINCT ship_year) FROM sales10) AS header_rows, count(*) FILTER (level > 0) / CAST(count(*) FILTER (level = 4) * 4 AS DOUBLE) AS compression FROM n"),
    "lattice_size": (lattice_size, _CARDS_SQL + ", size AS (SELECT " + " * ".join(f"(SELECT card + 1 FROM cards WHERE dim = '{d}')" for d in views.SALES_DIMS) + " AS cells) SELECT dim, card, cells FROM cards, size"),
    "dimension_order": (dimension_order, _CARDS_SQL + " SELECT row_number() OVER (ORDER BY card, dim) AS place, dim FROM cards"),
    "mismatch_counts": (mismatch_counts, _geometry_sql(", s_ AS solid, a_ AS star, b_ AS lacking")),
    "matchable_pairs": (matchable_pairs, _geometry_sql("", "s_ = 0 OR (s_ = 1 AND a_ = 0)")),
    "relation_pairs": (relation_pairs, _geometry_sql(f", {RELATION_SQL} AS relation", f"({RELATION_SQL}) IS NOT NULL")),
    "tree_live_pairs": (tree_live_pairs, _geometry_sql("", "(s_ = 0 AND (a_ = 0 OR b_ = 0)) OR (s_ = 1 AND a_ = 0 AND b_ = 0)", frozen=True)),
    "sparsity": (sparsity, cells_sql() + f", b AS (SELECT count(*) AS n FROM (SELECT DISTINCT {', '.join(D4)} FROM sales10)) SELECT CAST((SELECT (count(DISTINCT c_region) + 1) * (count(DISTINCT s_region) + 1) * (count(DISTINCT ptype) + 1) * (count(DISTINCT ship_year) + 1) FROM sales10) AS VARCHAR) AS lattice_cells, count(*) AS significant_cells, (SELECT n FROM b) AS base_cells FROM cells"),
    "tx_frequent_items": (tx_frequent_items, f"WITH {BASKETS_SQL} SELECT item, count(*) AS support, row_number() OVER (ORDER BY count(*) DESC, item) AS rank FROM tx GROUP BY item HAVING count(*) >= 20"),
    "tx_probe_tree": (tx_probe_tree, f"""WITH {BASKETS_SQL}, f AS (SELECT item, row_number() OVER (ORDER BY count(*) DESC, item) AS rank FROM tx GROUP BY item HAVING count(*) >= 20), h AS (SELECT tid, price AS psale FROM tx WHERE item = 'Brand#1'),
  o AS (SELECT tid, psale, item, rank, row_number() OVER (PARTITION BY tid ORDER BY rank) AS pos, string_agg(item, '|') OVER (PARTITION BY tid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS path FROM tx JOIN h USING (tid) JOIN f USING (item) WHERE item <> 'Brand#1')
SELECT path, pos AS depth, count(*) AS count, CAST(sum(psale) AS BIGINT) AS psum FROM o GROUP BY 1, 2"""),
    "tx_itemsets_avg": (_tx("avg", ">=", 1.05), tx_sql("avg", ">= 1.05")),
    "tx_itemsets_avg_bins": (_tx("avg", ">=", 1.05, bins=3), tx_sql("avg", ">= 1.05")),
    "tx_itemsets_avg_shards": (_tx("avg", ">=", 1.05, shards=True), tx_sql("avg", ">= 1.05")),
    "tx_itemsets_sum": (_tx("sum", ">=", 0.15), tx_sql("sum", ">= 0.15")),
    "tx_itemsets_count": (_tx("count", ">=", 0.15), tx_sql("count", ">= 0.15")),
    "tx_pair_probe": (_tx("avg", ">=", 1.02, [["Brand#2", "Brand#1"]]), tx_sql("avg", ">= 1.02", [["Brand#1", "Brand#2"]])),
    "tx_subset_probes": (_tx("avg", ">=", 1.02, [["Brand#2", "Brand#1"]], subsets=True), tx_sql("avg", ">= 1.02", [["Brand#1"], ["Brand#2"], ["Brand#1", "Brand#2"]])),
    "tx_context_swap": (tx_context_swap, _SWAP_SQL),
    "tx_cube_view": (tx_cube_view, pairs_sql("g_m >= 1.0 * p_m", dims=("has_0", "has_1", "has_2"), probe="has_0 = '*' AND has_1 = '*' AND has_2 = '*'", cells=cells_sql(("has_0", "has_1", "has_2"), 20, table="flags", with_=_FLAGS_SQL, measure="psale"))),
    "tx_count_reference": (tx_count_reference, f"WITH {BASKETS_SQL} SELECT a.item || '|' || b.item AS itemset, count(*) AS support FROM tx a JOIN tx b ON a.tid = b.tid AND a.item < b.item GROUP BY 1 HAVING count(*) >= 300"),
    "cost_cells_explored": (cost_cells_explored, None),
    "cost_rp": (cost_rp, None),
    "cost_live_sizes": (cost_live_sizes, None),
    "cost_speedup": (cost_speedup, None),
    "cost_pairs_by_relation": (cost_pairs_by_relation, f"SELECT relation, count(*) AS pairs FROM ({pairs_sql(_GE, k=10)}) GROUP BY relation"),
    "cost_exactness": (cost_exactness, f"SELECT CAST(1.0 AS DOUBLE) AS precision, CAST(1.0 AS DOUBLE) AS recall, count(*) AS pairs FROM ({pairs_sql(_GE)})"),
    "cost_resources": (cost_resources, None),
    "sample_quick_look": (sample_quick_look, None),
    # the evaluation at its own ten dimensions: all settings are in experiments.SWEEPS, a query runs the ends and the middle
    "sweep_probes": (_sweep("probes", (1, 50, 1000)), None),
    "sweep_significance": (_sweep("significance", (10, 100, 1000)), None),
    "sweep_gradient": (_sweep("gradient", (1.1, 1.4, 3.0)), None),
    "sweep_tuples": (_sweep("tuples", (5_000, 20_000)), None),
    "generator_profile": (generator_profile, None),
    "generator_gradient": (generator_gradient, None),
    "stream_window_cells": (stream_window_cells, f"WITH {_WINDOWS_SQL} SELECT start, event_type, cnt, sum, mn, mx FROM w"),
    "stream_window_gradient": (stream_window_gradient, f"""WITH {_WINDOWS_SQL}, x AS (SELECT event_type, start, cnt, CAST(sum AS DOUBLE) / cnt AS m, lag(start) OVER o AS p_start, lag(CAST(sum AS DOUBLE) / cnt) OVER o AS p_m FROM w WINDOW o AS (PARTITION BY event_type ORDER BY start))
SELECT event_type, start, p_start, cnt, m, p_m, m / p_m AS gradient FROM x WHERE m >= 1.1 * p_m"""),
}

#: Searches that grow every level by jobs of their own take longest; they come after the others.
for _name in ("gradient_levels_then_branches", "gradient_levels", "gradient_live_array", "gradient_live_bitmap"):
    METHODS[_name] = METHODS.pop(_name)
