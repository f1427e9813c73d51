"""Registered queries over the given tables, and their SQL where another engine can express them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bracket.functions.codes import float_code, float_digits, float_ranges, float_spec
from bracket.model import CubeSpec
from bracket.operators import baselines, pages, regions, update
from bracket.operators.answer import answer
from bracket.operators.cells import build_cells
from bracket.operators.maintain import Store
from bracket.operators.refine import exact, examined, first_round, trace
from bracket.operators.summary import aggregate, exact_holistic
from bracket.operators.tree import SummaryTree, build_tree, edges, tree_stats
from bracket.plans import oracle
from bracket.plans.boxes import box_from_predicate, box_mix, boxes_of, kind_sql, random_boxes
from bracket.session import shared_path, written
from bracket.sources.cubes import CUBES, TOY_BOX, TOY_CELLS, TOY_SPEC, Cube, table, toy_cells
from bracket.streaming import updates as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
BOXES, SEED = 200, 1


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def stored(cube: Cube, spark: SparkSession, sf_dir: str, **how: object) -> SummaryTree:
    """A cube's tree, its cells and nodes written once: every use reads them instead of building them again."""
    return build_tree(written(cube.cells(spark, sf_dir), "cells"), cube.spec, **how).stored()


def node_columns(tree: SummaryTree) -> DataFrame:
    """Nodes as registered: sums as bigints, squares as doubles."""
    kinds = {"pos": "long", "neg": "long", "q": "double"}
    return tree.nodes.select(*[F.col(c).cast(kinds[c]).alias(c) if c in kinds else F.col(c) for c in tree.nodes.columns])


# Cells, nodes, edges ------------------------------------------------------------------------------

for _name, _cube in CUBES.items():
    if _name not in ("orders_calendar", "orders_days"):
        add(f"cells_{_name}", lambda s, d, c=_cube: c.cells(s, d).select("z", *c.spec.codes, "item_cnt", "val"), oracle.cells_sql(_cube))
        add(f"nodes_{_name}", lambda s, d, c=_cube: node_columns(c.tree(s, d)), oracle.nodes_sql(_cube))
        add(
            f"node_stats_{_name}",
            lambda s, d, c=_cube: tree_stats(c.tree(s, d)),
            f"SELECT level, count(*) AS nodes, sum(n_children)::BIGINT AS children, sum(c)::BIGINT AS cells FROM ({oracle.nodes_sql(_cube)}) GROUP BY level UNION ALL SELECT {_cube.spec.levels}, count(*), 0, count(*) FROM ({oracle.cells_sql(_cube)})",
        )

ACCT, DENSE, SPARSE, SKEW, EVENTS, ORDERS = (CUBES[k] for k in ("acct3", "dense16", "sparse10", "skew11", "events4", "orders3"))

for _method in ("rollup", "cascade"):
    add(f"nodes_acct3_{_method}", lambda s, d, m=_method: node_columns(ACCT.tree(s, d, method=m)), oracle.nodes_sql(ACCT))
add("edges_acct3", lambda s, d: edges(ACCT.tree(s, d)), f"WITH {oracle.tree_ctes(ACCT)} SELECT level, key, parent_level, parent_key FROM items WHERE parent_level >= 0")
add(
    "fill_ratio",
    lambda s, d: SPARSE.cells(s, d).agg(F.count("*").alias("cells")).select("cells", (F.col("cells") / F.lit(float(SPARSE.spec.domain_product))).alias("fill")),
    f"SELECT count(*) AS cells, count(*)::DOUBLE / {float(SPARSE.spec.domain_product)!r}::DOUBLE AS fill FROM ({oracle.cells_sql(SPARSE)})",
)

for _splitter, _spec in (("cyclic", replace(ACCT.spec, splitter="cyclic")), ("bottom", replace(ACCT.spec, align="bottom"))):
    _c = replace(ACCT, spec=_spec)
    add(f"nodes_acct3_{_splitter}", lambda s, d, c=_c: node_columns(c.tree(s, d)), oracle.nodes_sql(_c))

# Boxes and brackets -------------------------------------------------------------------------------


def boxes_plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return random_boxes(spark, SKEW.spec, 2000, SEED)


add("boxes_random", boxes_plain, oracle.boxes_sql(SKEW, 2000, SEED).replace("blo_", "lo_").replace("bhi_", "hi_"))
add("box_mix", lambda s, d: box_mix(s, SKEW.spec, 30_000, SEED), f"SELECT kind, count(*) AS ranges FROM (SELECT unnest([{', '.join(kind_sql(SKEW.spec, SEED))}]) AS kind FROM range(30000) t(qid)) GROUP BY kind")


def digits(x: Column) -> Column:
    """Seven digits of a double; the factor takes short decimals off the edges of rounding, which engines treat differently."""
    return F.when(x.isNotNull(), F.format_string("%.6e", x * oracle.OFF_EDGE))


def bracket_columns(brackets: DataFrame, name: str) -> DataFrame:
    flags = ["may_be_empty", "is_exact", "nodes_seen"]
    if name in ("count", "sum"):
        return brackets.select("qid", "round", F.col("lower").cast("long").alias("lower"), "estimate", F.col("upper").cast("long").alias("upper"), *flags)
    ends = [digits(F.col(c)).alias(c) if name in ("var", "var_tight", "stddev", "avg_tight") else F.col(c) for c in ("lower", "upper")]
    return brackets.select("qid", "round", *ends, *flags)


def traced(cube: Cube, name: str, method: str = "auto", n: int = BOXES) -> Query:
    return lambda s, d: bracket_columns(trace(stored(cube, s, d), random_boxes(s, cube.spec, n, SEED), aggregate(name), method), name)


for _agg in ("count", "sum", "avg", "avg_item", "avg_extremes", "max", "min", "var", "stddev"):
    add(f"trace_{_agg}", traced(ACCT, _agg), oracle.trace_sql(ACCT, _agg, BOXES, SEED))
add("trace_sum_dense16", traced(DENSE, "sum", n=60), oracle.trace_sql(DENSE, "sum", 60, SEED))
add("trace_count_sparse10", traced(SPARSE, "count", n=40), oracle.trace_sql(SPARSE, "count", 40, SEED))
add("trace_sum_orders3", traced(ORDERS, "sum", n=100), oracle.trace_sql(ORDERS, "sum", 100, SEED))
add("trace_count_events4", traced(EVENTS, "count", n=100), oracle.trace_sql(EVENTS, "count", 100, SEED))
add("trace_count_descend", traced(ACCT, "count", "descend"), oracle.trace_sql(ACCT, "count", BOXES, SEED))
for _agg in ("avg_tight", "var_tight"):
    add(f"trace_{_agg}", traced(ACCT, _agg), oracle.trace_sql(ACCT, _agg, BOXES, SEED))
add("trace_sum_clusters4", traced(CUBES["clusters4"], "sum", n=40), oracle.trace_sql(CUBES["clusters4"], "sum", 40, SEED))
add("toy_trace", lambda s, d: bracket_columns(trace(build_tree(toy_cells(s), TOY_SPEC), boxes_of(s, TOY_SPEC, [TOY_BOX]), aggregate("count")), "count"), "SELECT * FROM (VALUES (0::BIGINT, 0, 0::BIGINT, 9.375::DOUBLE, 25::BIGINT, true, false, 1::BIGINT), (0, 1, 8, 10.5, 13, false, false, 3), (0, 2, 12, 12.0, 12, false, true, 5)) t(qid, round, lower, estimate, upper, may_be_empty, is_exact, nodes_seen)")


def exactly(cube: Cube, name: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        out = exact(cube.cells(s, d), cube.spec, random_boxes(s, cube.spec, BOXES, SEED), aggregate(name))
        kind = {"count": "long", "sum": "long"}.get(name, "double")
        value = digits(F.col("value")) if name in ("var", "stddev") else F.col("value").cast(kind)
        return out.select("qid", value.alias("value"))

    return run


for _agg in ("count", "sum", "avg", "avg_item", "max", "min", "var", "stddev"):
    add(f"exact_{_agg}", exactly(ACCT, _agg), oracle.exact_sql(ACCT, _agg, BOXES, SEED))


def exact_median(s: SparkSession, d: str) -> DataFrame:
    cells, boxes = ACCT.cells(s, d), random_boxes(s, ACCT.spec, BOXES, SEED)
    inside = F.lit(True)
    for i, c in enumerate(ACCT.spec.codes):
        inside = inside & F.col(c).between(F.col(f"lo_{i + 1}"), F.col(f"hi_{i + 1}"))
    return boxes.join(cells, inside, "left").groupBy("qid").agg(exact_holistic("median").alias("value"))


add("exact_median", exact_median, oracle.exact_sql(ACCT, "median", BOXES, SEED))


def containment(s: SparkSession, d: str) -> DataFrame:
    """Brackets that miss the truth, by aggregate and round: none may."""
    tree, out = stored(ACCT, s, d), None
    boxes = random_boxes(s, ACCT.spec, BOXES, SEED)
    for name in ("count", "sum", "avg", "avg_extremes", "avg_tight", "max", "min", "var", "var_tight"):
        agg = aggregate(name)
        both = trace(tree, boxes, agg).join(exact(tree, ACCT.spec, boxes, agg), "qid")
        v, low, high = (F.col(c).cast("double") for c in ("value", "lower", "upper"))
        slack = F.greatest(F.abs(v), F.lit(1.0)) * 1e-9
        ok = v.isNull() | ((low <= v + slack) & (v <= high + slack))
        one = both.groupBy("round").agg(F.count("*").alias("brackets"), F.sum((~ok).cast("long")).alias("missed")).select(F.lit(name).alias("aggregate"), "round", "brackets", "missed")
        out = one if out is None else out.unionByName(one)
    return out


add("containment_check", containment, f"SELECT a AS aggregate, r::INT AS round, {BOXES}::BIGINT AS brackets, 0::BIGINT AS missed FROM (SELECT unnest(['count', 'sum', 'avg', 'avg_extremes', 'avg_tight', 'max', 'min', 'var', 'var_tight']) AS a) CROSS JOIN range({ACCT.spec.levels + 1}) t(r)")

_ERROR = "CASE WHEN greatest(upper - estimate, estimate - lower) <= 0 THEN 0.0 WHEN estimate = 0 THEN 1e308 ELSE greatest(upper - estimate, estimate - lower) / abs(estimate) END"


def stopped(cube: Cube, agg: str, condition: str) -> tuple[Query, str]:
    def run(s: SparkSession, d: str) -> DataFrame:
        brackets = bracket_columns(trace(stored(cube, s, d), random_boxes(s, cube.spec, BOXES, SEED), aggregate(agg)), agg)
        return first_round(brackets, condition)

    sql = f"WITH t AS ({oracle.trace_sql(cube, agg, BOXES, SEED)}), c AS (SELECT qid, coalesce(min(round) FILTER (({condition}) OR is_exact), max(round)) AS round FROM t GROUP BY qid) SELECT t.* FROM t JOIN c USING (qid, round)"
    return run, sql


add("stop_rel20", *stopped(ACCT, "sum", f"{_ERROR} <= 0.2"))
add("stop_sign", *stopped(ACCT, "sum", "lower > 0 OR upper < 0"))
add("stop_width", *stopped(ACCT, "count", "upper - lower <= 50"))


def union_boxes(s: SparkSession, d: str) -> DataFrame:
    """IN and <> as disjoint boxes whose counts add up."""
    parts = box_from_predicate(ACCT.spec, "nation in (1, 3, 5) and segment <> 2 and slot between 10 and 40")
    brackets = trace(stored(ACCT, s, d), boxes_of(s, ACCT.spec, parts), aggregate("count"))
    return brackets.groupBy("round").agg(F.sum("lower").cast("long").alias("lower"), F.sum("upper").cast("long").alias("upper")).where(F.col("round") == ACCT.spec.levels)


add("union_boxes", union_boxes, f"SELECT {ACCT.spec.levels} AS round, sum(item_cnt)::BIGINT AS lower, sum(item_cnt)::BIGINT AS upper FROM ({oracle.cells_sql(ACCT)}) WHERE d1 IN (1, 3, 5) AND d2 <> 2 AND d3 BETWEEN 10 AND 40")
add(
    "intro_early_and_dear",
    lambda s, d: trace(stored(ORDERS, s, d), boxes_of(s, ORDERS.spec, [[(0, 1095), (0, 4), (251, 499)]]), aggregate("count")).where("is_exact").groupBy("qid").agg(F.max("lower").cast("long").alias("orders")),
    "SELECT 0::BIGINT AS qid, count(*) AS orders FROM orders WHERE o_orderdate < DATE '1998-01-01' AND o_totalprice >= 251000",
)



def contained_block(s: SparkSession, d: str) -> DataFrame:
    """Orders before 1998 under 400,000: per round, nodes that lie wholly inside and answer for all below them, and those still cut."""
    tree = stored(ORDERS, s, d)
    pairs = examined(tree, boxes_of(s, ORDERS.spec, [INTRO_BOX])).where(F.col("level") < ORDERS.spec.levels)
    count = lambda kind: F.sum((F.col("kind") == kind).cast("long"))
    return pairs.groupBy("round").agg(count("in").alias("contained"), count("cut").alias("cut"), F.sum(F.when(F.col("kind") == "in", F.col("n")).otherwise(0)).alias("orders"))


INTRO_BOX = [(0, 1095), (0, 4), (0, 399)]
add(
    "intro_contained_blocks",
    contained_block,
    f"WITH {oracle.tree_ctes(ORDERS)}, {oracle.visited_ctes(ORDERS, 0, 0, oracle.given_boxes_sql([INTRO_BOX]))} SELECT round, count(*) FILTER (kind = 'in') AS contained, count(*) FILTER (kind = 'cut') AS cut, coalesce(sum(n) FILTER (kind = 'in'), 0)::BIGINT AS orders FROM seen WHERE level < {ORDERS.spec.levels} GROUP BY round",
)

# Pages and baselines ------------------------------------------------------------------------------


def paged(name: str, s: SparkSession, d: str) -> SummaryTree:
    cells_per_page, nodes_per_page = pages.PAGE_ROWS[name]
    return pages.paginate(stored(CUBES[name], s, d), nodes_per_page, cells_per_page).stored()


PAGE_BOXES = 60
#: Qualities of the page reports: guaranteed relative errors.
QUALITIES = (0.0, 0.01, 0.05, 0.1, 0.2, 0.5)


def pages_tree(s: SparkSession, d: str) -> DataFrame:
    tree, boxes, agg = paged("dense16", s, d), random_boxes(s, DENSE.spec, PAGE_BOXES, SEED), aggregate("sum")
    return pages.tree_pages(tree, boxes, agg, [0.0], trace(tree, boxes, agg)).select("qid", "inner_pages", "leaf_pages", "nodes")


add("pages_tree", pages_tree, oracle.tree_pages_sql(DENSE, PAGE_BOXES, SEED, 55, 260))
add("pages_ideal", lambda s, d: pages.ideal_pages(paged("dense16", s, d), random_boxes(s, DENSE.spec, PAGE_BOXES, SEED)), oracle.ideal_sql(DENSE, PAGE_BOXES, SEED, 55, 260))
add("pages_ideal_sparse10", lambda s, d: pages.ideal_pages(paged("sparse10", s, d), random_boxes(s, SPARSE.spec, PAGE_BOXES, SEED)), oracle.ideal_sql(SPARSE, PAGE_BOXES, SEED, 72, 131))


def page_report(name: str, agg: str, n: int, thresholds: tuple[float, ...] = QUALITIES, bins: int = 5) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        tree, boxes = paged(name, s, d), random_boxes(s, CUBES[name].spec, n, SEED)
        brackets = written(trace(tree, boxes, aggregate(agg)), "brackets")
        return pages.page_report(tree, boxes, aggregate(agg), list(thresholds), brackets, bins)

    return run


add("page_report_dense16", page_report("dense16", "sum", BOXES))
add("page_report_sparse10", page_report("sparse10", "count", BOXES))
add("page_report_skew11", page_report("skew11", "sum", BOXES))
add("page_directory", lambda s, d: pages.page_directory(paged("dense16", s, d)), f"WITH {oracle.tree_ctes(DENSE)}, {oracle.paged_ctes(DENSE, 55, 260)} SELECT 'inner' AS kind, page_no, max(level)::INT AS last_level, arg_max(key, level * (1::BIGINT << 40) + key) AS last_key, count(*) AS rows FROM pn GROUP BY page_no UNION ALL SELECT 'cell', page_no, {DENSE.spec.levels}, max(z), count(*) FROM pc GROUP BY page_no")


def asof_page(s: SparkSession, d: str) -> DataFrame:
    tree = paged("dense16", s, d)
    return pages.locate_page(pages.page_directory(tree), tree.nodes.select("level", F.col("prefix").alias("key")), tree.spec)


add("asof_page", asof_page, f"WITH {oracle.tree_ctes(DENSE)}, {oracle.paged_ctes(DENSE, 55, 260)} SELECT level, key, page_no FROM pn")
add("access_pattern", lambda s, d: pages.access_pattern(paged("dense16", s, d), random_boxes(s, DENSE.spec, PAGE_BOXES, SEED)), oracle.access_sql(DENSE, PAGE_BOXES, SEED, 55, 260))
_inside = " AND ".join(f"d{i} BETWEEN blo_{i} AND bhi_{i}" for i in range(1, 5))
_volume = " * ".join(f"((bhi_{i} - blo_{i} + 1)::DOUBLE / 16)" for i in range(1, 5))
add("selectivity", lambda s, d: pages.selectivity(DENSE.tree(s, d), random_boxes(s, DENSE.spec, BOXES, SEED)), f"WITH cells AS ({oracle.cells_sql(DENSE)}), boxes AS ({oracle.boxes_sql(DENSE, BOXES, SEED)}) SELECT qid, 1.0::DOUBLE * {_volume} AS volume_share, count(z)::DOUBLE / (SELECT count(*) FROM cells)::DOUBLE AS cell_share FROM boxes LEFT JOIN cells ON {_inside} GROUP BY ALL")

BOX4 = [(2, 9), (0, 15), (4, 11), (3, 3)]
_box4 = " AND ".join(f"d{i + 1} BETWEEN {a} AND {b}" for i, (a, b) in enumerate(BOX4))
add("index_intersect", lambda s, d: baselines.index_intersect(DENSE.cells(s, d), DENSE.spec, BOX4), f"SELECT z FROM ({oracle.cells_sql(DENSE)}) WHERE {_box4}")
add("intersect_sizes", lambda s, d: baselines.intersect_sizes(DENSE.cells(s, d), DENSE.spec, BOX4), f"WITH cells AS ({oracle.cells_sql(DENSE)}) SELECT 0 AS dimension, count(*) AS hits FROM cells WHERE {_box4}" + "".join(f" UNION ALL SELECT {i + 1}, count(*) FROM cells WHERE d{i + 1} BETWEEN {a} AND {b}" for i, (a, b) in enumerate(BOX4)))
add("bucket_answer", lambda s, d: baselines.bucket_answer(baselines.buckets(ORDERS.cells(s, d), ORDERS.spec, 0, 365), 365, 365, 1094), f"SELECT sum(item_cnt)::BIGINT AS item_cnt, sum(val)::BIGINT AS val FROM ({oracle.cells_sql(ORDERS)}) WHERE d1 BETWEEN 365 AND 1094")
add("fixed_level", lambda s, d: bracket_columns(baselines.fixed_level(stored(ACCT, s, d), random_boxes(s, ACCT.spec, BOXES, SEED), aggregate("count"), 2), "count"), f"SELECT * FROM ({oracle.trace_sql(ACCT, 'count', BOXES, SEED)}) WHERE round = 2")
add("sample_ci", lambda s, d: baselines.sample_answer(DENSE.cells(s, d), DENSE.spec, BOX4, 0.1))
add("full_tree_nodes", lambda s, d: ACCT.tree(s, d, keep_chains=True).nodes.groupBy("level").agg(F.count("*").alias("nodes")), f"WITH cells AS ({oracle.cells_sql(ACCT)}) " + " UNION ALL ".join(f"SELECT {k} AS level, count(DISTINCT z // {1 << ACCT.spec.key_shift(k)}) AS nodes FROM cells" for k in range(ACCT.spec.levels)))

# Updates -------------------------------------------------------------------------------------------

_EVEN, _ODD = (replace(DENSE, where=f"l_orderkey % 2 = {k}") for k in (0, 1))


def signed(cells: DataFrame, spec: CubeSpec, sign: int) -> DataFrame:
    return cells.select(*spec.codes, (sign * F.col("item_cnt")).alias("item_cnt"), (sign * F.col("val")).alias("val"))


add("update_batch", lambda s, d: node_columns(update.apply_batch(stored(_EVEN, s, d), signed(_ODD.cells(s, d), DENSE.spec, 1))), oracle.nodes_sql(DENSE))
add("update_delete", lambda s, d: node_columns(update.apply_batch(stored(DENSE, s, d), signed(_ODD.cells(s, d), DENSE.spec, -1))), oracle.nodes_sql(_EVEN))


def update_insert(s: SparkSession, d: str) -> DataFrame:
    """The worked example: a cell goes and comes back."""
    gone = update.apply_batch(build_tree(toy_cells(s), TOY_SPEC), s.createDataFrame([(2, 2, -1, -1)], "d1 int, d2 int, item_cnt long, val long"))
    back = update.apply_batch(gone, s.createDataFrame([(2, 2, 1, 1)], "d1 int, d2 int, item_cnt long, val long"))
    pick = lambda t, k: t.nodes.select(F.lit(k).alias("state"), "level", "prefix", "n_children", "n")
    return pick(gone, "deleted").unionByName(pick(back, "restored"))


_toy = ", ".join(f"({x}, {y}, {n})" for x, y, n in TOY_CELLS)
_toy_nodes = "SELECT {0} AS state, 0 AS level, 0::BIGINT AS prefix, count(DISTINCT (x // 2, y // 2))::INT AS n_children, sum(n)::BIGINT AS n FROM t {1} UNION ALL SELECT {0}, 1, ((x // 2) * 2 + y // 2)::BIGINT, count(*)::INT, sum(n)::BIGINT FROM t {1} GROUP BY 3 HAVING count(*) > 1"
add("update_insert", update_insert, f"WITH t AS (SELECT * FROM (VALUES {_toy}) v(x, y, n)) {_toy_nodes.format(chr(39) + 'deleted' + chr(39), 'WHERE NOT (x = 2 AND y = 2)')} UNION ALL {_toy_nodes.format(chr(39) + 'restored' + chr(39), '')}")


def update_max_delete(s: SparkSession, d: str) -> DataFrame:
    """The cells with the greatest value go: extremes fall back on their children."""
    tree = stored(ACCT, s, d)
    top = tree.cells.agg(F.max("val").alias("val"))
    return node_columns(update.apply_batch(tree, signed(tree.cells.join(top, "val"), ACCT.spec, -1)))


add("update_max_delete", update_max_delete, oracle.nodes_sql(ACCT, "val < (SELECT max(val) FROM all_cells)"))


def maintain_path(s: SparkSession, d: str) -> DataFrame:
    """Every seventh cell's value falls below all others, maintained along the paths."""
    tree = stored(ACCT, s, d)
    down = tree.cells.where("d3 % 7 = 0").select(*ACCT.spec.codes, F.lit(0).cast("long").alias("item_cnt"), (F.col("val") * -2).alias("val"))
    return node_columns(update.maintain_path(tree, down)).drop("deepest_child_level", "parent_level", "n_children")


_flipped = replace(ACCT, measure=f"CASE WHEN c_custkey % 64 % 7 = 0 THEN -({ACCT.measure}) ELSE {ACCT.measure} END")
add("maintain_path", maintain_path, f"SELECT * EXCLUDE (deepest_child_level, parent_level, n_children) FROM ({oracle.nodes_sql(_flipped)})")


def update_cost(s: SparkSession, d: str) -> DataFrame:
    tree, delta = stored(_EVEN, s, d), written(signed(_ODD.cells(s, d), DENSE.spec, 1), "delta")
    out = update.update_cost(tree, delta, 1)
    for size in (10, 100, 1000, 10000):
        out = out.unionByName(update.update_cost(tree, delta, size))
    return out


add("update_cost", update_cost, oracle.update_cost_sql(_EVEN, _ODD, (1, 10, 100, 1000, 10000)))


def store_update(s: SparkSession, d: str) -> DataFrame:
    """A stored tree of even orders after the odd ones came in batches of 10,000 cells."""
    store = Store(s, shared_path(s, "store"), DENSE.spec, buckets=16)
    store.create(_EVEN.cells(s, d))
    store.update(signed(_ODD.cells(s, d), DENSE.spec, 1), batch_size=10_000)
    return node_columns(store.tree())


add("store_update", store_update, oracle.nodes_sql(DENSE))


def answered(s: SparkSession, d: str) -> DataFrame:
    """Brackets of one box, step by step."""
    steps = [(b.round, int(b.lower), b.estimate, int(b.upper), b.is_exact, b.nodes_seen) for b in answer(stored(ORDERS, s, d), ANSWER_BOX, aggregate("sum"))]
    return s.createDataFrame(steps, "round int, lower long, estimate double, upper long, is_exact boolean, nodes_seen long")


ANSWER_BOX = [(100, 1300), (1, 3), (20, 333)]
add("answer_steps", answered, f"WITH t AS ({oracle.trace_sql(ORDERS, 'sum', 0, 0, oracle.given_boxes_sql([ANSWER_BOX]))}) SELECT round, lower, estimate, upper, is_exact, nodes_seen FROM t WHERE round <= (SELECT min(round) FROM t WHERE is_exact)")


def error_report(s: SparkSession, d: str) -> DataFrame:
    """Guaranteed and actual errors of count brackets by round."""
    tree, boxes, agg = stored(ACCT, s, d), random_boxes(s, ACCT.spec, BOXES, SEED), aggregate("count")
    got = pages.error_report(trace(tree, boxes, agg), exact(tree, ACCT.spec, boxes, agg))
    return got.select("round", "brackets", "missed", F.round("mean_guaranteed", 6).alias("mean_guaranteed"), F.round("mean_actual", 6).alias("mean_actual"))


_miss, _wide = "abs(estimate - value)", "greatest(upper - estimate, estimate - lower)"
add("error_report", error_report, f"""WITH e AS (SELECT t.*, x.value FROM ({oracle.trace_sql(ACCT, 'count', BOXES, SEED)}) t JOIN ({oracle.exact_sql(ACCT, 'count', BOXES, SEED)}) x USING (qid))
SELECT round, count(*) AS brackets, 0::BIGINT AS missed, round(avg(CASE WHEN {_wide} <= 0 THEN 0.0 WHEN estimate <> 0 THEN {_wide} / abs(estimate) END), 6) AS mean_guaranteed, round(avg(CASE WHEN {_miss} = 0 THEN 0.0 WHEN value <> 0 THEN {_miss} / abs(value) END), 6) AS mean_actual FROM e GROUP BY round""")


def whatif(s: SparkSession, d: str) -> DataFrame:
    """Orders of June 1999 get dearer by a tenth: price is dimension and measure, so cells go and come."""
    facts = table(s, d, "orders").where("o_orderdate >= DATE '1999-06-01' AND o_orderdate < DATE '1999-07-01'")
    code = ["CAST(datediff(o_orderdate, DATE '1995-01-01') AS INT) AS d1", "CAST(substring(o_orderpriority, 1, 1) AS INT) - 1 AS d2"]
    cents = "CAST(round(o_totalprice * 100) AS BIGINT)"
    old = facts.selectExpr(*code, "CAST(floor(o_totalprice / 1000) AS INT) AS d3", "CAST(-1 AS BIGINT) AS item_cnt", f"-{cents} AS val")
    new = facts.selectExpr(*code, f"CAST(least({cents} * 11 div 1000000, 499) AS INT) AS d3", "CAST(1 AS BIGINT) AS item_cnt", f"{cents} * 11 div 10 AS val")
    view = update.overlay(stored(ORDERS, s, d), old.unionByName(new))
    return view.trace(random_boxes(s, ORDERS.spec, BOXES, SEED)).where(F.col("round") == ORDERS.spec.levels).drop("round")


_june = "o_orderdate >= DATE '1999-06-01' AND o_orderdate < DATE '1999-07-01'"
_price = "CAST(round(o_totalprice * 100) AS BIGINT)"
add(
    "whatif_overlay",
    whatif,
    f"""WITH f AS (SELECT (CAST(o_orderdate AS DATE) - DATE '1995-01-01') AS d1, CAST(substring(o_orderpriority, 1, 1) AS INT) - 1 AS d2,
  CASE WHEN {_june} THEN least({_price} * 11 // 1000000, 499) ELSE floor(o_totalprice / 1000) END AS d3, CASE WHEN {_june} THEN {_price} * 11 // 10 ELSE {_price} END AS val FROM orders),
boxes AS ({oracle.boxes_sql(ORDERS, BOXES, SEED)})
SELECT qid, count(val) AS count_lower, count(val) AS count_upper, coalesce(sum(val), 0)::BIGINT AS sum_lower, coalesce(sum(val), 0)::BIGINT AS sum_upper FROM boxes LEFT JOIN f ON d1 BETWEEN blo_1 AND bhi_1 AND d2 BETWEEN blo_2 AND bhi_2 AND d3 BETWEEN blo_3 AND bhi_3 GROUP BY qid""",
)

# Variants ------------------------------------------------------------------------------------------


def last_round(brackets: DataFrame) -> DataFrame:
    return brackets.where("is_exact").groupBy("qid").agg(F.max("lower").cast("long").alias("value"))


add("overlap_count", lambda s, d: last_round(trace(regions.build_packed(ACCT.cells(s, d), ACCT.spec, 16), random_boxes(s, ACCT.spec, BOXES, SEED), aggregate("count"))), oracle.exact_sql(ACCT, "count", BOXES, SEED))
add("median_count", lambda s, d: last_round(trace(regions.build_median(ACCT.cells(s, d), ACCT.spec, 6), random_boxes(s, ACCT.spec, BOXES, SEED), aggregate("count"))), oracle.exact_sql(ACCT, "count", BOXES, SEED))


def mbr_trace(s: SparkSession, d: str) -> DataFrame:
    cube = replace(ACCT, spec=replace(ACCT.spec, region="mbr"))
    return last_round(trace(stored(cube, s, d), random_boxes(s, ACCT.spec, BOXES, SEED), aggregate("count")))


add("mbr_count", mbr_trace, oracle.exact_sql(ACCT, "count", BOXES, SEED))


CALENDAR_RANGES = {"orders_calendar": lambda y, k: (y * 512 + 32 * k * 2, y * 512 + 511 - 32 * k), "orders_days": lambda y, k: (y * 365 + y // 4 + 15 * k, y * 365 + y // 4 + 364 + 15 * k)}


def hierarchy_visits(s: SparkSession, d: str) -> DataFrame:
    """Nodes visited for calendar years and for years shifted by half a month, by calendar rungs and by halving days."""
    out = None
    for name, ranges in CALENDAR_RANGES.items():
        cube = CUBES[name]
        boxes = boxes_of(s, cube.spec, [[ranges(y, k), (0, 4)] for k in (0, 1) for y in range(1, 6)])
        seen = trace(stored(cube, s, d), boxes, aggregate("count")).where(F.col("round") == cube.spec.levels)
        one = seen.groupBy((F.col("qid") < 5).alias("aligned")).agg(F.avg("nodes_seen").alias("mean_nodes")).select(F.lit(name).alias("cube"), "aligned", "mean_nodes")
        out = one if out is None else out.unionByName(one)
    return out


def _visits(name: str) -> str:
    boxes = [[CALENDAR_RANGES[name](y, k), (0, 4)] for k in (0, 1) for y in range(1, 6)]
    return f"SELECT '{name}' AS cube, qid < 5 AS aligned, avg(nodes) AS mean_nodes FROM ({oracle.visits_sql(CUBES[name], boxes)}) GROUP BY ALL"


add("hierarchy_visits", hierarchy_visits, " UNION ALL ".join(_visits(name) for name in CALENDAR_RANGES))


FLOAT_BOX = {"price": (50_000.5, 222_222.25), "balance": (-500.5, 4321.75)}


def float_cube(s: SparkSession, d: str) -> SummaryTree:
    """Two double attributes as 64-bit order-preserving codes, each in digits of 22, 21 and 21 bits, high digits divided first: keys of 128 bits."""
    spec = float_spec("float2", ("price", "balance"))
    facts = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    digits_ = [x.alias(f"d{3 * k + j + 1}") for k, c in enumerate(("o_totalprice", "c_acctbal")) for j, x in enumerate(float_digits(F.col(f"_{c}")))]
    coded = facts.select(*[float_code(F.col(c)).alias(f"_{c}") for c in ("o_totalprice", "c_acctbal")])
    return build_tree(written(build_cells(coded.select(*digits_), spec), "cells"), spec).stored()


def float_stats(s: SparkSession, d: str) -> DataFrame:
    """Cells, items, and the items of a box of floats: disjoint boxes of digits, whose counts add up."""
    tree = float_cube(s, d)
    boxes = [[*p, *b] for p in float_ranges(*FLOAT_BOX["price"]) for b in float_ranges(*FLOAT_BOX["balance"])]
    inside = exact(tree, tree.spec, boxes_of(s, tree.spec, boxes), aggregate("count")).agg(F.sum("value").cast("long").alias("inside"))
    root = tree.nodes.where("level = 0").select(F.col("n").alias("root_items"))
    return tree.cells.agg(F.count("*").alias("cells"), F.sum("item_cnt").alias("items")).crossJoin(inside).crossJoin(root)


add(
    "float_nodes",
    float_stats,
    f"WITH f AS (SELECT o_totalprice AS p, c_acctbal AS b FROM orders JOIN customer ON o_custkey = c_custkey) SELECT count(DISTINCT (p, b)) AS cells, count(*) AS items, count(*) FILTER (p BETWEEN {FLOAT_BOX['price'][0]} AND {FLOAT_BOX['price'][1]} AND b BETWEEN {FLOAT_BOX['balance'][0]} AND {FLOAT_BOX['balance'][1]}) AS inside, count(*) AS root_items FROM f",
)
add(
    "float_order",
    lambda s, d: table(s, d, "customer").select("c_custkey", "c_nationkey", float_code(F.col("c_acctbal")).alias("code")).select("c_custkey", F.expr("rank() over (partition by c_nationkey order by code)").alias("place")),
    "SELECT c_custkey, rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal) AS place FROM customer",
)

# Groupings, windows, joins around the methods --------------------------------------------------------

add(
    "marginals",
    lambda s, d: ACCT.cells(s, d).cube("d1", "d2").agg(F.grouping_id().cast("int").alias("g"), F.sum("item_cnt").alias("items"), F.sum("val").alias("total")),
    f"SELECT d1, d2, (grouping(d1) * 2 + grouping(d2))::INT AS g, sum(item_cnt)::BIGINT AS items, sum(val)::BIGINT AS total FROM ({oracle.cells_sql(ACCT)}) GROUP BY CUBE (d1, d2)",
)
add(
    "child_parts",
    lambda s, d: edges(ACCT.tree(s, d)).groupBy("parent_level", "parent_key").agg(F.count("*").alias("children")),
    f"WITH {oracle.tree_ctes(ACCT)} SELECT level AS parent_level, key AS parent_key, n_children::BIGINT AS children FROM raw",
)
add(
    "new_cells",
    lambda s, d: _ODD.cells(s, d).join(_EVEN.cells(s, d), DENSE.spec.codes, "left_anti").select("z", *DENSE.spec.codes),
    f"SELECT z, d1, d2, d3, d4 FROM ({oracle.cells_sql(_ODD)}) ANTI JOIN ({oracle.cells_sql(_EVEN)}) USING (d1, d2, d3, d4, z)",
)

# Streams --------------------------------------------------------------------------------------------


def event_stream(s: SparkSession, d: str) -> DataFrame:
    return streams.read_stream(s, f"{d}/events*.parquet", table(s, d, "events").schema).withColumn("ts", F.col("ts").cast("timestamp"))


_EPOCH = "CAST(floor(epoch(ts) / {0}) AS BIGINT) * {0}"


def seconds(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.unix_timestamp("start")).withColumn("end", F.unix_timestamp("end"))


add(
    "stream_tumbling",
    lambda s, d: seconds(streams.drained(streams.tumbling(event_stream(s, d)), "tumbling", "complete")),
    f"SELECT {_EPOCH.format(86400)} AS start, {_EPOCH.format(86400)} + 86400 AS \"end\", event_type, count(*) AS n, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS cents FROM events GROUP BY ALL",
)
add(
    "stream_sliding",
    lambda s, d: seconds(streams.drained(streams.sliding(event_stream(s, d)), "sliding", "complete")),
    f"SELECT start, start + 3600 AS \"end\", count(*) AS n, sum(cents)::BIGINT AS cents FROM (SELECT {_EPOCH.format(900)} - 900 * k AS start, CAST(round(value * 100) AS BIGINT) AS cents FROM events CROSS JOIN range(4) t(k)) GROUP BY ALL",
)
add(
    "stream_sessions",
    lambda s, d: seconds(streams.drained(streams.sessions(event_stream(s, d)), "sessions", "complete")),
    """WITH g AS (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS start, CAST(floor(epoch(max(ts) + INTERVAL 30 MINUTE)) AS BIGINT) AS "end", user_id, count(*) AS n, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS cents FROM s GROUP BY user_id, session""",
)


def stream_cells(s: SparkSession, d: str) -> DataFrame:
    """events4 built from deltas of a stream equals the batch build."""
    rows = streams.read_stream(s, f"{d}/events*.parquet", table(s, d, "events").schema)
    from bracket.sources.cubes import SPARK

    facts = rows.selectExpr(*[f"CAST({SPARK.fill(e)} AS INT) AS d{i + 1}" for i, e in enumerate(EVENTS.codes)], f"{EVENTS.measure} AS m")
    target = shared_path(s, "deltas")
    streams.write_deltas(facts, EVENTS.spec, "m", target, shared_path(s, "deltas-log")).awaitTermination()
    return streams.current_cells(s, EVENTS.spec, target).select("z", *EVENTS.spec.codes, "item_cnt", "val")


add("stream_cells", stream_cells, oracle.cells_sql(EVENTS))


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
