"""The page layout and what it costs: nodes by level, then along the curve; cells along the curve; pages of equal numbers of rows."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bracket.functions.zorder import prefix_at
from bracket.model import CubeSpec
from bracket.operators.answer import Answer
from bracket.operators.cells import MAX_BUCKETS
from bracket.operators.refine import blocks_met, corners, disjoint, examined, guaranteed_error_column, inside
from bracket.operators.summary import Aggregate, aggregate
from bracket.operators.tree import SummaryTree, _lifted
from bracket.plans.boxes import normalised

#: Cells and inner nodes a page that the reported page counts imply.
PAGE_ROWS = {"sparse10": (131, 72), "dense16": (260, 55), "skew11": (124, 63)}


def numbered(df: DataFrame, groups: list[str], order: list[str], per_page: int) -> DataFrame:
    """page_no by the order (groups, order): ranks inside a group plus the groups' running counts.

    Only one row a group passes through a single task; groups must be bounded.
    """
    sizes = df.groupBy(*groups).agg(F.count("*").alias("_n"))
    before = Window.orderBy(*groups).rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select(*groups, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    rank = F.row_number().over(Window.partitionBy(*groups).orderBy(*order)) - 1
    ranked = df.withColumn("_rank", rank).join(F.broadcast(starts), groups)
    return ranked.withColumn("page_no", F.floor((F.col("_start") + F.col("_rank")) / per_page).cast("long")).drop("_start", "_rank")


def paginate(tree: SummaryTree, nodes_per_page: int, cells_per_page: int) -> SummaryTree:
    """The tree with page_no on nodes and on cells. Groups are (level, block at the cut level): at most levels * MAX_BUCKETS."""
    spec = tree.spec
    cut = spec.cut_level(MAX_BUCKETS)
    chunk = _lifted(spec, F.col("level"), F.least(F.col("level"), F.lit(cut)), F.col("prefix"))
    nodes = numbered(tree.nodes.withColumn("_chunk", chunk), ["level", "_chunk"], ["prefix"], nodes_per_page).drop("_chunk")
    return replace(tree, nodes=nodes, cells=numbered(tree.cells, ["cut"], ["z"], cells_per_page), kept=False)


def page_directory(tree: SummaryTree) -> DataFrame:
    """One row a page: kind, page_no, the greatest (level, key) on it, and its rows. A key's page is the first whose greatest is not less."""
    inner = tree.nodes.groupBy("page_no").agg(F.max(F.struct("level", "prefix")).alias("last"), F.count("*").alias("rows"))
    leaf = tree.cells.groupBy("page_no").agg(F.max("z").alias("last_key"), F.count("*").alias("rows"))
    return inner.select(F.lit("inner").alias("kind"), "page_no", F.col("last.level").alias("last_level"), F.col("last.prefix").alias("last_key"), "rows").unionByName(
        leaf.select(F.lit("cell").alias("kind"), "page_no", F.lit(tree.levels).alias("last_level"), "last_key", "rows")
    )


def locate_page(directory: DataFrame, keys: DataFrame, spec: CubeSpec) -> DataFrame:
    """keys (level, key) with the inner page each belongs to: the first page whose greatest (level, key) is not less.

    Keys and page ends are sorted together inside (level, block at the cut level); a key behind the last page end of its block takes the
    first page of the blocks after it. Only one row a block, at most levels * MAX_BUCKETS, passes through a single task.
    """
    cut = spec.cut_level(MAX_BUCKETS)
    block = _lifted(spec, F.col("level"), F.least(F.col("level"), F.lit(cut)), F.col("key")).alias("block")
    ends = directory.where("kind = 'inner'").select(F.col("last_level").alias("level"), F.col("last_key").alias("key"), "page_no")
    both = keys.select("level", "key", block, F.lit(None).cast("long").alias("page"), F.lit(True).alias("asked")).unionByName(ends.select("level", "key", block, F.col("page_no").alias("page"), F.lit(False).alias("asked")))
    back = Window.partitionBy("level", "block").orderBy(F.desc("key"), "asked").rowsBetween(Window.unboundedPreceding, 0)
    near = both.withColumn("own", F.last("page", ignorenulls=True).over(back)).where("asked")
    # Rows of the window below: blocks, each with its first page end, if it has one.
    blocks = both.groupBy("level", "block").agg(F.min("page").alias("first"))
    after = Window.orderBy(F.desc("level"), F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)
    later = blocks.withColumn("next", F.last("first", ignorenulls=True).over(after)).select("level", "block", "next")
    return near.join(F.broadcast(later), ["level", "block"]).select("level", "key", F.coalesce("own", "next").alias("page_no"))


def tree_pages(tree: SummaryTree, boxes: DataFrame, agg: Aggregate, thresholds: list[float], brackets: DataFrame) -> DataFrame:
    """Pages and nodes until a guaranteed relative error is reached: qid, threshold, stop_round, inner_pages, leaf_pages, nodes.

    tree must be paginated; brackets is the trace of the same boxes. A child outside the box costs nothing: its parent knows its block.
    """
    met = examined(tree, boxes).where("kind != 'out'")
    pages = met.groupBy("qid", (F.col("level") == tree.levels).alias("leaf"), "page_no").agg(F.min("round").alias("first"), F.count("*").alias("met"))
    by_round = pages.groupBy("qid", F.col("first").alias("round")).agg(F.sum((~F.col("leaf")).cast("int")).alias("inner"), F.sum(F.col("leaf").cast("int")).alias("leaves"))
    error = brackets.withColumn("error", guaranteed_error_column())
    rules = F.explode(F.array(*map(F.lit, thresholds))).alias("threshold")
    stops = error.select("*", rules).groupBy("qid", "threshold").agg(F.coalesce(F.min(F.when((F.col("error") <= F.col("threshold")) | F.col("is_exact"), F.col("round"))), F.max("round")).alias("stop_round"))
    seen = stops.join(brackets.select("qid", F.col("round").alias("stop_round"), F.col("nodes_seen").alias("nodes")), ["qid", "stop_round"], "left")
    paid = seen.join(by_round, "qid", "left").groupBy("qid", "threshold", "stop_round", "nodes")
    upto = F.col("round") <= F.col("stop_round")
    count = lambda c: F.coalesce(F.sum(F.when(upto, F.col(c))), F.lit(0)).cast("long")
    return paid.agg(count("inner").alias("inner_pages"), count("leaves").alias("leaf_pages"))


def qualifying_pages(tree: SummaryTree, boxes: DataFrame) -> DataFrame:
    """(qid, page_no) of cell pages with a qualifying cell. Blocks that lie inside a box need no look at their cells."""
    spec, ready, level = tree.spec, normalised(boxes, tree.spec), tree.spec.cut_level(MAX_BUCKETS)
    placed = tree.cells.withColumn("block", prefix_at(spec, level))
    met = blocks_met(placed.select("block", *[F.col(c).alias(f"lo_{i + 1}") for i, c in enumerate(spec.codes)]), spec, ready, level, cut=False)
    sure = met.where("whole").select("qid", "block").join(placed.select("block", "page_no").distinct(), "block").select("qid", "page_no")
    cell: list[tuple[Column, Column]] = [(F.col(c), F.col(c)) for c in spec.codes]
    open_ = placed.join(met.where(~F.col("whole")), "block").where(~disjoint(cell, corners(spec, "blo", "bhi"))).select("qid", "page_no")
    return sure.unionByName(open_).distinct()


def ideal_pages(tree: SummaryTree, boxes: DataFrame) -> DataFrame:
    """Both idealised baselines: index_pages (only qualifying pages) and scan_pages (from the first to the last of them)."""
    hit = qualifying_pages(tree, boxes).groupBy("qid").agg(F.count("*").alias("k"), (F.max("page_no") - F.min("page_no") + 1).alias("s"))
    zero = F.lit(0).cast("long")
    return boxes.select("qid").join(hit, "qid", "left").select("qid", F.coalesce("k", zero).alias("index_pages"), F.coalesce("s", zero).alias("scan_pages"))


def access_pattern(tree: SummaryTree, boxes: DataFrame) -> DataFrame:
    """Sequential and random page accesses of a run to exactness: an access is sequential if it follows the page before it."""
    met = examined(tree, boxes).where("kind != 'out'").select("qid", (F.col("level") == tree.levels).alias("leaf"), "page_no").distinct()
    step = F.col("page_no") - F.lag("page_no").over(Window.partitionBy("qid", "leaf").orderBy("page_no"))
    return met.withColumn("step", step).groupBy("qid").agg(F.count("*").alias("accesses"), F.sum(F.when(F.col("step") == 1, 1).otherwise(0)).alias("sequential"))


def selectivity(tree: SummaryTree, boxes: DataFrame) -> DataFrame:
    """Shares of the cube's volume and of its non-empty cells inside each box."""
    spec, ready = tree.spec, normalised(boxes, tree.spec)
    volume = F.lit(1.0)
    for i, d in enumerate(spec.dims):
        volume = volume * (F.greatest(F.col(f"bhi_{i + 1}") - F.col(f"blo_{i + 1}") + 1, F.lit(0)).cast("double") / d.size)
    hit = inside(tree.cells, spec, ready).groupBy("qid").agg(F.count("*").alias("k"))
    size = tree.cells.agg(F.count("*").alias("all"))
    out = ready.select("qid", volume.alias("volume_share")).join(hit, "qid", "left").crossJoin(size)
    return out.select("qid", "volume_share", (F.coalesce("k", F.lit(0)) / F.col("all")).alias("cell_share"))


def errors(brackets: DataFrame, truth: DataFrame) -> DataFrame:
    """Brackets with what they allow and what they miss: width, guaranteed_error, actual_error of the estimate, and holds (the truth is inside).

    truth is exact()'s. An actual error is null where there is no answer or no estimate, and infinite where the truth is 0 and the estimate isn't.
    """
    low, mid, high, v = (F.col(c).cast("double") for c in ("lower", "estimate", "upper", "value"))
    slack = F.greatest(F.abs(v), F.lit(1.0)) * 1e-9
    miss = F.abs(mid - v)
    actual = F.when(miss == 0, 0.0).when(v == 0, float("inf")).otherwise(miss / F.abs(v))
    joined = brackets.join(truth, "qid")
    return joined.select(*brackets.columns, "value", (high - low).alias("width"), guaranteed_error_column().alias("guaranteed_error"), actual.alias("actual_error"), F.coalesce((low <= v + slack) & (high >= v - slack), F.lit(True)).alias("holds"))


def error_report(brackets: DataFrame, truth: DataFrame) -> DataFrame:
    """Per round: brackets, misses, mean guaranteed and actual error where finite, and the actual error's median and 95th percentile."""
    e = errors(brackets, truth)
    finite = lambda c: F.when(F.col(c) < float("inf"), F.col(c))
    return e.groupBy("round").agg(
        F.count("*").alias("brackets"), F.sum((~F.col("holds")).cast("long")).alias("missed"), F.avg(finite("guaranteed_error")).alias("mean_guaranteed"), F.avg(finite("actual_error")).alias("mean_actual"),
        F.percentile_approx(finite("actual_error"), [0.5, 0.95]).alias("actual_quantiles"),
    )


def page_report(tree: SummaryTree, boxes: DataFrame, agg: Aggregate, thresholds: list[float], brackets: DataFrame, bins: int = 5) -> DataFrame:
    """Mean pages by bins of volume share: the tree at each quality, and both idealised baselines."""
    paid = tree_pages(tree, boxes, agg, thresholds, brackets).select("qid", F.concat(F.lit("tree_"), F.format_number("threshold", 2)).alias("method"), (F.col("inner_pages") + F.col("leaf_pages")).alias("pages"))
    ideal = ideal_pages(tree, boxes).select("qid", F.inline(F.array(F.struct(F.lit("ideal_index").alias("method"), F.col("index_pages").alias("pages")), F.struct(F.lit("ideal_scan").alias("method"), F.col("scan_pages").alias("pages")))))
    where = selectivity(tree, boxes).select("qid", F.least(F.floor(F.col("volume_share") * bins), F.lit(bins - 1)).cast("int").alias("bin"))
    return paid.unionByName(ideal).join(where, "qid").groupBy("bin", "method").agg(F.count("*").alias("boxes"), F.avg("pages").alias("mean_pages"))


def choose_access(tree: SummaryTree, box: list[tuple[int, int]]) -> str:
    """'scan' if the pinned nodes that a box cuts hold most of the cube's cells, else 'prune': what an answer's deeper rounds do."""
    return Answer(tree, box, aggregate("count")).access()
