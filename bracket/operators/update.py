"""Updates of cells: batches that rebuild touched buckets only, path maintenance for changed values, hypothetical overlays, costs.

A delta is a relation of codes with item_cnt and val as changes: inserts add items, deletes take them away, and a cell
without items is empty. A whole batch is pre-aggregated first, so that shared ancestors are paid for once.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bracket.functions.zorder import common_level, prefix
from bracket.model import CubeSpec
from bracket.operators.cells import MAX_BUCKETS, keyed, merge_cells
from bracket.operators.pages import numbered
from bracket.operators.refine import examined, totals
from bracket.operators.tree import SUMMARY, WIDE, SummaryTree, _lifted, _ranges, build_tree, cell_summary, finished, merged, neighbour_levels
from bracket.session import written


def _bucket_levels(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row a bucket: its summary, code ranges and the levels it shares with the buckets before and after. At most as many as the cut has blocks."""
    rows = cells.select("cut", "z", *spec.codes, *cell_summary())
    one = rows.groupBy("cut").agg(F.min("z").alias("z"), F.max("z").alias("_last"), *_ranges(spec), *merged())
    w = Window.orderBy("cut")
    level = lambda a, b: F.coalesce(common_level(spec, F.col(a), b), F.lit(-1))
    near = one.withColumn("_before", F.lag("_last").over(w)).withColumn("_after", F.lead("z").over(w))
    return near.withColumn("lcp_prev", level("z", F.col("_before"))).withColumn("lcp_next", level("_last", F.col("_after"))).drop("_before", "_after", "_last")


def _upper_nodes(bucket_rows: DataFrame, spec: CubeSpec) -> DataFrame:
    """Nodes above the cut, from the buckets alone."""
    level, parts = F.col("level"), [F.col("lcp_prev"), F.col("lcp_next")]
    out = bucket_rows.where(F.greatest(*parts) >= 0).withColumn("level", F.explode(F.sequence(F.lit(0), F.greatest(*parts))))
    ranges = [c for i in range(spec.d) for c in (f"_lo{i + 1}", f"_hi{i + 1}")]
    rows = out.select("level", prefix(spec, level).alias("prefix"), *ranges, *SUMMARY, (F.col("lcp_prev") == level).cast("int").alias("_apart"), F.greatest(*[F.when(p < level, p).otherwise(-1) for p in parts]).alias("_up"))
    keep = [(F.min if c.startswith("_lo") else F.max)(c).alias(c) for c in ranges]
    return rows.groupBy("level", "prefix").agg((F.sum("_apart") + 1).cast("int").alias("n_children"), F.max("_up").alias("parent_level"), *keep, *merged()).where("n_children > 1")


def _lower_nodes(leaves: DataFrame, spec: CubeSpec, cut: int) -> DataFrame:
    """Nodes at and below the cut, inside their buckets."""
    level, parts = F.col("level"), [F.col("lcp_prev"), F.col("lcp_next")]
    rows = leaves.where(F.col("parent_level") >= cut).withColumn("level", F.explode(F.sequence(F.lit(cut), F.col("parent_level"))))
    rows = rows.select("level", prefix(spec, level).alias("prefix"), *spec.codes, *cell_summary(), (F.col("lcp_prev") == level).cast("int").alias("_apart"), F.greatest(*[F.when(p < level, p).otherwise(-1) for p in parts]).alias("_up"))
    return rows.groupBy("level", "prefix").agg((F.sum("_apart") + 1).cast("int").alias("n_children"), F.max("_up").alias("parent_level"), *_ranges(spec), *merged()).where("n_children > 1")


def merged_delta(delta: DataFrame, spec: CubeSpec, buckets: int = MAX_BUCKETS) -> DataFrame:
    """One row a cell of the delta, with its key and bucket."""
    return keyed(delta.groupBy(*spec.codes).agg(F.sum("item_cnt").cast("long").alias("item_cnt"), F.sum("val").cast("long").alias("val")), spec, buckets)


def in_batches(delta: DataFrame, spec: CubeSpec, size: int, buckets: int = MAX_BUCKETS) -> Iterator[DataFrame]:
    """The delta's cells along the curve, `size` at a time."""
    numbers = written(numbered(merged_delta(delta, spec, buckets), ["cut"], ["z"], size), "batches")
    for k in range((numbers.agg(F.max("page_no")).first()[0] or 0) + 1 if not numbers.isEmpty() else 0):
        yield numbers.where(F.col("page_no") == k).drop("page_no")


def apply_batch(tree: SummaryTree, delta: DataFrame, buckets: int = MAX_BUCKETS, batch_size: int | None = None) -> SummaryTree:
    """The tree after a delta: only the delta's buckets are rebuilt and written (structure, sums and extremes alike), and the nodes above the cut.

    Cells and nodes of other buckets pass through as they are read; a bucket's lone cell or top node takes its parent's level anew,
    since that parent lies above the cut. One row a bucket, at most MAX_BUCKETS, is broadcast. batch_size: so many cells
    of the delta at a time, along the curve. A tree that is updated for long is better kept by maintain.Store, which also keeps the bucket rows.
    """
    if batch_size is not None:
        for part in in_batches(delta, tree.spec, batch_size, buckets):
            tree = apply_batch(tree, part, buckets)
        return tree
    spec, cut = tree.spec, tree.spec.cut_level(buckets)
    narrow = written(merged_delta(delta, spec, buckets), "delta")
    touched = F.broadcast(narrow.select("cut").distinct())
    base = tree.cells.select("z", "cut", *spec.codes, "item_cnt", "val", "parent_level")
    fresh = written(merge_cells(base.join(touched, "cut", "left_semi"), narrow, spec, buckets), "fresh")
    others = base.join(touched, "cut", "left_anti")
    cells = others.unionByName(fresh.withColumn("parent_level", F.lit(None).cast("int")))
    rows = written(_bucket_levels(cells, spec), "buckets")
    edge = F.broadcast(rows.select("cut", F.greatest("lcp_prev", "lcp_next").alias("_edge")))

    # Inside touched buckets: neighbours by the window, edges by the bucket rows.
    inside = neighbour_levels(fresh, spec)
    bounds = F.broadcast(rows.select("cut", F.col("lcp_prev").alias("_a"), F.col("lcp_next").alias("_b")))
    fixed = inside.join(bounds, "cut").select(
        *[c for c in inside.columns if c not in ("lcp_prev", "lcp_next", "parent_level")],
        F.when(F.col("lcp_prev") < cut, F.col("_a")).otherwise(F.col("lcp_prev")).alias("lcp_prev"),
        F.when(F.col("lcp_next") < cut, F.col("_b")).otherwise(F.col("lcp_next")).alias("lcp_next"),
    )
    leaves = written(fixed.withColumn("parent_level", F.greatest("lcp_prev", "lcp_next")), "leaves")
    quiet = others.join(edge, "cut").withColumn("parent_level", F.when(F.col("parent_level") < cut, F.col("_edge")).otherwise(F.col("parent_level"))).drop("_edge")
    now = quiet.select(*base.columns).unionByName(leaves.select(*base.columns))

    upper = _upper_nodes(rows, spec)
    lower = _lower_nodes(leaves, spec, cut)
    block = _lifted(spec, F.col("level"), F.lit(cut), F.col("prefix"))
    kept = tree.nodes.where(F.col("level") >= cut).withColumn("cut", block).join(touched, "cut", "left_anti").join(edge, "cut")
    kept = kept.withColumn("parent_level", F.when(F.col("parent_level") < cut, F.col("_edge")).otherwise(F.col("parent_level"))).select(*tree.nodes.columns)
    # The deepest child of an upper node may lie in any bucket: tops of all buckets count, touched or not.
    tops = kept.where(F.col("parent_level") < cut).select("level", "prefix", "parent_level")
    lone = now.where(F.col("parent_level") < cut)
    made = upper.unionByName(lower)
    done = written(finished_with(made, leaves.where(F.col("parent_level") >= cut).select(*base.columns).unionByName(lone), tops, spec).select(*tree.nodes.columns), "made")
    return replace(tree, cells=now, nodes=kept.unionByName(done), kept=False)


def finished_with(made: DataFrame, cells: DataFrame, tops: DataFrame, spec: CubeSpec) -> DataFrame:
    """finished() for new nodes whose children may also be kept nodes (tops)."""
    done = finished(made, cells, spec)
    level = F.col("level")
    extra = tops.where("parent_level >= 0").select(F.col("parent_level").alias("level"), _lifted(spec, level, F.col("parent_level"), F.col("prefix")).alias("prefix"), level.alias("_deep"))
    extra = extra.groupBy("level", "prefix").agg(F.max("_deep").alias("_deep"))
    joined = done.join(extra, ["level", "prefix"], "left")
    return joined.withColumn("deepest_child_level", F.greatest("deepest_child_level", "_deep")).drop("_deep")


def maintain_path(tree: SummaryTree, delta: DataFrame) -> SummaryTree:
    """Value changes of existing cells: sums along the paths from old and new value alone, extremes from the children, deepest level first.

    No cell may appear or vanish; such deltas go through apply_batch. Only changed cells and the nodes above them are written; all
    others pass through as they are read.
    """
    spec = tree.spec
    change = merged_delta(delta, spec).select("z", F.col("item_cnt").alias("_dn"), F.col("val").alias("_dv"))
    hit = written(tree.cells.join(change, "z"), "changed")
    wide = lambda x: x.cast(WIDE)
    old, new = F.col("val"), F.col("val") + F.col("_dv")
    after = hit.withColumns({"item_cnt": F.col("item_cnt") + F.col("_dn"), "val": new}).select(*tree.cells.columns)
    cells = tree.cells.join(hit.select("z"), "z", "left_anti").select(*tree.cells.columns).unionByName(after)
    steps = hit.where("parent_level >= 0").select(
        "z",
        F.explode(F.sequence(F.lit(0), F.col("parent_level"))).alias("level"),
        F.col("_dn").alias("n"),
        wide(F.greatest(new, F.lit(0)) - F.greatest(old, F.lit(0))).alias("pos"),
        wide(F.least(new, F.lit(0)) - F.least(old, F.lit(0))).alias("neg"),
        wide(wide(new) * wide(new) - wide(old) * wide(old)).alias("q"),
    )
    paths = steps.groupBy("level", prefix(spec, F.col("level")).alias("prefix")).agg(*[F.sum(s).alias(f"_{s}") for s in ("n", "pos", "neg", "q")])
    touched = tree.nodes.join(paths, ["level", "prefix"])
    kinds = dict(tree.nodes.dtypes)
    touched = written(touched.withColumns({s: (F.col(s) + F.col(f"_{s}")).cast(kinds[s]) for s in ("n", "pos", "neg", "q")}).select(*tree.nodes.columns), "touched")
    on = ["level", "prefix"]
    others = tree.nodes.join(touched.select(*on), on, "left_anti").select(*tree.nodes.columns)
    return replace(tree, cells=cells, nodes=others.unionByName(repair_extremes(touched, others, cells, spec)), kept=False)


def repair_extremes(touched: DataFrame, others: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Touched nodes with extremes from their children, level by level upwards; untouched nodes and cells serve their stored extremes.

    One pass over the tree gives the children of touched nodes that are settled already; then only touched rows are read, a level at a time.
    """
    on = ["level", "prefix"]
    key = _lifted(spec, F.col("level"), F.col("parent_level"), F.col("prefix"))
    leaf = cells.where("parent_level >= 0").select(F.col("parent_level").alias("level"), prefix(spec, F.col("parent_level")).alias("prefix"), F.col("val").alias("mx"), F.col("val").alias("mn"))
    up = lambda nodes: nodes.where("parent_level >= 0").select(F.col("parent_level").alias("level"), key.alias("prefix"), "mx", "mn")
    ends = (F.max("mx").alias("mx"), F.min("mn").alias("mn"))
    settled = written(leaf.unionByName(up(others)).join(touched.select(*on), on, "left_semi").groupBy(*on).agg(*ends), "settled")
    rest = [c for c in touched.columns if c not in ("mx", "mn")]
    done: DataFrame | None = None
    for level in sorted((r["level"] for r in touched.select("level").distinct().collect()), reverse=True):
        kids = settled.where(F.col("level") == level)
        if done is not None:
            kids = kids.unionByName(up(done).where(F.col("level") == level))
        here = written(touched.where(F.col("level") == level).select(*rest).join(kids.groupBy(*on).agg(*ends), on).select(*touched.columns), "repaired")
        done = here if done is None else done.unionByName(here)
    return touched if done is None else done


def update_cost(tree: SummaryTree, delta: DataFrame, batch_size: int) -> DataFrame:
    """What batches of a size cost: batches, cells, node visits one cell at a time, distinct nodes per batch, and page lookups.

    lookups: distinct (page, batch) pairs of nodes if the tree is paginated, else 0: each page is located once for a batch. Batches are cut
    from the whole delta along the curve, across buckets. Only one row a bucket passes through a single task.
    """
    spec = tree.spec
    rows = keyed(delta.select(*spec.codes, "item_cnt", "val"), spec).join(tree.cells.select("z", F.coalesce("parent_level", F.lit(0)).alias("_deep")), "z", "left")
    paths = numbered(rows, ["cut"], ["z"], batch_size).withColumnRenamed("page_no", "_batch").withColumn("level", F.explode(F.sequence(F.lit(0), F.greatest(F.coalesce("_deep", F.lit(spec.levels - 1)), F.lit(0)))))
    nodes = paths.select("_batch", "z", "level", prefix(spec, F.col("level")).alias("prefix"))
    if "page_no" in tree.nodes.columns:
        nodes = nodes.join(tree.nodes.select("level", "prefix", "page_no"), ["level", "prefix"], "left")
    else:
        nodes = nodes.withColumn("page_no", F.lit(None).cast("long"))
    each = nodes.groupBy("_batch").agg(F.count_distinct("z").alias("cells"), F.count("*").alias("visits"), F.count_distinct("level", "prefix").alias("nodes"), F.count_distinct("page_no").alias("pages"))
    return each.agg(
        F.lit(batch_size).alias("batch_size"), F.count("*").alias("batches"), F.sum("cells").alias("cells"), F.sum("visits").alias("single_visits"), F.sum("nodes").alias("batch_nodes"), F.sum("pages").alias("lookups")
    )


def structure_change(before: SummaryTree, after: SummaryTree) -> DataFrame:
    """Nodes that an update made, removed and changed: one row."""
    on = ["level", "prefix"]
    a, b = (t.nodes.select(*on, F.struct("n_children", *SUMMARY).alias(c)) for t, c in ((before, "a"), (after, "b")))
    both = a.join(b, on, "full_outer")
    count = lambda test, name: F.coalesce(F.sum(test.cast("long")), F.lit(0)).alias(name)
    return both.agg(count(F.col("a").isNull(), "created"), count(F.col("b").isNull(), "removed"), count(F.col("a").isNotNull() & F.col("b").isNotNull() & (F.col("a") != F.col("b")), "changed"))


@dataclass(frozen=True)
class Overlay:
    """A hypothetical state: the base tree, a tree over the delta's values and one over its items. Nothing is written; brackets of counts and sums add up."""

    base: SummaryTree
    delta: SummaryTree
    items: SummaryTree

    def trace(self, boxes: DataFrame) -> DataFrame:
        """Brackets of base and delta together: qid, round, count_lower, count_upper, sum_lower, sum_upper.

        A delta's items may be negative, so that its count is bounded from both sides too; no count is below zero.
        """
        values, items = ["e_n", "e_pos", "e_neg", "p_n", "p_pos", "p_neg"], ["i_e_pos", "i_e_neg", "i_p_pos", "i_p_neg"]
        zero = F.lit(0).cast(WIDE)
        plain = lambda tree, real: totals(examined(tree, boxes)).select("qid", "round", *[F.col(n) if real or n not in ("e_n", "p_n") else F.lit(0).cast("long").alias(n) for n in values], *[zero.alias(n) for n in items])
        counted = totals(examined(self.items, boxes)).select("qid", "round", *[zero.alias(n) for n in values], *[F.col(n.removeprefix("i_")).alias(n) for n in items])
        parts = plain(self.base, True).unionByName(plain(self.delta, False)).unionByName(counted)
        spark, levels, names = boxes.sparkSession, self.base.levels, [*values, *items]
        rounds = boxes.select("qid").crossJoin(spark.range(levels + 1).select(F.col("id").cast("int").alias("round")))
        steps = rounds.join(parts.groupBy("qid", "round").agg(*[F.sum(n).alias(n) for n in names]), ["qid", "round"], "left")
        so_far = Window.partitionBy("qid").orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
        run: dict[str, Column] = {n: F.coalesce(F.sum(n).over(so_far), F.lit(0)) for n in names}
        base = run["e_pos"] + run["e_neg"]
        count = run["e_n"] + run["i_e_pos"] + run["i_e_neg"]
        ends = {"count_lower": F.greatest(count + run["i_p_neg"], F.lit(0)), "count_upper": count + run["p_n"] + run["i_p_pos"], "sum_lower": base + run["p_neg"], "sum_upper": base + run["p_pos"]}
        return steps.select("qid", "round", *[c.cast("long").alias(n) for n, c in ends.items()])


def overlay(tree: SummaryTree, delta_cells: DataFrame) -> Overlay:
    """A what-if view: delta_cells (codes, item_cnt, val as changes) beside the untouched tree."""
    cells = merged_delta(delta_cells, tree.spec)
    return Overlay(tree, build_tree(cells, tree.spec), build_tree(cells.withColumn("val", F.col("item_cnt")), tree.spec))
