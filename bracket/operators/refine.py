"""Range answers with absolute bounds, all rounds of many boxes in one job, and the rules by which one stops. answer.py goes step by step.

A node is examined if its parent is cut by the box (or if it is the root). A contained child is exact and its subtree isn't
looked at; a disjoint one drops out; a cut one stays pending with bounds from its summary. Whether a node is examined
follows from its own row, since a block's key and parent level give its parent's corners: no iteration is needed, and the
state of a round is a running sum over what earlier rounds examined. Round r examines the children of level r.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bracket.functions.zorder import high_corner, low_corner, prefix_at
from bracket.model import CubeSpec
from bracket.operators.cells import MAX_BUCKETS
from bracket.operators.summary import GRAIN, Aggregate
from bracket.operators.tree import HALF, SUMMARY, WIDE_SUMMARY, SummaryTree, _lifted, whole
from bracket.plans.boxes import normalised
from bracket.session import compilable, written

#: Boxes beyond this many are not broadcast; trees of other regions are descended by joins on parents instead.
BROADCAST_BOXES = 50_000
HALVES = [f"{s}_{h}" for s in WIDE_SUMMARY for h in "hld"]


def corners(spec: CubeSpec, lo: str, hi: str) -> list[tuple[Column, Column]]:
    return [(F.col(f"{lo}_{i + 1}"), F.col(f"{hi}_{i + 1}")) for i in range(spec.d)]


def disjoint(block: list[tuple[Column, Column]], box: list[tuple[Column, Column]]) -> Column:
    return reduce(or_, [(h < bl) | (l > bh) for (l, h), (bl, bh) in zip(block, box, strict=True)])


def contained(block: list[tuple[Column, Column]], box: list[tuple[Column, Column]]) -> Column:
    return reduce(and_, [(l >= bl) & (h <= bh) for (l, h), (bl, bh) in zip(block, box, strict=True)])


def share(block: list[tuple[Column, Column]], box: list[tuple[Column, Column]]) -> Column:
    """The share of a block's space that the box covers: exactly 0 if they don't meet and 1 if the block is contained."""
    out = F.lit(1.0)
    for (l, h), (bl, bh) in zip(block, box, strict=True):
        out = out * (F.greatest(F.least(h, bh) - F.greatest(l, bl) + 1, F.lit(0)).cast("double") / (h - l + 1).cast("double"))
    return out


def examined(tree: SummaryTree, boxes: DataFrame, method: str = "auto") -> DataFrame:
    """All (box, item) pairs that a query looks at, with the item's kind ('in', 'cut', 'out'), round and weights.

    method: 'blocks' finds the nodes that a box cuts and joins them with their children by equality: its cost follows the pairs that it
    gives, and nothing is broadcast but rows whose number the cut level bounds. 'scan' tests every item against broadcast
    boxes, 'descend' follows cut nodes hop by hop; both cross-check it and serve trees of other regions, where
    'auto' chooses between them by the number of boxes. For all other trees 'auto' is 'blocks', which stores a tree that isn't kept.
    """
    spec = tree.spec
    compilable(boxes.sparkSession)
    ready = normalised(boxes, spec)
    if method == "auto":
        method = "blocks" if isinstance(tree, SummaryTree) else "scan" if ready.limit(BROADCAST_BOXES + 1).count() <= BROADCAST_BOXES else "descend"
    box, parent = corners(spec, "blo", "bhi"), corners(spec, "plo", "phi")
    if method == "blocks":
        pairs = _joined(tree.stored(), ready)
    else:
        items = tree.parented()
        if method == "scan":
            looks = (F.col("parent_level") < 0) | ~(disjoint(parent, box) | contained(parent, box))
            pairs = items.join(F.broadcast(ready), looks)
        else:
            pairs = _descended(tree, items, ready)
    return weighed(pairs, spec)


def weighed(pairs: DataFrame, spec: CubeSpec) -> DataFrame:
    """Pairs (qid, item, box, the parent's share or corners) with kind, round and weight."""
    box, own, root, own_share = corners(spec, "blo", "bhi"), corners(spec, "lo", "hi"), F.col("parent_level") < 0, F.col("own_share")
    if "parent_share" not in pairs.columns:
        pairs = pairs.withColumn("parent_share", F.when(root, 0.0).otherwise(share(corners(spec, "plo", "phi"), box)))
    page = ["page_no"] if "page_no" in pairs.columns else []
    kept = ["qid", "level", "key", "parent_level", "deepest_child_level", *SUMMARY, *HALVES, *page]
    shares = pairs.select(*kept, share(own, box).alias("own_share"), "parent_share")
    return shares.select(
        *kept[:1],
        F.when(root, 0).otherwise(F.col("level")).alias("round"),
        *kept[1:5],
        F.when(own_share == 0, "out").when(own_share == 1, "in").otherwise("cut").alias("kind"),
        (own_share - F.col("parent_share")).alias("w"),
        *kept[5:],
    )


def blocks_met(df: DataFrame, spec: CubeSpec, ready: DataFrame, level: int, cut: bool) -> DataFrame:
    """(box, block) pairs of boxes and the blocks of a level that df's column `block` names: those that a box cuts, or all that it meets.

    df has the corners of some part of each block in lo_i. A level has at most MAX_BUCKETS blocks, which alone are broadcast.
    """
    low = [low_corner(spec, i, F.lit(level), F.col(f"lo_{i + 1}")) for i in range(spec.d)]
    found = df.groupBy("block").agg(*[F.min(c).alias(f"lo_{i + 1}") for i, c in enumerate(low)])
    blocks = found.select("*", *[high_corner(spec, i, F.lit(level), F.col(f"lo_{i + 1}")).alias(f"hi_{i + 1}") for i in range(spec.d)])
    box, own = corners(spec, "blo", "bhi"), corners(spec, "lo", "hi")
    meets = ~disjoint(own, box)
    pairs = ready.join(F.broadcast(blocks), meets & ~contained(own, box) if cut else meets)
    return pairs.select("block", contained(own, box).alias("whole"), *ready.columns)


def _joined(tree: SummaryTree, ready: DataFrame) -> DataFrame:
    """Examined pairs by joins on parents. The top is what lies at or above the cut level: at most 2 * MAX_BUCKETS nodes, and as many children."""
    spec, cut = tree.spec, min(tree.spec.cut_level(MAX_BUCKETS), tree.levels - 1)
    box, own = corners(spec, "blo", "bhi"), corners(spec, "lo", "hi")
    corner = [c for i in range(spec.d) for c in (f"lo_{i + 1}", f"hi_{i + 1}")]
    cuts = ~disjoint(own, box) & ~contained(own, box)
    nodes = tree.nodes.select("level", F.col("prefix").alias("key"), *corner)
    parent = [F.col("level").alias("parent_level"), F.col("key").alias("parent_key"), share(own, box).alias("parent_share"), *ready.columns]
    above = ready.join(F.broadcast(nodes.where(F.col("level") < cut)), cuts).select(*parent)
    below = ready.join(F.broadcast(nodes.where(F.col("level") == cut)), cuts).select(*parent)
    if cut < tree.levels - 1:
        deep = nodes.where(F.col("level") > cut).withColumn("block", _lifted(spec, F.col("level"), F.lit(cut), F.col("key")))
        near = blocks_met(deep, spec, ready, cut, cut=True).drop("whole")
        below = below.unionByName(deep.join(near, "block").where(cuts).select(*parent))
    children, on = tree.children(), ["parent_level", "parent_key"]
    roots = ready.join(F.broadcast(children.where("parent_level < 0"))).withColumn("parent_share", F.lit(0.0))
    upper = above.join(F.broadcast(children.where((F.col("parent_level") >= 0) & (F.col("parent_level") < cut))), on)
    lower = below.join(children.where(F.col("parent_level") >= cut), on)
    return roots.unionByName(upper).unionByName(lower)


def _descended(tree: SummaryTree, items: DataFrame, ready: DataFrame) -> DataFrame:
    spec = tree.spec
    box, own = corners(spec, "blo", "bhi"), corners(spec, "lo", "hi")
    children = written(items.join(tree.parent_keys(), ["level", "key"], "left"), "children")
    found = [written(children.where("parent_level < 0").drop("parent_key").join(ready), "hop")]
    for _ in range(tree.levels):
        front = found[-1].where(~disjoint(own, box) & ~contained(own, box) & (F.col("level") < tree.levels))
        keys = front.select(F.col("level").alias("parent_level"), F.col("key").alias("parent_key"), *ready.columns)
        if keys.isEmpty():
            break
        found.append(written(children.join(keys, ["parent_level", "parent_key"]).drop("parent_key").select(*found[0].columns), "hop"))
    return reduce(DataFrame.unionByName, found)


def grains(x: Column) -> Column:
    """A double rounded to an integer, halves away from zero."""
    return F.when(F.abs(x) < float(1 << 52), F.signum(x) * F.floor(F.abs(x) + 0.5).cast("double")).otherwise(x)


def totals(pairs: DataFrame, by: tuple[str, ...] = ("qid", "round")) -> DataFrame:
    """Per box and round, what the round changes: e_* exact totals, p_* pending totals, w_* estimates in grains, and nodes met.

    A child leaves its parent's pending total in any case, and becomes exact, pending, or nothing. Sums of values are
    taken in bigint halves and put together at the end.
    """
    kind, root, zero = F.col("kind"), F.col("parent_level") < 0, F.lit(0).cast("long")
    exact = lambda x: F.sum(F.when(kind == "in", x).otherwise(zero))
    open_ = lambda x: F.sum(F.when(kind == "cut", x).otherwise(zero) - F.when(root, zero).otherwise(x))
    ready = pairs.select("*", *[grains(F.col(f"{s}_d") * F.col("w") * GRAIN).alias(f"{s}_g") for s in WIDE_SUMMARY])
    out, names = [F.sum((kind != "out").cast("long")).alias("seen")], ["seen"]
    for s in ("n", "c"):
        out += [exact(F.col(s)).alias(f"e_{s}"), open_(F.col(s)).alias(f"p_{s}"), F.sum(F.floor(F.col(s).cast("double") * F.col("w") * GRAIN + 0.5)).alias(f"w_{s}")]
        names += [f"{k}_{s}" for k in "epw"]
    wholes = []
    for s in WIDE_SUMMARY:
        high = F.floor(F.col(f"{s}_g") / float(HALF))
        sums = {"e": [exact(F.col(f"{s}_{h}")) for h in "hl"], "p": [open_(F.col(f"{s}_{h}")) for h in "hl"], "w": [F.sum(high), F.sum((F.col(f"{s}_g") - high.cast("double") * float(HALF)).cast("long"))]}
        for k, (h, low) in sums.items():
            out += [h.alias(f"{k}_{s}_h"), low.alias(f"{k}_{s}_l")]
            wholes.append(whole(F.col(f"{k}_{s}_h"), F.col(f"{k}_{s}_l")).alias(f"{k}_{s}"))
    out += [F.max(F.when(kind == "in", F.col("mx"))).alias("e_mx"), F.min(F.when(kind == "in", F.col("mn"))).alias("e_mn")]
    return ready.groupBy(*by).agg(*out).select(*by, *names, *wholes, "e_mx", "e_mn")


def pending(pairs: DataFrame, columns: list[Column]) -> DataFrame:
    """Cut nodes in every round in which some child of theirs is still to come."""
    cut = pairs.where((F.col("kind") == "cut") & (F.col("deepest_child_level") > F.col("round")))
    return cut.select("qid", F.explode(F.sequence(F.col("round"), F.col("deepest_child_level") - 1)).alias("round"), *columns)


def trace(tree: SummaryTree, boxes: DataFrame, agg: Aggregate, method: str = "auto") -> DataFrame:
    """All brackets of all boxes: qid, round, lower, estimate, upper, may_be_empty, is_exact, nodes_seen. One job; one shuffle by box and round."""
    pairs = examined(tree, boxes, method)
    rounds = boxes.select("qid").crossJoin(boxes.sparkSession.range(tree.levels + 1).select(F.col("id").cast("int").alias("round")))
    steps = rounds.join(totals(pairs), ["qid", "round"], "left")
    so_far = Window.partitionBy("qid").orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    run = {f"{p}_{s}": F.coalesce(F.sum(f"{p}_{s}").over(so_far), F.lit(0)) for p in "epw" for s in ("n", "c", "pos", "neg", "q")}
    run |= {"e_mx": F.max("e_mx").over(so_far), "e_mn": F.min("e_mn").over(so_far), "seen": F.coalesce(F.sum("seen").over(so_far), F.lit(0)).cast("long")}
    state = steps.select("qid", "round", *[c.alias(n) for n, c in run.items()])
    if agg.extremes:
        ends = pending(pairs, [F.col("mx"), F.col("mn")]).groupBy("qid", "round").agg(F.max("mx").alias("p_mx"), F.min("mn").alias("p_mn"))
        state = state.join(ends, ["qid", "round"], "left")
    if agg.ordered:
        state = state.join(_best_prefix(pairs, state.select("qid", "round", "e_c", "e_pos", "e_neg")), ["qid", "round"], "left")
    lower, estimate, upper = agg.bracket()
    out = state.select("qid", "round", lower.alias("lower"), estimate.alias("estimate"), upper.alias("upper"), (F.col("e_c") == 0).alias("may_be_empty"), (F.col("p_c") == 0).alias("is_exact"), F.col("seen").alias("nodes_seen"))
    if agg.nested:
        return out
    # Any earlier bracket still holds: take the intersection, unless it has turned out that no cell is met.
    some = ~(F.col("is_exact") & F.col("may_be_empty"))
    out = out.withColumn("lower", F.when(some, F.max("lower").over(so_far))).withColumn("upper", F.when(some, F.min("upper").over(so_far)))
    return out.withColumn("estimate", F.greatest("lower", F.least("upper", "estimate")))


def _best_prefix(pairs: DataFrame, exact: DataFrame) -> DataFrame:
    """The extreme averages when pending nodes join in the order of their extremes: the most a mean can rise or fall."""
    nodes = pending(pairs, [F.col("c"), F.col("mx"), F.col("mn")]).join(exact, ["qid", "round"])
    sides = []
    for name, order, value in (("high", F.desc("mx"), F.col("mx")), ("low", F.asc("mn"), F.col("mn"))):
        upto = Window.partitionBy("qid", "round").orderBy(order).rangeBetween(Window.unboundedPreceding, 0)
        ratio = (F.col("e_pos") + F.col("e_neg") + F.sum((F.col("c") * value).cast("decimal(38,0)")).over(upto)).cast("double") / (F.col("e_c") + F.sum("c").over(upto)).cast("double")
        sides.append(ratio.alias(name))
    return nodes.select("qid", "round", *sides).groupBy("qid", "round").agg(F.max("high").alias("high"), F.min("low").alias("low"))


def inside(cells: DataFrame, spec: CubeSpec, ready: DataFrame) -> DataFrame:
    """(box, cell) pairs of cells inside boxes: joined by the blocks that boxes meet, then tested where a block isn't contained."""
    level = spec.cut_level(MAX_BUCKETS)
    placed = cells.withColumn("block", prefix_at(spec, level))
    met = blocks_met(placed.select("block", *[F.col(c).alias(f"lo_{i + 1}") for i, c in enumerate(spec.codes)]), spec, ready, level, cut=False)
    own, box = [(F.col(c), F.col(c)) for c in spec.codes], corners(spec, "blo", "bhi")
    return placed.join(met, "block").where(F.col("whole") | ~disjoint(own, box))


def exact(tree_or_cells: SummaryTree | DataFrame, spec: CubeSpec, boxes: DataFrame, agg: Aggregate) -> DataFrame:
    """The answers by touching every qualifying cell: qid, value. The baseline that any tree must equal."""
    cells = tree_or_cells.cells if isinstance(tree_or_cells, SummaryTree) else tree_or_cells
    ready = normalised(boxes, spec)
    hits = inside(cells, spec, ready)
    return ready.select("qid").join(hits.groupBy("qid").agg(agg.exact().alias("value")), "qid", "left").select("qid", F.coalesce("value", agg.empty()).alias("value"))


# Stop rules -------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Bracket:
    round: int
    lower: float | None
    estimate: float | None
    upper: float | None
    may_be_empty: bool
    is_exact: bool
    nodes_seen: int
    seconds: float = 0.0
    pages_seen: int = 0  # counted in steps by page

    @property
    def relative_error(self) -> float:
        return guaranteed_error(self.lower, self.estimate, self.upper)


def guaranteed_error(lower: float | None, estimate: float | None, upper: float | None) -> float:
    """The largest relative error that the bounds allow."""
    if lower is None or upper is None or estimate is None:
        return 0.0 if lower is upper is None else float("inf")
    width = max(upper - estimate, estimate - lower)
    return 0.0 if width <= 0 else float("inf") if not estimate else float(width) / abs(float(estimate))


def guaranteed_error_column() -> Column:
    """guaranteed_error() of a trace's rows."""
    low, mid, high = (F.col(c).cast("double") for c in ("lower", "estimate", "upper"))
    width = F.greatest(high - mid, mid - low)
    return F.when(low.isNull() | high.isNull(), F.when(low.isNull() & high.isNull(), 0.0).otherwise(float("inf"))).when(width <= 0, 0.0).when(mid == 0, float("inf")).otherwise(width / F.abs(mid))


Stop = Callable[[Bracket], bool]


def at_exact() -> Stop:
    return lambda b: b.is_exact


def at_relative_error(r: float) -> Stop:
    return lambda b: b.is_exact or b.relative_error <= r


def at_width(w: float) -> Stop:
    return lambda b: b.is_exact or (b.lower is not None and b.upper is not None and b.upper - b.lower <= w)


def at_budget(nodes: float = float("inf"), pages: float = float("inf")) -> Stop:
    """Stop at a number of nodes, or of pages where steps go by page."""
    return lambda b: b.is_exact or b.nodes_seen >= nodes or b.pages_seen >= pages


def when(test: Callable[[float | None, float | None], bool]) -> Stop:
    """Stop as soon as a test of (lower, upper) holds, such as a known sign."""
    return lambda b: b.is_exact or test(b.lower, b.upper)


def at_time(seconds: float, clock: Callable[[], float] = time.monotonic) -> Stop:
    end = clock() + seconds
    return lambda b: b.is_exact or clock() >= end


def first_round(brackets: DataFrame, condition: str) -> DataFrame:
    """Per box the first bracket of a trace that meets a SQL condition on its columns, else the last."""
    met = brackets.withColumn("_met", F.expr(condition) | F.col("is_exact"))
    pick = F.coalesce(F.min(F.when(F.col("_met"), F.col("round"))), F.max("round"))
    chosen = met.groupBy("qid").agg(pick.alias("round"))
    return brackets.join(chosen, ["qid", "round"])
