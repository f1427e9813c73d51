"""The summary tree: blocks with two or more non-empty children, each with constant-size summaries.

Built without iteration. Cells of a block are neighbours on the curve, so the levels at which each cell shares its block with its
predecessor and successor decide everything: a block has one child more than it has cells that part from their
predecessor at its level; its parent's level is the deepest at which its first or last cell meets a neighbour outside. Neighbours are found inside
hash-dealt buckets (blocks at a cut level); only each bucket's first and last key is looked at across buckets.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bracket.functions.zorder import common_level, high_corner, low_corner, prefix, prefix_at
from bracket.model import CubeSpec
from bracket.session import written

#: What a node keeps of its cells: items, cells, sums of positive and of negative values, squares, extremes.
SUMMARY = ("n", "c", "pos", "neg", "q", "mx", "mn")
WIDE = "decimal(38,0)"
WIDE_SUMMARY = ("pos", "neg", "q")
#: Wide integers are summed as two bigints, x = high * HALF + low: sums of decimals cost many times more.
HALF = 1 << 32


@dataclass(frozen=True)
class SummaryTree:
    """cells (leaves, with parent_level) and nodes (inner)."""

    spec: CubeSpec
    cells: DataFrame
    nodes: DataFrame
    kept: bool = False  # stored or cached: reading it again builds nothing again

    @property
    def levels(self) -> int:
        return self.spec.levels

    def items(self) -> DataFrame:
        """Nodes and leaves as one relation: level, key, parent_level, corners, summary, deepest_child_level; page_no if paginated."""
        spec = self.spec
        page = ["page_no"] if "page_no" in self.nodes.columns else []
        corners = [c for i in range(spec.d) for c in (f"lo_{i + 1}", f"hi_{i + 1}")]
        inner = self.nodes.select("level", F.col("prefix").alias("key"), "parent_level", "deepest_child_level", *corners, *SUMMARY, *page, *halves({s: F.col(s) for s in WIDE_SUMMARY}))
        own = [F.col(code).alias(f"{side}_{i + 1}") for i, code in enumerate(spec.codes) for side in ("lo", "hi")]
        q = F.col("val").cast("decimal(19,0)") * F.col("val").cast("decimal(19,0)")
        leaf = self.cells.select(F.lit(spec.levels).alias("level"), F.col("z").alias("key"), "parent_level", F.lit(spec.levels).alias("deepest_child_level"), *own, *cell_summary(), *page, *halves({"pos": F.greatest("val", F.lit(0)), "neg": F.least("val", F.lit(0)), "q": q}))
        return inner.unionByName(leaf)

    def parented(self) -> DataFrame:
        """Items with their parent's corners plo_i, phi_i: computed from the key's own corners, joined if regions are tight boxes."""
        spec, items = self.spec, self.items()
        if spec.region == "mbr":
            up = [F.col(f"{s}_{i + 1}").alias(f"p{s}_{i + 1}") for i in range(spec.d) for s in ("lo", "hi")]
            parents = self.nodes.select(F.col("level").alias("parent_level"), F.col("prefix").alias("parent_key"), *up)
            keyed = edges(self).join(parents, ["parent_level", "parent_key"]).drop("parent_key", "parent_level")
            return items.join(keyed, ["level", "key"], "left")
        level = F.greatest(F.col("parent_level"), F.lit(0))
        low = {i: low_corner(spec, i, level, F.col(f"lo_{i + 1}")) for i in range(spec.d)}
        placed = items.select("*", *[c.alias(f"plo_{i + 1}") for i, c in low.items()])
        return placed.select("*", *[high_corner(spec, i, level, F.col(f"plo_{i + 1}")).alias(f"phi_{i + 1}") for i in range(spec.d)])

    def parent_keys(self) -> DataFrame:
        return edges(self).select("level", "key", "parent_key")

    def children(self) -> DataFrame:
        """Items with the key of their parent, null for the root."""
        items = self.items()
        return items.withColumn("parent_key", F.when(F.col("parent_level") >= 0, _lifted(self.spec, F.col("level"), F.col("parent_level"), F.col("key"))))

    def stored(self) -> SummaryTree:
        """The tree with cells and nodes written once to the shared folder: every use reads them instead of building them again."""
        return self if self.kept else replace(self, cells=written(self.cells, "leaves"), nodes=written(self.nodes, "nodes"), kept=True)


def halves(values: dict[str, Column]) -> list[Column]:
    """<name>_h, <name>_l and <name>_d for each value: its two halves and the value as a double."""
    out = []
    for name, x in values.items():
        high, low = F.call_function("div", x, F.lit(HALF)), (x % F.lit(HALF)).cast("long")
        out += [high.cast("long").alias(f"{name}_h"), low.alias(f"{name}_l"), x.cast("double").alias(f"{name}_d")]
    return out


def whole(high: Column, low: Column) -> Column:
    return (high.cast("decimal(20,0)") * F.lit(HALF).cast("decimal(11,0)") + low.cast("decimal(20,0)")).cast(WIDE)


def cell_summary() -> list[Column]:
    v = F.col("val")
    return [
        F.col("item_cnt").alias("n"),
        F.lit(1).cast("long").alias("c"),
        F.greatest(v, F.lit(0)).cast(WIDE).alias("pos"),
        F.least(v, F.lit(0)).cast(WIDE).alias("neg"),
        (v.cast("decimal(19,0)") * v.cast("decimal(19,0)")).cast(WIDE).alias("q"),
        v.alias("mx"),
        v.alias("mn"),
    ]


def merged() -> list[Column]:
    """Summaries of a block from those of its parts: only auxiliary values are combined, never averages or variances."""
    total = [F.sum(s).cast(WIDE if s in ("pos", "neg", "q") else "long").alias(s) for s in ("n", "c", "pos", "neg", "q")]
    return [*total, F.max("mx").alias("mx"), F.min("mn").alias("mn")]


def neighbour_levels(cells: DataFrame, spec: CubeSpec, across: bool = True) -> DataFrame:
    """cells with lcp_prev and lcp_next (-1 without a neighbour) and parent_level. across: neighbours in other buckets count."""
    here = Window.partitionBy("cut").orderBy("z")
    inside = cells.withColumn("_p", F.lag("z").over(here)).withColumn("_n", F.lead("z").over(here))
    if not across:
        out = inside.withColumn("lcp_prev", F.coalesce(common_level(spec, F.col("z"), F.col("_p")), F.lit(-1))).withColumn("lcp_next", F.coalesce(common_level(spec, F.col("z"), F.col("_n")), F.lit(-1)))
        return out.drop("_p", "_n").withColumn("parent_level", F.greatest("lcp_prev", "lcp_next"))
    # One row a bucket, at most as many as the cut has blocks: the only ordering across buckets.
    edges = cells.groupBy("cut").agg(F.min("z").alias("first"), F.max("z").alias("last"))
    across = Window.orderBy("cut")
    edges = edges.select("cut", F.lag("last").over(across).alias("_before"), F.lead("first").over(across).alias("_after"))
    joined = inside.join(F.broadcast(edges), "cut")
    level = lambda other: F.coalesce(common_level(spec, F.col("z"), other), F.lit(-1))
    out = joined.withColumn("lcp_prev", level(F.coalesce("_p", "_before"))).withColumn("lcp_next", level(F.coalesce("_n", "_after")))
    return out.drop("_p", "_n", "_before", "_after").withColumn("parent_level", F.greatest("lcp_prev", "lcp_next"))


def build_tree(cells: DataFrame, spec: CubeSpec, method: str = "neighbour", keep_chains: bool = False) -> SummaryTree:
    """The tree over cells. keep_chains also keeps blocks with a single child, for comparison.

    method: 'neighbour' (primary), or 'rollup' and 'cascade', which count children from scratch and cross-check it.
    """
    leaves = neighbour_levels(cells, spec)
    if keep_chains:
        leaves = leaves.withColumn("parent_level", F.lit(spec.levels - 1))
    if method == "neighbour":
        nodes = _nodes(leaves, spec, keep_chains)
    else:
        nodes = {"rollup": _nodes_rollup, "cascade": _nodes_cascade}[method](leaves, spec)
    return SummaryTree(spec, leaves.drop("lcp_prev", "lcp_next"), finished(nodes, leaves, spec))


def _nodes(leaves: DataFrame, spec: CubeSpec, keep_chains: bool) -> DataFrame:
    level, parts = F.col("level"), [F.col("lcp_prev"), F.col("lcp_next")]
    blocks = leaves.where("parent_level >= 0").withColumn("level", F.explode(F.sequence(F.lit(0), F.col("parent_level"))))
    rows = blocks.select(
        "level",
        prefix(spec, level).alias("prefix"),
        *spec.codes,
        *cell_summary(),
        (F.col("lcp_prev") == level).cast("int").alias("_apart"),
        F.greatest(*[F.when(p < level, p).otherwise(-1) for p in parts]).alias("_up"),
    )
    nodes = rows.groupBy("level", "prefix").agg(
        (F.sum("_apart") + 1).cast("int").alias("n_children"),
        F.max("_up").alias("parent_level"),
        *[f(c).alias(f"_{n}{i + 1}") for i, c in enumerate(spec.codes) for n, f in (("lo", F.min), ("hi", F.max))],
        *merged(),
    )
    if keep_chains:
        return nodes.withColumn("parent_level", F.col("level") - 1)
    return nodes.where("n_children > 1")


def _counted(leaves: DataFrame, spec: CubeSpec, grouped: DataFrame) -> DataFrame:
    """Common end of the cross-checks: kept blocks (level, prefix, n_children, codes' ranges, summary) get their nearest kept ancestor."""
    kept = grouped.where("n_children > 1")
    above = kept.select(F.col("level").alias("_l"), F.col("prefix").alias("_k"))
    pairs = kept.withColumn("_l", F.explode(F.when(F.col("level") > 0, F.sequence(F.lit(0), F.col("level") - 1)).otherwise(F.array().cast("array<int>"))))
    at = pairs.withColumn("_k", _lifted(spec, F.col("level"), F.col("_l"), F.col("prefix")))
    parent = at.join(above, ["_l", "_k"]).groupBy("level", "prefix").agg(F.max("_l").alias("parent_level"))
    return kept.join(parent, ["level", "prefix"], "left").withColumn("parent_level", F.coalesce("parent_level", F.lit(-1)))


def _lifted(spec: CubeSpec, level: Column, to: Column, key: Column) -> Column:
    """A block's ancestor at a higher level."""
    if spec.wide:
        return prefix(spec, to, key)
    lengths = F.array(*[F.lit(spec.key_shift(k)) for k in range(spec.levels + 1)])
    return F.call_function("shiftright", key, F.element_at(lengths, to + 1) - F.element_at(lengths, level + 1))


def _ranges(spec: CubeSpec) -> list[Column]:
    return [f(c).alias(f"_{n}{i + 1}") for i, c in enumerate(spec.codes) for n, f in (("lo", F.min), ("hi", F.max))]


def _nodes_rollup(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """All block prefixes by one rollup over the levels' keys."""
    keys = [f"_p{k}" for k in range(1, spec.levels)]
    rows = leaves.select(*[prefix_at(spec, k).alias(f"_p{k}") for k in range(1, spec.levels + 1)], *spec.codes, *cell_summary())
    rolled = rows.rollup(*keys).agg(F.grouping_id().alias("_g"), *merged(), *_ranges(spec))
    level = F.lit(0)
    for k in range(1, spec.levels):
        level = F.when(F.col("_g") == (1 << (spec.levels - 1 - k)) - 1, k).otherwise(level)
    root = F.lit("" if spec.wide else 0).cast("string" if spec.wide else "long")
    blocks = rolled.withColumn("level", level).withColumn("prefix", F.coalesce(*[F.col(k) for k in reversed(keys)], root))
    kids = [rows.select(F.lit(k - 1).alias("level"), prefix_of(spec, k, k - 1, F.col(f"_p{k}")).alias("prefix"), F.col(f"_p{k}").alias("kid")).distinct() for k in range(1, spec.levels + 1)]
    n = reduce(DataFrame.unionByName, kids).groupBy("level", "prefix").agg(F.count("*").cast("int").alias("n_children"))
    return _counted(leaves, spec, blocks.drop("_g", *keys).join(n, ["level", "prefix"]))


def prefix_of(spec: CubeSpec, level: int, to: int, key: Column) -> Column:
    return F.substring(key, 1, spec.hex_width(to)) if spec.wide else F.shiftright(key, spec.key_shift(to) - spec.key_shift(level))


def _nodes_cascade(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Level by level from the leaves: each block is merged from its non-empty children."""
    now = leaves.select(F.col("z").alias("prefix"), *[F.col(c).alias(f"_{n}{i + 1}") for i, c in enumerate(spec.codes) for n in ("lo", "hi")], *cell_summary())
    out = []
    for level in range(spec.levels - 1, -1, -1):
        ranges = [f(f"_{n}{i + 1}").alias(f"_{n}{i + 1}") for i in range(spec.d) for n, f in (("lo", F.min), ("hi", F.max))]
        now = now.withColumn("prefix", prefix_of(spec, level + 1, level, F.col("prefix"))).groupBy("prefix").agg(F.count("*").cast("int").alias("n_children"), *merged(), *ranges)
        out.append(now.withColumn("level", F.lit(level)))
        now = now.drop("n_children")
    return _counted(leaves, spec, reduce(DataFrame.unionByName, out))


def finished(nodes: DataFrame, leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Corners from the blocks (or the tight boxes of their cells) and the deepest level of a child."""
    level = F.col("level")
    corner: list[Column] = []
    for i in range(spec.d):
        if spec.region == "mbr":
            corner += [F.col(f"_lo{i + 1}").alias(f"lo_{i + 1}"), F.col(f"_hi{i + 1}").alias(f"hi_{i + 1}")]
        else:
            low = low_corner(spec, i, level, F.col(f"_lo{i + 1}"))
            corner += [low.alias(f"lo_{i + 1}"), high_corner(spec, i, level, low).alias(f"hi_{i + 1}")]
    above = nodes.where("parent_level >= 0").select(F.col("parent_level").alias("level"), _lifted(spec, level, F.col("parent_level"), F.col("prefix")).alias("prefix"), F.col("level").alias("_child"))
    tops = leaves.where("parent_level >= 0").select(F.col("parent_level").alias("level"), prefix(spec, F.col("parent_level")).alias("prefix"), F.lit(spec.levels).alias("_child"))
    deep = above.unionByName(tops).groupBy("level", "prefix").agg(F.max("_child").alias("deepest_child_level"))
    return nodes.join(deep, ["level", "prefix"], "left").select(
        "level", "prefix", "parent_level", F.coalesce("deepest_child_level", level + 1).alias("deepest_child_level"), "n_children", *corner, *SUMMARY
    )


def edges(tree: SummaryTree) -> DataFrame:
    """Child and parent of every node and leaf: level, key, parent_level, parent_key."""
    key = _lifted(tree.spec, F.col("level"), F.col("parent_level"), F.col("key"))
    return tree.items().where("parent_level >= 0").select("level", "key", "parent_level", key.alias("parent_key"))


def tree_stats(tree: SummaryTree) -> DataFrame:
    """Per level: nodes, children, cells below; leaves as the last level."""
    inner = tree.nodes.groupBy("level").agg(F.count("*").alias("nodes"), F.sum("n_children").cast("long").alias("children"), F.sum("c").alias("cells"))
    leaf = tree.cells.agg(F.count("*").alias("nodes")).select(F.lit(tree.spec.levels).alias("level"), "nodes", F.lit(0).cast("long").alias("children"), F.col("nodes").alias("cells"))
    return inner.unionByName(leaf)
