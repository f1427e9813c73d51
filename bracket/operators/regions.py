"""Trees with other regions: packed runs whose boxes may overlap, and medians along one dimension at a time.

Every cell is owned by one region of each level, by its path of digits, so that overlaps never count twice; a node's region is the
tight box of its cells.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.model import CubeSpec
from bracket.operators.pages import numbered
from bracket.operators.tree import SUMMARY, WIDE_SUMMARY, cell_summary, halves, merged
from bracket.session import written


@dataclass(frozen=True)
class RegionTree:
    """cells carry `path`, the number of their lowest region; going up a level divides it by base."""

    spec: CubeSpec
    cells: DataFrame
    base: int
    levels: int  # of leaves; regions are on levels 0 .. levels - 1

    def nodes(self) -> DataFrame:
        spec = self.spec
        ends = [f(c).alias(f"{s}_{i + 1}") for i, c in enumerate(spec.codes) for s, f in (("lo", F.min), ("hi", F.max))]
        each = []
        for level in range(self.levels):
            key = F.floor(F.col("path") / F.lit(self.base ** (self.levels - 1 - level))).cast("long")
            each.append(self.cells.select(key.alias("key"), *spec.codes, *cell_summary()).groupBy("key").agg(*ends, *merged()).withColumn("level", F.lit(level)))
        return reduce(DataFrame.unionByName, each)

    def items(self) -> DataFrame:
        spec = self.spec
        corner = [c for i in range(spec.d) for c in (f"lo_{i + 1}", f"hi_{i + 1}")]
        up = F.floor(F.col("key") / self.base).cast("long")
        inner = self.nodes().select("level", "key", (F.col("level") - 1).alias("parent_level"), (F.col("level") + 1).alias("deepest_child_level"), up.alias("parent_key"), *corner, *SUMMARY)
        own = [F.col(c).alias(f"{s}_{i + 1}") for i, c in enumerate(spec.codes) for s in ("lo", "hi")]
        n = F.lit(self.levels)
        leaf = self.cells.select(n.alias("level"), F.col("z").alias("key"), (n - 1).alias("parent_level"), n.alias("deepest_child_level"), F.col("path").alias("parent_key"), *own, *cell_summary())
        return inner.unionByName(leaf).select("*", *halves({s: F.col(s) for s in WIDE_SUMMARY}))

    def parented(self) -> DataFrame:
        up = [F.col(f"{s}_{i + 1}").alias(f"p{s}_{i + 1}") for i in range(self.spec.d) for s in ("lo", "hi")]
        parents = self.nodes().select(F.col("level").alias("parent_level"), F.col("key").alias("parent_key"), *up)
        return self.items().join(parents, ["parent_level", "parent_key"], "left").drop("parent_key")

    def parent_keys(self) -> DataFrame:
        return self.items().select("level", "key", "parent_key")


def build_packed(cells: DataFrame, spec: CubeSpec, fanout: int = 16) -> RegionTree:
    """Runs of `fanout` cells along the curve, runs of runs above them: sibling boxes may overlap."""
    runs = written(numbered(cells.select("z", "cut", *spec.codes, "item_cnt", "val"), ["cut"], ["z"], fanout).withColumnRenamed("page_no", "path"), "runs")
    last = runs.agg(F.max("path")).first()[0] or 0
    levels = 1
    while last >= 1:
        last, levels = last // fanout, levels + 1
    return RegionTree(spec, runs, fanout, levels)


def build_median(cells: DataFrame, spec: CubeSpec, depth: int = 8) -> RegionTree:
    """Each level halves every region at the median of one dimension, in turn. One aggregation and one join a level; medians are one row a region."""
    now = cells.select("z", *spec.codes, "item_cnt", "val").withColumn("path", F.lit(0).cast("long"))
    for level in range(depth):
        code = spec.codes[level % spec.d]
        middle = now.groupBy("path").agg(F.percentile(code, F.lit(0.5)).alias("_m"))
        now = now.join(middle, "path").withColumn("path", F.col("path") * 2 + (F.col(code) > F.col("_m")).cast("long")).drop("_m")
    return RegionTree(spec, written(now, "median"), 2, depth + 1)
