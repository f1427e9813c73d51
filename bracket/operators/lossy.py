"""Boxes of values over bucketed dimensions: exact if they follow the buckets, bounded if they cut some, and exact again after a look at the base rows of those."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce
from operator import and_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.operators.refine import exact
from bracket.operators.summary import aggregate
from bracket.operators.tree import SummaryTree
from bracket.plans.boxes import boxes_of


@dataclass(frozen=True)
class Buckets:
    """How a dimension's codes come from values: code = floor((value - low) / width)."""

    column: str
    low: float
    width: float

    def codes(self, a: float, b: float) -> tuple[tuple[int, int], tuple[int, int]]:
        """Codes of buckets wholly inside [a, b), and of those that meet it."""
        first, last = (a - self.low) / self.width, (b - self.low) / self.width
        outer = (int(first // 1), int(-(-last // 1)) - 1)
        inner = (int(-(-first // 1)), int(last // 1) - 1)
        return inner, outer


def value_answer(tree: SummaryTree, facts: DataFrame, dims: Sequence[Buckets], ranges: Sequence[tuple[float, float]], measure: str | None = None, strict: bool = True) -> DataFrame:
    """Count (or sum of a non-negative measure) of value ranges [a, b): round, lower, upper.

    facts carry the codes d1 ... dd beside the raw columns. Round 0 comes from the tree alone; round 1, if buckets are cut, adds
    the base rows of cut buckets only. strict refuses boxes that cut buckets.
    """
    pairs = [d.codes(a, b) for d, (a, b) in zip(dims, ranges, strict=True)]
    inner, outer = [p[0] for p in pairs], [p[1] for p in pairs]
    if inner != outer and strict:
        raise ValueError("the box cuts buckets")
    spark, spec = tree.cells.sparkSession, tree.spec
    agg = aggregate("sum" if measure else "count")
    ends = exact(tree, spec, boxes_of(spark, spec, [inner, outer]), agg)
    bounds = ends.agg(F.max(F.when(F.col("qid") == 0, F.col("value"))).alias("lower"), F.max(F.when(F.col("qid") == 1, F.col("value"))).alias("upper"))
    out = bounds.select(F.lit(0).alias("round"), "lower", "upper")
    if inner == outer:
        return out
    met = reduce(and_, [F.col(c).between(a, b) for c, (a, b) in zip(spec.codes, outer, strict=True)])
    whole = reduce(and_, [F.col(c).between(a, b) for c, (a, b) in zip(spec.codes, inner, strict=True)])
    own = reduce(and_, [(F.col(d.column) >= a) & (F.col(d.column) < b) for d, (a, b) in zip(dims, ranges, strict=True)])
    rest = facts.where(met & ~whole & own).agg(F.coalesce(F.sum(measure) if measure else F.count("*"), F.lit(0)).alias("rest"))
    total = (F.col("lower") + F.col("rest")).cast("decimal(38,0)")
    return out.unionByName(bounds.crossJoin(rest).select(F.lit(1).alias("round"), total.alias("lower"), total.alias("upper")))
