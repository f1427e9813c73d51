"""What the tree is compared with: index intersection, buckets, one fixed level, sampling, and no tree at all."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.model import CubeSpec
from bracket.operators.refine import trace
from bracket.operators.summary import Aggregate
from bracket.operators.tree import SummaryTree

Box = list[tuple[int, int]]


def index_intersect(cells: DataFrame, spec: CubeSpec, box: Box) -> DataFrame:
    """One key set a dimension, intersected: what an index on each attribute would do. Gives the qualifying keys."""
    sets = [cells.where(F.col(c).between(a, b)).select("z") for c, (a, b) in zip(spec.codes, box, strict=True)]
    return reduce(DataFrame.intersect, sets)


def intersect_sizes(cells: DataFrame, spec: CubeSpec, box: Box) -> DataFrame:
    """Rows that each dimension's index returns, and the rows left: dimension (0: all of them), hits. One pass."""
    tests = [F.col(c).between(a, b) for c, (a, b) in zip(spec.codes, box, strict=True)]
    both = reduce(lambda x, y: x & y, tests)
    counts = cells.agg(*[F.sum(t.cast("long")).alias(f"h{k}") for k, t in enumerate([both, *tests])])
    return counts.select(F.posexplode(F.array(*[F.coalesce(F.col(f"h{k}"), F.lit(0)) for k in range(spec.d + 1)])).alias("dimension", "hits"))


def intersect_share(selectivity: float, dimensions: int) -> float:
    """The share of cells left by independent conditions of equal selectivity."""
    return selectivity**dimensions


def buckets(cells: DataFrame, spec: CubeSpec, dimension: int, width: int) -> DataFrame:
    """Stored sums of groups of `width` codes of one dimension: bucket, item_cnt, val."""
    return cells.groupBy(F.floor(F.col(spec.codes[dimension]) / width).alias("bucket")).agg(F.sum("item_cnt").alias("item_cnt"), F.sum("val").alias("val"))


def bucket_answer(stored: DataFrame, width: int, lo: int, hi: int) -> DataFrame:
    """A range as the sum of stored buckets: item_cnt, val. Only ranges that are unions of buckets can be answered."""
    if lo % width or (hi + 1) % width:
        raise ValueError("the range cuts a bucket")
    zero = F.lit(0).cast("long")
    inside = F.col("bucket").between(lo // width, (hi + 1) // width - 1)
    return stored.where(inside).agg(F.coalesce(F.sum("item_cnt"), zero).alias("item_cnt"), F.coalesce(F.sum("val"), zero).alias("val"))


def fixed_level(tree: SummaryTree, boxes: DataFrame, agg: Aggregate, level: int) -> DataFrame:
    """The bracket that a single resolution gives."""
    return trace(tree, boxes, agg).where(F.col("round") == level)


def sample_answer(cells: DataFrame, spec: CubeSpec, box: Box, fraction: float, z: float = 1.96, seed: int = 1) -> DataFrame:
    """A sum from a sample, with a confidence interval that may miss the truth: estimate, low, high."""
    test = reduce(lambda x, y: x & y, [F.col(c).between(a, b) for c, (a, b) in zip(spec.codes, box, strict=True)])
    drawn = cells.sample(fraction, seed).select(F.when(test, F.col("val")).otherwise(0).cast("double").alias("v"))
    stats = drawn.agg(F.count("*").alias("n"), F.avg("v").alias("m"), F.stddev_samp("v").alias("s")).crossJoin(cells.agg(F.count("*").alias("all")))
    half = F.lit(z) * F.col("s") / F.sqrt("n") * F.col("all")
    return stats.select((F.col("m") * F.col("all")).alias("estimate"), (F.col("m") * F.col("all") - half).alias("low"), (F.col("m") * F.col("all") + half).alias("high"))
