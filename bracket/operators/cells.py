"""Non-empty cells: one row for each combination of dimension codes that occurs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.functions.zorder import prefix_at, z_key
from bracket.model import CubeSpec

#: Blocks that bucket the build: bounds what is gathered about buckets.
MAX_BUCKETS = 1 << 12


def build_cells(facts: DataFrame, spec: CubeSpec, measure: str | None = None, buckets: int = MAX_BUCKETS) -> DataFrame:
    """Cells of facts (columns d1 ... dd, and the measure as a bigint): z, cut, codes, item_cnt, val.

    One shuffle, after partial aggregation. Without a measure a cell's value is its item count. Rows with a null code are in no cell;
    a null measure counts as an item and adds nothing.
    """
    known = facts.where(" and ".join(f"{c} is not null" for c in spec.codes))
    val = F.coalesce(F.sum(measure), F.lit(0)).cast("long") if measure else F.count("*")
    cells = known.groupBy(*[F.col(c).cast("int").alias(c) for c in spec.codes]).agg(F.count("*").alias("item_cnt"), val.alias("val"))
    return keyed(cells, spec, buckets)


def keyed(cells: DataFrame, spec: CubeSpec, buckets: int = MAX_BUCKETS) -> DataFrame:
    """Cells with their key z and the block `cut` that buckets them."""
    z = cells.withColumn("z", z_key(spec))
    return z.select("z", prefix_at(spec, spec.cut_level(buckets)).alias("cut"), *spec.codes, "item_cnt", "val")


def merge_cells(cells: DataFrame, delta: DataFrame, spec: CubeSpec, buckets: int = MAX_BUCKETS) -> DataFrame:
    """Cells after a delta (codes, item_cnt, val as changes): partial aggregation, then one shuffle. A cell without items is empty."""
    both = cells.select(*spec.codes, "item_cnt", "val").unionByName(delta.select(*spec.codes, "item_cnt", "val"))
    return keyed(both.groupBy(*spec.codes).agg(F.sum("item_cnt").alias("item_cnt"), F.sum("val").alias("val")).where("item_cnt > 0"), spec, buckets)
