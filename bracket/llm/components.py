"""Connected components by alternating star contractions, entirely in DataFrames: neither links nor labels reach the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.session import discard, written


def _state(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)).alias("h")).first()
    return row["n"], int(row["h"])


def _stars(edges: DataFrame) -> DataFrame:
    """One large-star and one small-star contraction of edges (u > v)."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    lowest = large.groupBy("u").agg(F.min("v").alias("m"))
    moved = large.join(lowest, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(lowest.withColumnRenamed("m", "v")).distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """From edges (u long, v long) to (u, v): each node that is not the least of its component, with that least node.

    Self-links and repeated links are allowed; nodes without links give no row. Each round is written to the shared folder.
    """
    now = written(edges.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    state = _state(now)
    for _ in range(rounds):
        if not state[0]:
            return now
        after = written(_stars(now), "links")
        discard(now)
        now, (before, state) = after, (state, _state(after))
        if state == before:
            return now
    raise RuntimeError("components did not settle")
