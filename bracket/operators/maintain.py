"""A stored tree that is kept up to date: files of its buckets, one row a bucket, and versions that readers see whole or not at all.

Cells and the nodes at and below the cut are stored by bucket. What lies above the cut is never stored: it follows from the bucket
rows (summary, first and last key, top level), at most MAX_BUCKETS of them. An update reads and writes the buckets of its delta alone; which
files hold a bucket's current state is told by its row. A parent above the cut is stored as ABOVE and looked up on reading, so that other
buckets need no new files when structure above the cut changes. A version counts when its marker is complete, which is written last
and never overwritten.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bracket.functions.zorder import common_level, prefix
from bracket.model import CubeSpec, Dimension
from bracket.operators.cells import MAX_BUCKETS, keyed, merge_cells
from bracket.operators.tree import SUMMARY, WIDE_SUMMARY, SummaryTree, _ranges, cell_summary, finished, merged, neighbour_levels
from bracket.operators.update import _lower_nodes, _upper_nodes, finished_with, in_batches, merged_delta
from bracket.session import written
from bracket.sources.store import complete_versions

ABOVE = -2


@dataclass(frozen=True)
class Written:
    """What an update wrote."""

    version: int
    buckets: int
    cells: int
    nodes: int


class Store:
    """A tree under a path. update() makes a new version; tree() reads the current one."""

    def __init__(self, spark: SparkSession, path: str, spec: CubeSpec, buckets: int = MAX_BUCKETS):
        self.spark, self.path, self.spec, self.buckets = spark, path.rstrip("/"), spec, buckets
        self.cut = spec.cut_level(buckets)

    # Versions ----------------------------------------------------------------------------------------

    def versions(self) -> list[int]:
        """Complete versions, rising."""
        return complete_versions(self.spark, self.path)

    def commit(self, version: int) -> dict:
        """What a version's marker says."""
        return json.loads(self.spark.read.text(f"{self.path}/commits/v={version}").first()[0])

    def current(self) -> int | None:
        return max(self.versions(), default=None)

    def _rows(self, version: int | None) -> DataFrame | None:
        return None if version is None else self.spark.read.parquet(f"{self.path}/buckets/v={version}")

    # Reading -----------------------------------------------------------------------------------------

    def _read(self, kind: str, rows: DataFrame) -> DataFrame:
        """Stored rows of the buckets' current files."""
        numbers = [r["v"] for r in rows.select("v").distinct().collect()]  # at most one a bucket
        parts = [self.spark.read.option("basePath", f"{self.path}/{kind}").schema(self._schema(kind)).parquet(f"{self.path}/{kind}/v={v}") for v in sorted(numbers)]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out.join(F.broadcast(rows.select("cut", "v")), ["cut", "v"], "left_semi")

    def _schema(self, kind: str) -> str:
        key, spec = "string" if self.spec.wide else "long", self.spec
        ends = ", ".join(f"lo_{i + 1} int, hi_{i + 1} int" for i in range(spec.d))
        sums = ", ".join(f"{s} {'decimal(38,0)' if s in WIDE_SUMMARY else 'long'}" for s in SUMMARY)
        if kind == "cells":
            own = f"z {key}, " + ", ".join(f"{c} int" for c in spec.codes) + ", item_cnt long, val long, parent_level int"
        else:
            own = f"level int, prefix {key}, parent_level int, deepest_child_level int, n_children int, {ends}, {sums}"
        return f"{own}, v int, cut {key}"

    def _levels(self, rows: DataFrame) -> DataFrame:
        """Bucket rows with the levels that they share with the buckets before and after."""
        w = Window.orderBy("cut")
        level = lambda a, b: F.coalesce(common_level(self.spec, F.col(a), b), F.lit(-1))
        return rows.withColumn("lcp_prev", level("z", F.lag("last").over(w))).withColumn("lcp_next", level("last", F.lead("z").over(w)))

    def tree(self, version: int | None = None) -> SummaryTree:
        """The tree of a version, the current one if none is named."""
        spec, rows = self.spec, self._rows(self.current() if version is None else version)
        if rows is None:
            raise ValueError(f"nothing is stored under {self.path}")
        near = self._levels(rows)
        edge = F.broadcast(near.select("cut", F.greatest("lcp_prev", "lcp_next").alias("_edge")))
        placed = F.when(F.col("parent_level") == ABOVE, F.col("_edge")).otherwise(F.col("parent_level"))
        cells = self._read("cells", rows).join(edge, "cut").withColumn("parent_level", placed).select("z", "cut", *spec.codes, "item_cnt", "val", "parent_level")
        lower = self._read("nodes", rows).join(edge, "cut").withColumn("parent_level", placed)
        upper = _upper_nodes(near, spec)
        tops = near.select("cut", "z", "top_level", F.greatest("lcp_prev", "lcp_next").alias("parent_level"))
        lone = tops.where(F.col("top_level") == spec.levels).select("z", "parent_level")
        heads = tops.where(F.col("top_level") < spec.levels).select(F.col("top_level").alias("level"), prefix(spec, F.col("top_level")).alias("prefix"), "parent_level")
        made = finished_with(upper, lone, heads, spec)
        return SummaryTree(spec, cells, made.unionByName(lower.select(*made.columns)), kept=True)

    # Writing -----------------------------------------------------------------------------------------

    def create(self, cells: DataFrame) -> Written:
        """The first version, from cells (codes, item_cnt, val)."""
        return self._publish(keyed(cells.select(*self.spec.codes, "item_cnt", "val"), self.spec, self.buckets), None, {})

    def update(self, delta: DataFrame, batch_size: int | None = None, note: dict | None = None) -> list[Written]:
        """Apply a delta (codes, item_cnt and val as changes), at once or so many cells at a time. Only its buckets are read and written."""
        spec, out = self.spec, []
        parts = [merged_delta(delta, spec, self.buckets)] if batch_size is None else in_batches(delta, spec, batch_size, self.buckets)
        for part in parts:
            narrow = written(part, "delta")
            rows = self._rows(self.current())
            touched = [r["cut"] for r in narrow.select("cut").distinct().collect()]  # at most MAX_BUCKETS
            if not touched:
                continue
            if rows is None:
                fresh = narrow.where("item_cnt > 0")
            else:
                mine = rows.where(F.col("cut").isin(touched))
                old = self._read("cells", mine).where(F.col("cut").isin(touched)) if not mine.isEmpty() else None
                fresh = narrow.where("item_cnt > 0") if old is None else merge_cells(old, narrow, spec, self.buckets)
            out.append(self._publish(fresh, touched, note or {}))
        return out

    def _publish(self, cells: DataFrame, touched: list | None, note: dict) -> Written:
        spec, before = self.spec, self.current()
        version = 0 if before is None else before + 1
        many = max(1, int(self.spark.conf.get("spark.sql.shuffle.partitions")))

        def put(df: DataFrame, kind: str, order: list[str]) -> DataFrame:
            target = f"{self.path}/{kind}/v={version}"
            df.repartitionByRange(many, "cut", *order).sortWithinPartitions("cut", *order).write.mode("overwrite").partitionBy("cut").parquet(target)
            return self.spark.read.option("basePath", f"{self.path}/{kind}").schema(self._schema(kind)).parquet(target)

        fresh = written(cells, "fresh")
        # Neighbours inside buckets only: what lies above the cut is told by bucket rows.
        inside = neighbour_levels(fresh, spec, across=False)
        leaves = put(inside.withColumn("parent_level", F.when(F.col("parent_level") < 0, ABOVE).otherwise(F.col("parent_level"))).drop("lcp_prev", "lcp_next"), "cells", ["z"])
        lower = finished(_lower_nodes(inside, spec, self.cut), inside, spec)
        block = F.substring("prefix", 1, spec.hex_width(self.cut)) if spec.wide else F.call_function("shiftright", F.col("prefix"), F.element_at(F.array(*[F.lit(max(0, spec.key_shift(self.cut) - spec.key_shift(k))) for k in range(spec.levels + 1)]), F.col("level") + 1))
        nodes = put(lower.withColumn("parent_level", F.when(F.col("parent_level") < 0, ABOVE).otherwise(F.col("parent_level"))).withColumn("cut", block), "nodes", ["level", "prefix"])
        tops = nodes.groupBy("cut").agg(F.min("level").alias("top_level"))
        one = leaves.select("cut", "z", *spec.codes, *cell_summary()).groupBy("cut").agg(F.min("z").alias("z"), F.max("z").alias("last"), *_ranges(spec), *merged())
        rows = one.join(tops, "cut", "left").withColumn("top_level", F.coalesce("top_level", F.lit(spec.levels))).withColumn("v", F.lit(version))
        if before is not None:
            others = self._rows(before)
            rows = others.where(~F.col("cut").isin(touched)).unionByName(rows.select(*others.columns))
        rows.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/buckets/v={version}")
        out = Written(version, len(touched) if touched is not None else rows.count(), leaves.count(), nodes.count())
        marker = json.dumps({"spec": spec.to_json(), "buckets": self.buckets, "note": note})
        self.spark.createDataFrame([(marker,)], "marker string").coalesce(1).write.mode("overwrite").text(f"{self.path}/commits/v={version}")
        return out

    def compact(self) -> Written:
        """Write all buckets into one version, so that a read opens the files of one."""
        rows = self._rows(self.current())
        cells = self._read("cells", rows).select("z", "cut", *self.spec.codes, "item_cnt", "val")
        return self._publish(cells, [r["cut"] for r in rows.select("cut").collect()], {"compacted": True})


def open_store(spark: SparkSession, path: str) -> Store:
    """A store that exists, with the cube and the buckets that its last marker names."""
    probe = Store(spark, path, CubeSpec("probe", (Dimension("any", 1),)))
    version = probe.current()
    if version is None:
        raise ValueError(f"nothing is stored under {path}")
    marker = probe.commit(version)
    return Store(spark, path, CubeSpec.from_json(marker["spec"]), marker["buckets"])
