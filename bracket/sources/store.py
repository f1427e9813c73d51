"""Trees on disk, and facts from other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from bracket.model import CubeSpec
from bracket.operators.tree import SummaryTree
from bracket.session import file_system


#: Rows of a file: files follow the tree's size.
FILE_ROWS = 4_000_000


def save_tree(tree: SummaryTree, path: str, files: int | None = None) -> None:
    """Nodes partitioned by level and clustered by key, cells clustered by key: a box's blocks are few row groups with tight statistics."""
    spark = tree.cells.sparkSession
    files = files or max(8, -(-tree.cells.count() // FILE_ROWS))
    tree.nodes.repartitionByRange(files, "level", "prefix").sortWithinPartitions("level", "prefix").write.mode("overwrite").partitionBy("level").parquet(f"{path}/nodes")
    tree.cells.repartitionByRange(files, "z").sortWithinPartitions("z").write.mode("overwrite").parquet(f"{path}/cells")
    spark.createDataFrame([(tree.spec.to_json(),)], "spec string").coalesce(1).write.mode("overwrite").text(f"{path}/spec")


def open_tree(spark: SparkSession, path: str) -> SummaryTree:
    spec = CubeSpec.from_json(spark.read.text(f"{path}/spec").first()[0])
    nodes = spark.read.parquet(f"{path}/nodes")
    return SummaryTree(spec, spark.read.parquet(f"{path}/cells"), nodes.select(F.col("level").cast("int").alias("level"), *[c for c in nodes.columns if c != "level"]), kept=True)


def read_facts(spark: SparkSession, kind: str, path: str, schema: StructType | str, **options: str) -> DataFrame:
    """Facts from CSV, JSON, ORC or Parquet with a declared schema: nothing is inferred by an extra pass."""
    return spark.read.format(kind).schema(schema).options(**options).load(path)


def publish_version(tree: SummaryTree, path: str, version: int) -> None:
    """Write a version beside the others, then its marker: readers see the old or the new tree, never a mix. No marker is ever overwritten."""
    save_tree(tree, f"{path}/v{version}")
    tree.cells.sparkSession.createDataFrame([(f"v{version}",)], "version string").coalesce(1).write.text(f"{path}/commits/v={version}")


def complete_versions(spark: SparkSession, path: str) -> list[int]:
    """Versions under path whose markers are complete, rising."""
    fs, at = file_system(spark, f"{path}/commits")
    if not fs.exists(at):
        return []
    found = [s.getPath() for s in fs.listStatus(at)]
    return sorted(int(p.getName().removeprefix("v=")) for p in found if fs.exists(file_system(spark, f"{p}/_SUCCESS")[1]))


def open_current(spark: SparkSession, path: str) -> SummaryTree:
    """The last complete version."""
    return open_tree(spark, f"{path}/v{complete_versions(spark, path)[-1]}")


def publish(tree: SummaryTree, name: str) -> None:
    """Temporary views <name>_nodes and <name>_cells for SQL."""
    tree.nodes.createOrReplaceTempView(f"{name}_nodes")
    tree.cells.createOrReplaceTempView(f"{name}_cells")
