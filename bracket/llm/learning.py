"""What the trained operators share: a bounded labelled sample, the held-out rule, and scoring by a broadcast function."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bracket.session import written


def held_out(key: Column) -> Column:
    """Rows never learned from: crc32 of the key as text, modulo 4, is 2. A null key is held out too."""
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 4 == 2, F.lit(True))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, rows: int, parts: int = 6) -> DataFrame:
    """At most `rows` labelled documents (doc_id, text, label), those of the least hash, in a few stored parts.

    The labels are cut to the bound first, so the broadcast has at most `rows` narrow rows and texts are filtered before they move.
    Of rows under one doc_id the text of the least hash is taken, so that repeated ids don't break the bound.
    """
    usable = labels.where(F.col(label).isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.min(label).cast("int").alias("label"))
    chosen = usable.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    found = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    one = found.groupBy("doc_id").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("first"), F.first("label").alias("label"))
    return written(one.select("doc_id", F.col("first.text").alias("text"), "label").repartition(parts, "doc_id"), "sample")
