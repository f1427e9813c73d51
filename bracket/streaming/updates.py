"""Continuous updates: pre-aggregated deltas from micro-batches, windows with watermarks, standing boxes."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from bracket.model import CubeSpec
from bracket.operators.cells import keyed
from bracket.operators.maintain import Store
from bracket.session import shared_path, ship


def read_stream(spark: SparkSession, path: str, schema, files: int = 4) -> DataFrame:
    """A stream of Parquet files; `files` a batch is the batch-size knob."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def write_deltas(facts: DataFrame, spec: CubeSpec, measure: str | None, target: str, checkpoint: str) -> StreamingQuery:
    """Append each micro-batch's changed cells to target/batch=<id>. A replayed batch overwrites itself. Late rows are as good as any: changes add up in any order."""

    def step(batch: DataFrame, number: int) -> None:
        val = F.coalesce(F.sum(measure), F.lit(0)).cast("long") if measure else F.count("*")
        cells = batch.groupBy(*spec.codes).agg(F.count("*").alias("item_cnt"), val.alias("val"))
        cells.write.mode("overwrite").parquet(f"{target}/batch={number}")

    return facts.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def maintain_tree(facts: DataFrame, measure: str | None, store: Store, checkpoint: str) -> StreamingQuery:
    """Keep a stored tree up to date with a stream: each micro-batch's changed cells become an update of their buckets alone.

    Late rows are as good as any. A replayed batch is known by its number, which the version's marker holds, and is left out.
    """
    spec = store.spec

    def step(batch: DataFrame, number: int) -> None:
        version = store.current()
        if version is not None and store.commit(version)["note"].get("batch", -1) >= number:
            return
        val = F.coalesce(F.sum(measure), F.lit(0)).cast("long") if measure else F.count("*")
        store.update(batch.groupBy(*spec.codes).agg(F.count("*").alias("item_cnt"), val.alias("val")), note={"batch": number})

    return facts.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def current_cells(spark: SparkSession, spec: CubeSpec, target: str, base: DataFrame | None = None) -> DataFrame:
    """Base and all deltas merged on read."""
    deltas = spark.read.parquet(target).select(*spec.codes, "item_cnt", "val")
    both = deltas if base is None else deltas.unionByName(base.select(*spec.codes, "item_cnt", "val"))
    return keyed(both.groupBy(*spec.codes).agg(F.sum("item_cnt").alias("item_cnt"), F.sum("val").alias("val")).where("item_cnt > 0"), spec)


def compact(spark: SparkSession, spec: CubeSpec, target: str, into: str) -> None:
    """Write the merged cells as one table, clustered by key."""
    current_cells(spark, spec, target).sortWithinPartitions("z").write.mode("overwrite").parquet(into)


def deduplicated(events: DataFrame, key: str = "event_id", time: str = "ts", late: str = "1 hour") -> DataFrame:
    """Without repeats inside the watermark."""
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark([key])


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 hour", keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    return _windowed(events.withWatermark("ts", late), F.window("ts", width), keys)


def sliding(events: DataFrame, width: str = "1 hour", slide: str = "15 minutes", late: str = "1 hour") -> DataFrame:
    return _windowed(events.withWatermark("ts", late), F.window("ts", width, slide), ())


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return _windowed(events.withWatermark("ts", late), F.session_window("ts", gap), ("user_id",))


def _windowed(events: DataFrame, window, keys: tuple[str, ...]) -> DataFrame:
    grouped = events.groupBy(window.alias("w"), *keys).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return grouped.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n", "cents")


def standing_bracket(facts: DataFrame, spec: CubeSpec, box: list[tuple[int, int]], measure: str) -> DataFrame:
    """The running count and sum inside one box, per micro-batch of a stream in complete mode."""
    inside = F.lit(True)
    for c, (a, b) in zip(spec.codes, box, strict=True):
        inside = inside & F.col(c).between(a, b)
    return facts.where(inside).groupBy().agg(F.count("*").alias("items"), F.coalesce(F.sum(measure), F.lit(0)).cast("long").alias("total"))


def standing_state(facts: DataFrame, spec: CubeSpec, boxes: list[list[tuple[int, int]]], measure: str) -> DataFrame:
    """Running items and total of many standing boxes, kept as state by box across micro-batches and emitted whenever they change."""

    def step(key, batches, state):
        items, total = state.get if state.exists else (0, 0)
        for batch in batches:
            items, total = items + int(batch["items"].sum()), total + int(batch["total"].sum())
        state.update((items, total))
        yield pd.DataFrame({"qid": [key[0]], "items": [items], "total": [total]})

    ship(facts.sparkSession)
    inside = []
    for qid, box in enumerate(boxes):
        test = F.lit(True)
        for c, (a, b) in zip(spec.codes, box, strict=True):
            test = test & F.col(c).between(a, b)
        inside.append(F.when(test, F.lit(qid).cast("long")))
    rows = facts.select(F.explode(F.array_compact(F.array(*inside))).alias("qid"), F.lit(1).cast("long").alias("items"), F.col(measure).cast("long").alias("total"))
    return rows.groupBy("qid").applyInPandasWithState(step, "qid long, items long, total long", "items long, total long", "update", "NoTimeout")


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now and give its result as a table in the shared folder; in complete mode each batch replaces the last."""
    spark, schema = stream.sparkSession, stream.schema
    target, log = shared_path(spark, name), shared_path(spark, f"{name}-log")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", target).option("checkpointLocation", log).trigger(availableNow=True).start()
    else:
        replace = lambda batch, _: batch.write.mode("overwrite").parquet(target)
        query = stream.writeStream.outputMode(mode).foreachBatch(replace).option("checkpointLocation", log).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(schema).parquet(target)


def each_batch(stream: DataFrame, checkpoint: str, step: Callable[[DataFrame, int], None]) -> None:
    """Run a function on every micro-batch that is there now."""
    stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
