"""The corpus pipeline: five stages from documents to packed training sequences.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the next stage's docs.
Stages but the last return the columns of their input, whatever their names. Nulls: a null text counts as empty, a null doc_id is an id like
any other and comes last where ids are ordered; repeated rows and repeated ids are judged row by row, and only the near-copy stage
lets one of several equal rows stay; an empty table gives no rows in every stage. ORACLE_SQL is None: the classifier and the fingerprints are not expressible in SQL;
tests/llm hold the stages against brute-force versions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bracket.llm import linededup, nearcopies, packing, quality, rules
from bracket.llm.entries import VOCABULARY, table
from bracket.session import fresh, written


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents whose calibrated quality score is below the threshold. The model learns from labelled rows of docs."""
    model, score = quality.train(docs, table(spark, sf_dir, "labels")), fresh(docs, "score")
    return quality.scored(docs, model, score=score).where(F.col(score) >= quality.THRESHOLD).drop(score)


def apply_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that a quality rule rejects."""
    return rules.passing(docs)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Take recurring lines out; n_chars follows the text. Documents stay."""
    kept = linededup.dedup_lines(docs, counts=None)
    return kept.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else kept


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one row of each group of near copies: the least doc_id, null after all others; of different texts under it, the least text hash.

    No contract of a query binds this stage: near copies are texts whose five-word shingles have a Jaccard similarity of 0.8 or more. SimHash
    fingerprints and BK-trees give the first links, which the shingles confirm; an exact search adds those the fingerprints miss.
    """
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "tx")
    key, tx, hit = fresh(docs, "least_id"), fresh(docs, "least_tx"), fresh(docs, "in_group")
    copies = written(nearcopies.near_copies(docs), "copies")
    groups = written(copies.groupBy("label").agg(F.count("*").alias("k"), F.min(place).alias("first")), "groups")
    shared = written(copies.join(groups.where("k > 1"), "label").select(F.col("tx").alias(tx)).distinct(), "shared")
    # Rows without a copy stay where they are; only marked ones, with all of a group's texts among them, are dealt out.
    seen = nearcopies.marked(docs.withColumn(tx, linededup.text_key(F.col("text"))), shared, tx, hit)
    least = groups.select(F.col("first.doc_id").alias(key), F.col("first.tx").alias(tx))
    least = nearcopies.marked(least, shared, tx, hit).where(F.col(hit)).drop(hit)
    chosen = seen.where(F.col(hit)).join(least, tx).where(F.col("doc_id").eqNullSafe(F.col(key))).dropDuplicates(["doc_id", tx])
    return seen.where(~F.col(hit)).select(docs.columns).unionByName(chosen.select(docs.columns))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Tokenize and pack."""
    return packing.pack_documents(docs, VOCABULARY)


STAGES = [("quality_classifier", classify), ("quality_rules", apply_rules), ("line_dedup", drop_lines), ("simhash_near_dedup", drop_near_copies), ("best_fit_packing", pack)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
