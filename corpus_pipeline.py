"""The corpus pipeline: language ID, exact dedup, near dedup, mixture, packing, each stage on what the last one kept.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of ``docs``. Every
stage works on whole texts and all rows, and its decisions take effect: rejected rows and copies go, and a document
that the mixture takes twice comes twice.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm import exact_dedup, jaccard_dedup, language_id, mixture, packing
from partflow.llm.common import Workspace


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what language identification rejects. Rows are told apart by doc_id and text, nulls included."""
    rejected = language_id.identify(language_id.from_documents(docs)).where(~F.col("kept")).select("doc_id", "mark").distinct()
    keys = rejected.select(F.col("doc_id").alias("_doc"), F.col("mark").alias("_mark"))
    return docs.join(keys, docs["doc_id"].eqNullSafe(F.col("_doc")) & (F.xxhash64(docs["text"]) == F.col("_mark")), "left_anti")


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the longest original of equal normalised texts, then the smallest doc_id."""
    return exact_dedup.deduplicated(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the smallest doc_id of each group of near copies (nulls last, then by hash of the text).

    Candidates are near by SimHash fingerprint (deletion-variant index) or share a min-hash band. Of them, near copies have
    a Jaccard similarity of 0.8 or more between their sets of five-word shingles; groups are what such pairs connect. Rows are told apart by doc_id and text, nulls included; rows that repeat both stay or go together.
    """
    found = jaccard_dedup.classes(docs)
    stays = F.col("doc_id").eqNullSafe(F.col("component_id")) & (F.col("mark") == F.col("component_mark"))
    drop = found.where(~stays).select(F.col("doc_id").alias("_doc"), F.col("mark").alias("_mark")).distinct()
    return docs.join(drop, docs["doc_id"].eqNullSafe(F.col("_doc")) & (F.xxhash64(docs["text"]) == F.col("_mark")), "left_anti")


def mixture_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats each document as often as the curriculum takes it, in training order.

    Rows are told apart by all their columns, nulls included; equal rows come as often as all of them are taken.
    """
    mark = F.xxhash64(*docs.columns, *[F.col(c).isNull() for c in docs.columns])
    doc = F.coalesce("doc_id", F.lit(0)).alias("_doc")
    planned = mixture.positions(mixture.plan(docs, mark=mark), sort=False).select(doc, F.col("mark").alias("_mark"), "position")
    once = docs.select("*", doc, mark.alias("_mark")).dropDuplicates(["_doc", "_mark"])
    return once.join(planned, ["_doc", "_mark"]).repartitionByRange("position").sortWithinPartitions("position", "doc_id").select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of every document, with their sequence and bucket."""
    return packing.pack(docs)


STAGES = [("language_id", language_stage), ("exact_dedup", exact_stage), ("simhash_near_dedup", near_stage), ("mixture", mixture_stage), ("packing", packing_stage)]

#: Fingerprints, model likelihoods and token ids have no SQL form; tests/llm/test_pipeline.py runs every stage on null and repeated
#: doc_ids, and the operators' tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "pipeline")
    rows = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        rows = ws.keep(stage(spark, rows, sf_dir), name)
    return STAGES[-1][1](spark, rows, sf_dir)
