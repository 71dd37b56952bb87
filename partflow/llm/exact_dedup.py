"""Exact deduplication by content sort, in DataFrame functions only.

Rows are range-partitioned by sampled splitters over their normalised text (its head, then its digest) and sorted
externally by all of it; equal neighbours, compared in full, collapse to one row. A text crosses the network once.

Skew. A digest that stands for more than one in HOT_SHARE rows is hot; there are fewer than HOT_SHARE of those, which
bounds their broadcast. The input split is a last part of the sort key of hot texts alone, so splitters can cut between
the copies of a text that holds a large share of all rows; what is left of them, a row for each split, is sorted again.

Defined results. A null text is the empty text, and all empty texts (after normalisation) form one group. A null
doc_id loses ties. Rows that repeat both text and doc_id share ``keep_id``; one of them is kept. Other columns are
ignored, whatever their names. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partflow.llm.common import BLANKS, Workspace, table, text_or_empty

#: Characters of the sort key that splitters are drawn from: no sample carries whole texts to the driver.
HEAD = 64
#: A digest is hot if more than one in so many rows has it.
HOT_SHARE = 10_000


def normalised(text: str = "text"):
    """The text without blanks: one plain replacement each, which is faster than a translation by character."""
    out = text_or_empty(text)
    for blank in BLANKS:
        out = F.replace(out, F.lit(blank), F.lit(""))
    return out


def best_of(doc_id: str = "doc_id"):
    """The order of rows of one text: most code points in the original, then the smallest doc_id."""
    return F.struct(F.char_length(text_or_empty()).alias("points"), F.bitwise_not(doc_id).alias("back"))


def hot_digests(ws: Workspace, digests: DataFrame) -> DataFrame:
    """text_sha256 of the hot texts among rows (text_sha256): fewer than HOT_SHARE rows."""
    many = ws.keep(digests.groupBy("text_sha256").agg(F.count("*").alias("n")).where("n > 1"), "counts", merge=True)
    total = digests.agg(F.count("*").alias("total"))
    return many.crossJoin(F.broadcast(total)).where(F.col("n") * HOT_SHARE > F.col("total")).select("text_sha256")  # one row


def collapsed(ws: Workspace, docs: DataFrame, digests: DataFrame, carry: bool) -> DataFrame:
    """One row for each distinct normalised text: text_sha256, best, group_size and, with ``carry``, the whole row that is best.

    ``digests``: text_sha256 of every row of ``docs``.
    """
    hot = ws.keep(hot_digests(ws, digests), "hot", merge=True).withColumn("hot", F.lit(True))
    load, body, take = [], F.col("body"), []
    if carry:
        load, body, take = [F.struct("*").alias("row")], normalised("row.text"), [F.max_by("row", "best").alias("row")]
    # The text is normalised once, and what is made of it after that.
    rows = docs.select(*load, best_of().alias("best"), normalised().alias("body")).withColumns({"text_sha256": F.sha2("body", 256), "head": F.substring("body", 1, HEAD)})
    rows = rows.join(F.broadcast(hot), "text_sha256", "left").withColumn("split", F.when(F.col("hot"), F.spark_partition_id()).otherwise(-1)).drop("hot")
    placed = (rows.drop("body") if carry else rows).repartitionByRange("head", "text_sha256", "split")
    key = ["head", "text_sha256", "split", "body"]
    first = placed.withColumn("body", body).groupBy(*key).agg(*take, F.max("best").alias("best"), F.count("*").alias("n"))
    first = ws.keep(first.withColumn("body", F.when(F.col("split") >= 0, F.col("body"))), "first")
    again = first.where("split >= 0").repartitionByRange("head", "text_sha256").groupBy("head", "text_sha256", "body").agg(*take, F.max("best").alias("best"), F.sum("n").alias("n"))
    out = ["text_sha256", *(["row"] if carry else []), "best", F.col("n").alias("group_size")]
    return first.where("split < 0").select(*out).unionByName(again.select(*out))


def decide(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept and text_sha256 for every row of ``docs``."""
    ws = Workspace(docs.sparkSession, "exact")
    # Rows without a doc_id may be many of one text: they are numbered within splits, and the first split has the kept one.
    split = F.when(F.col("doc_id").isNull(), F.spark_partition_id()).otherwise(0).alias("split")
    rows = ws.keep(docs.select("doc_id", F.sha2(normalised(), 256).alias("text_sha256"), split), "rows")
    classes = collapsed(ws, docs, rows.select("text_sha256"), False).select("text_sha256", F.bitwise_not("best.back").alias("keep_id"), "group_size")
    classes = classes.join(rows.where("doc_id IS NULL").groupBy("text_sha256").agg(F.min("split").alias("first")), "text_sha256", "left")
    turn = F.row_number().over(Window.partitionBy("doc_id", "text_sha256", "split").orderBy("doc_id"))
    one = (F.col("turn") == 1) & (F.col("doc_id").isNotNull() | (F.col("split") == F.col("first")))
    kept = F.col("doc_id").eqNullSafe(F.col("keep_id")) & one
    return rows.withColumn("turn", turn).join(classes, "text_sha256").select("doc_id", "keep_id", "group_size", kept.alias("kept"), "text_sha256")


def deduplicated(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns. Repeated rows of one doc_id and text stay once."""
    ws = Workspace(docs.sparkSession, "exact")
    return collapsed(ws, docs, docs.select(F.sha2(normalised(), 256).alias("text_sha256")), True).select("row.*")


def op8_content_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decide(table(spark, sf_dir, "documents"))


OP8_SQL = """
WITH n AS (SELECT doc_id, length(coalesce(text, '')) AS points,
                  translate(coalesce(text, ''), ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), '') AS body
           FROM documents),
g AS (SELECT *, first_value(doc_id) OVER (PARTITION BY body ORDER BY points DESC, doc_id) AS keep_id,
             count(*) OVER (PARTITION BY body) AS group_size FROM n)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, sha256(body) AS text_sha256 FROM g
"""
