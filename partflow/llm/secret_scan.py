r"""Secret scan with an incremental blob ledger, in DataFrame functions only.

Every text version is addressed by its SHA-256. The ledger holds one row for each (blob, rule version) already
scanned; a run scans only the pairs that it lacks, appends them, and joins the findings back to all documents
(paths) that hold the blob.

Defined results. A null text is the empty text. Repeated rows each get their own result row. Offsets are code
points, the end exclusive. Letters of the assign keywords match in either ASCII case. Other columns are ignored. An
empty table gives no rows. A text without matches has counts 0, an empty ``spans`` and the SHA-256 of the empty string.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, maybe_in, table, text_or_empty
from partflow.storage import listed

# The patterns and least lengths of the contract, rule version 1. `[0-9a-f]+` and `AKIA[A-Z0-9]+` of at
# least n characters are written with the bound inside: a run either has it from its leftmost start or from none.
RULES_VERSION = 1
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
LEAST_ASSIGNED = 12
KINDS = ("assign", "access", "hex")

LEDGER_SCHEMA = "blob string, rules int, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def blobs(docs: DataFrame) -> DataFrame:
    """doc_id, content and blob (its address) of every row."""
    return docs.select("doc_id", text_or_empty().alias("content")).withColumn("blob", F.sha2("content", 256))


def scan(unseen: DataFrame) -> DataFrame:
    """Findings of each blob: (blob, content) to rows of LEDGER_SCHEMA without the version.

    Matches come without offsets, so an offset is summed from the pieces between matches and the matches before.
    """

    def found(kind: str, pattern: str, value):
        return F.struct(
            F.lit(KINDS.index(kind)).alias("k"),
            F.arrays_zip(
                F.regexp_extract_all("content", F.lit(pattern), F.lit(0)).alias("match"),
                F.transform(value, F.char_length).alias("held"),
                F.transform(F.split("content", pattern, -1), F.char_length).alias("gap"),
            ).alias("seen"),
        )

    whole = lambda p: F.regexp_extract_all("content", F.lit(p), F.lit(0))
    hits = unseen.where(F.col("content").rlike(HEX) | F.col("content").rlike(ACCESS) | F.col("content").rlike(ASSIGN))
    kinds = hits.select("blob", F.explode(F.array(found("assign", ASSIGN, F.regexp_extract_all("content", F.lit(ASSIGN), F.lit(2))), found("access", ACCESS, whole(ACCESS)), found("hex", HEX, whole(HEX)))).alias("of"))
    each = kinds.select("blob", F.col("of.k").alias("k"), F.posexplode("of.seen").alias("i", "one"))
    length = F.coalesce(F.char_length("one.match"), F.lit(0))
    upto = Window.partitionBy("blob", "k").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    spans = (
        each.select("blob", "k", F.col("one.held").alias("held"), length.alias("len"), F.sum(F.col("one.gap") + length).over(upto).alias("end"), F.col("one.match").isNotNull().alias("real"))
        .where(F.col("real") & ((F.col("k") > 0) | (F.col("held") >= LEAST_ASSIGNED)))
        .select("blob", F.struct((F.col("end") - F.col("len")).alias("start"), "k", "end").alias("span"))
    )
    name = F.array(*map(F.lit, KINDS))
    line = F.array_join(F.transform(F.array_sort("all"), lambda s: F.concat_ws(":", F.get(name, s["k"]), s["start"], s["end"])), ",")
    count = lambda i: F.count_if(F.col("span.k") == i)
    lines = spans.groupBy("blob").agg(F.collect_list("span").alias("all"), *[count(i).alias(f"n_{kind}") for i, kind in enumerate(KINDS)]).withColumn("spans", line).drop("all")
    none = unseen.select("blob").join(lines, "blob", "left")
    return none.select("blob", *[F.coalesce(f"n_{k}", F.lit(0)).cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(F.coalesce("spans", F.lit("")), 256).alias("base_sha256"), F.coalesce("spans", F.lit("")).alias("spans"))


class BlobLedger:
    """Findings by (blob, rule version), as Parquet in a shared folder: ``rules=r/update=i``, one folder for each update.

    What the ledger holds is what lies in the folder, so a ledger opened again, in this session or another, goes on where
    the last one stopped. An update that failed half way has no success mark; it counts for nothing and is written anew.
    """

    def __init__(self, spark: SparkSession, path: str, rules: int = RULES_VERSION) -> None:
        self.spark, self.path, self.rules = spark, path, rules

    @property
    def folder(self) -> str:
        return f"{self.path}/rules={self.rules}"

    def updates(self) -> list[int]:
        """Numbers of the updates that are complete."""
        found = [name for name in listed(self.spark, self.folder) if name.startswith("update=")]
        return sorted(int(name[7:]) for name in found if "_SUCCESS" in listed(self.spark, f"{self.folder}/{name}"))

    def known(self) -> DataFrame:
        done = self.updates()
        if not done:
            return self.spark.createDataFrame([], LEDGER_SCHEMA)
        return self.spark.read.schema(LEDGER_SCHEMA).parquet(*[f"{self.folder}/update={i}" for i in done])

    def update(self, docs: DataFrame) -> int:
        """Scans the blobs of ``docs`` that the ledger lacks under this rule version; the number of the update."""
        done, content = self.updates(), blobs(docs)
        if done:
            # Only addresses are compared; contents move for unseen blobs alone.
            unseen = Workspace(self.spark, "ledger").keep(content.select("blob").distinct().join(self.known().select("blob"), "blob", "left_anti"), "unseen", merge=True)
            content = maybe_in(content, unseen, "blob").join(unseen, "blob", "left_semi")
        new = content.groupBy("blob").agg(F.first("content").alias("content"))
        number = max(done, default=-1) + 1
        rows = scan(new).withColumn("rules", F.lit(self.rules)).select(*[x.split()[0] for x in LEDGER_SCHEMA.split(", ")])
        rows.repartition(self.spark.sparkContext.defaultParallelism).write.mode("overwrite").parquet(f"{self.folder}/update={number}")
        return number

    def paths(self, docs: DataFrame) -> DataFrame:
        """A row of findings for every row of ``docs``, all of whose blobs are in the ledger."""
        return blobs(docs).select("doc_id", "blob").join(self.known().drop("rules"), "blob").drop("blob")


def op9_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table is committed twice, the second time to the ledger opened again: that update finds every blob known and scans none."""
    docs = table(spark, sf_dir, "documents")
    path = Workspace(spark, "op9").path("ledger")
    for _ in range(2):
        ledger = BlobLedger(spark, path)
        ledger.update(docs)
    return ledger.paths(docs).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")
