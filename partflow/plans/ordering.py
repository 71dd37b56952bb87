"""Global places, and the first of a hash order, without a single task that holds them all."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import PRIME
from partflow.storage import Workspace

#: So many rows are ordered as they are.
FEW_ROWS = 10_000
#: Equal slices of the numbers that ``mix`` gives.
HASH_SLICES = 4096


def ranked(ws: Workspace, df: DataFrame, order: list[Column], rank: str, tag: str) -> DataFrame:
    """``df`` with its 0-based place in a global order, without a single-task window.

    Rows are range-partitioned and sorted; a place is the offset of the partition (from its row count; one row for
    each partition) plus the index inside it. The numbered rows are written first, since a second run of the
    sampling could cut the ranges elsewhere.
    """
    ids = ws.keep(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id()), tag)
    part = F.shiftright("_id", 33).alias("_part")
    counts = ids.groupBy(part).agg(F.count("*").alias("_n"))
    before = counts.alias("a").join(counts.alias("b"), F.col("b._part") < F.col("a._part"), "left").groupBy(F.col("a._part").alias("_part")).agg(F.coalesce(F.sum("b._n"), F.lit(0)).alias("_before"))
    return ids.withColumn("_part", part).join(F.broadcast(before), "_part").withColumn(rank, F.col("_before") + F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))).drop("_part", "_id", "_before")


def least(df: DataFrame, n: int, h: Column, key: list[str], few: int = FEW_ROWS) -> DataFrame:
    """The ``n`` rows of least (h, key), where ``h`` is a ``mix``.

    Counts by slice of the hash tell in which slice the last of them lies; those before it are taken whole, and only
    that one is ordered. Up to ``few`` rows are ordered at once. Otherwise ``df`` is read twice, so it should be written.
    """
    if n <= few:
        return df.withColumn("_h", h).orderBy("_h", *key).limit(n).drop("_h")
    rows = df.withColumn("_h", h).withColumn("_slice", F.floor(F.col("_h") * HASH_SLICES / PRIME).cast("int"))
    before = 0
    for r in rows.groupBy("_slice").agg(F.count("*").alias("n")).orderBy("_slice").collect():  # a row a slice
        if before + r["n"] >= n:
            whole, last = rows.where(F.col("_slice") < r["_slice"]), rows.where(F.col("_slice") == r["_slice"])
            return whole.unionByName(last.orderBy("_h", *key).limit(n - before)).drop("_h", "_slice")
        before += r["n"]
    return df
