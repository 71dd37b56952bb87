"""Helpers shared by the training-data operators: table access, shared storage, bounded filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.plans.ordering import ranked  # noqa: F401
from partflow.storage import Workspace

#: Characters of ``[\x20\x09-\x0D]``.
BLANKS = " \t\n\x0b\x0c\r"
#: Bits of the filter of :func:`maybe_in`; its table has at most BITS / 64 rows of 16 bytes (2 MB).
FILTER_BITS = 1 << 23


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(text: Column | str = "text") -> Column:
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))


def maybe_in(big: DataFrame, keys: DataFrame, column: str) -> DataFrame:
    """Rows of ``big`` whose ``column`` may be in ``keys``: one hash, no false negatives.

    The filter is a broadcast of at most ``FILTER_BITS / 64`` rows whatever the size of ``keys``; it only spares
    the shuffle of rows that a later exact join would drop, and passes more of them as it fills.
    """
    at = F.pmod(F.xxhash64(F.col(column)), F.lit(FILTER_BITS))
    bit = F.expr("shiftleft(1L, cast(_at & 63 as int))")
    words = keys.select(at.alias("_at")).select(F.shiftright("_at", 6).alias("_word"), bit.alias("_bit")).groupBy("_word").agg(F.bit_or("_bit").alias("_bits"))
    return (
        big.withColumn("_at", at)
        .withColumn("_word", F.shiftright("_at", 6))
        .join(F.broadcast(words), "_word")
        .where(F.col("_bits").bitwiseAND(bit) != 0)
        .select(*[big[c] for c in big.columns])
    )
