"""What SQL users cannot get from built-in functions: table functions, a skewness aggregate, a sampler."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType


@udtf(returnType=StructType([StructField("src", LongType()), StructField("dst", LongType())]))
class Arcs:
    """``arcs(u, v)``: an edge both ways."""

    def eval(self, u: int, v: int) -> Iterator[tuple]:
        yield u, v
        yield v, u


@udtf(returnType=StructType([StructField("part", IntegerType())]))
class Parts:
    """``parts(k)``: the numbers of k parts."""

    def eval(self, k: int) -> Iterator[tuple]:
        for p in range(1, k + 1):
            yield (p,)


@udtf(returnType=StructType([StructField("seq", LongType()), StructField("op", StringType()), StructField("u", LongType()), StructField("v", LongType())]))
class ExpandUpdate:
    """``expand_update(json)``: unit updates of ``{"seq": n, "insert": [[u, v], ...], "delete": [[u, v], ...]}``, deletions first."""

    def eval(self, text: str) -> Iterator[tuple]:
        if not text:
            return
        batch = json.loads(text)
        seq = batch.get("seq", 0)
        for op in ("delete", "insert"):
            for u, v in batch.get(op, []):
                yield seq, op, u, v
                seq += 1


@pandas_udf(DoubleType())
def gini(size: pd.Series) -> float:
    """Gini coefficient of sizes, by group: 0 if all are equal. For tables of a row a part."""
    x = size.sort_values().to_numpy(float)
    n, total = len(x), x.sum()
    return float((2 * (x * range(1, n + 1)).sum() / (n * total)) - (n + 1) / n) if n and total else 0.0


@pandas_udf(LongType())
def power_draw(u: pd.Series, n: pd.Series, power: pd.Series) -> pd.Series:
    """A whole number under ``n`` from a uniform ``u``, small ones more likely the larger ``power``: a power-law sampler."""
    return (u.pow(1.0 + power) * n).astype("int64")


def cosine(a: Column, b: Column) -> Column:
    """Cosine similarity of two arrays of numbers, by built-in functions; null for a zero vector."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, z: s + z)
    norm = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(norm > 0, dot(a, b) / norm)


def gini_by_window(sizes: DataFrame) -> DataFrame:
    """The same as :func:`gini` by a window over one row a part."""
    turn = F.row_number().over(Window.orderBy("size", "part"))
    rows = sizes.withColumn("i", turn)
    return rows.agg((2 * F.sum(F.col("i") * F.col("size")) / (F.count("*") * F.sum("size")) - (F.count("*") + 1) / F.count("*")).alias("gini"))


def register(spark: SparkSession) -> None:
    """Makes ``arcs``, ``parts``, ``expand_update``, ``gini`` and ``power_draw`` callable from SQL."""
    spark.udtf.register("arcs", Arcs)
    spark.udtf.register("parts", Parts)
    spark.udtf.register("expand_update", ExpandUpdate)
    spark.udf.register("gini", gini)
    spark.udf.register("power_draw", power_draw)
