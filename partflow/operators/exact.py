"""Exhaustive optima of tiny graphs, as joins over all assignments. For tests: k to the power of n rows, n at most 12."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity


def exact_search(edges: list[tuple[int, int]], k: int, eps_ppm: int, spark, kind: str = "vertices", old: dict | None = None, items: list | None = None) -> DataFrame:
    """(cut, moved, code): the least (cut, then moved) among balanced assignments, and the first code that has it.

    Digit i of a code in base k is the part, from 0, of the i-th element (vertices or edges in order). ``items``: the
    elements, if some vertices have no edge.
    """
    items = items or (sorted({x for e in edges for x in e}) if kind == "vertices" else sorted(edges))
    n = len(items)
    if n > 12:
        raise ValueError("at most 12 elements")
    cap, at = capacity(n, k, eps_ppm), {x: i for i, x in enumerate(items)}
    digit = lambda i: F.expr(f"cast((id div {k**i}) % {k} as int)")
    rows = spark.range(k**n).select("id", F.array(*[digit(i) for i in range(n)]).alias("p"))
    for j in range(k):
        held = F.aggregate("p", F.lit(0), lambda n, x: n + (x == F.lit(j)).cast("int"))  # noqa: B023
        rows = rows.where(held <= cap)
    total = F.lit(0)
    if kind == "vertices":
        for a, b in edges:
            total = total + (F.col("p")[at[a]] != F.col("p")[at[b]]).cast("int")
    else:
        for x in sorted({y for e in edges for y in e}):
            own = [F.col("p")[at[e]] for e in items if x in e]
            total = total + F.size(F.array_distinct(F.array(*own))) - 1
    moved = F.lit(0)
    for x, p in (old or {}).items():
        if x in at:
            moved = moved + (F.col("p")[at[x]] != p - 1).cast("int")
    best = F.min(F.struct(total.cast("long").alias("cut"), moved.cast("long").alias("moved"), F.col("id").alias("code")))
    return rows.agg(best.alias("b")).select("b.cut", "b.moved", "b.code")
