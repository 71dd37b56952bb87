"""Connected components by alternating star contraction, in a logarithmic number of rounds.

Every round replaces links by links to the least neighbour, first from larger neighbours, then from smaller ones. A
node's neighbours never meet in one row or task: minima are aggregated before the shuffle, and the join back to the
links is one that adaptive execution can split at a hub.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.storage import Workspace


def forest(frames: Iterator) -> Iterator:
    """Of the links (a, b) in one partition, those that join two trees: fewer than its nodes."""
    import pandas as pd

    root: dict = {}

    def find(x):
        while (up := root.setdefault(x, x)) != x:
            root[x] = x = root[up]
        return x

    for frame in frames:
        kept = []
        for a, b in zip(frame["a"].tolist(), frame["b"].tolist(), strict=True):
            p, q = find(a), find(b)
            if p != q:
                root[max(p, q)] = min(p, q)
                kept.append((a, b))
        yield pd.DataFrame(kept, columns=["a", "b"], dtype="int64")


def connected_components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node of ``links`` (a, b: whole numbers); a component is named by its least node.

    Links of a node to itself keep the node. Null ends are ignored. No links give no rows.
    """
    ws = Workspace(links.sparkSession, "components")
    rows = links.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a IS NOT NULL AND b IS NOT NULL")
    nodes = ws.keep(rows.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "nodes", compact=True)
    stars = rows.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).mapInPandas(forest, "a long, b long").distinct()
    stars, mark = _mark(ws.keep(stars, "round0", compact=True))
    for turn in range(1, max_rounds + 1):
        if not mark[0]:
            break
        both = stars.unionByName(stars.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a")
        after = small.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))).distinct()
        before, (stars, mark) = mark, _mark(ws.keep(after, f"round{turn}", compact=True))
        if turn > 1:
            ws.drop(f"round{turn - 2}")
        if mark == before:
            break
    else:
        raise RuntimeError(f"no fixpoint in {max_rounds} rounds")
    return nodes.join(stars.withColumnRenamed("a", "node"), "node", "left").select("node", F.coalesce("b", "node").alias("component"))


def _mark(stars: DataFrame) -> tuple[DataFrame, tuple]:
    """The links and what tells two sets of them apart: their number and two sums."""
    h = F.xxhash64("a", "b")
    row = stars.agg(F.count("*"), F.sum(h.bitwiseAND(F.lit(0xFFFFFFFF))), F.sum(F.shiftrightunsigned(h, 32))).first()
    return stars, tuple(row)
