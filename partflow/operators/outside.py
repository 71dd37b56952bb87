"""Partitioners outside the iterative class, and a control that does nothing but place what is new.

The elimination tree changes shape when an edge comes or goes, and a cut of it follows from the whole tree: there is no
region to resume from. It serves as a baseline and as a counter-example.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, edge_mix, mix
from partflow.operators.rebalance import rebalance_only
from partflow.operators.updates import apply_updates, arcs
from partflow.plans.ordering import ranked
from partflow.plans.state import PartitionState
from partflow.storage import Workspace


def partial_forest(frames: Iterator) -> Iterator:
    """The elimination forest (child, parent) of the links (low, high) in one partition: fewer rows than its vertices."""
    import pandas as pd

    got = pd.concat([pd.DataFrame({"low": [], "high": []}, dtype="int64"), *frames]).sort_values(["high", "low"])
    root: dict = {}
    tree: dict = {}

    def find(x):
        at = x
        while (up := root.setdefault(at, at)) != at:
            root[at] = root[up] if up in root else up
            at = up
        return at

    for low, high in zip(got["low"].tolist(), got["high"].tolist(), strict=True):
        top = find(low)
        root.setdefault(high, high)
        if top != high:
            tree[top] = root[top] = high
    yield pd.DataFrame({"low": list(tree), "high": list(tree.values())}, dtype="int64")


def elimination_forest(links: DataFrame) -> DataFrame:
    """(low, high): the parent of each vertex in the order of ranks. Forests of partitions merge by halves, as the forest of
    a union is the forest of the union of forests; the last one has a row a vertex."""
    ws = Workspace(links.sparkSession, "forest")
    parts = max(1, links.sparkSession.sparkContext.defaultParallelism)
    forest = links.repartition(parts, "high").mapInPandas(partial_forest, "low long, high long")
    turn = 0
    while parts > 1:
        parts, turn = -(-parts // 2), turn + 1
        forest = ws.keep(forest, f"half{turn}", free=False).repartition(parts).mapInPandas(partial_forest, "low long, high long")
    return forest


def cut_tree(weights: DataFrame, forest: DataFrame, k: int, cap: int) -> DataFrame:
    """(rank, part): pieces of the tree, each of at most a part's share of the weight, packed into k parts, largest first.

    One task holds a few numbers a vertex.
    """
    rows = weights.select("rank", "weight").join(forest.select(F.col("low").alias("rank"), F.col("high").alias("parent")), "rank", "left").select("rank", "weight", F.coalesce("parent", F.lit(-1).cast("long")).alias("parent"))

    def run(frames):
        import pandas as pd

        got = pd.concat([pd.DataFrame({"rank": [], "weight": [], "parent": []}, dtype="int64"), *frames]).sort_values("rank")
        names, weight, parent = (got[c].tolist() for c in ("rank", "weight", "parent"))
        place = {r: i for i, r in enumerate(names)}
        # A piece is a third of a part at most, so that pieces pack well; a child's open piece joins its parent's if both fit.
        most = max(1, cap // 3)
        piece, held = list(range(len(names))), list(weight)
        for i, up in enumerate(parent):
            if up in place and held[i] + held[place[up]] <= most:
                j = place[up]
                held[j] += held[i]
                held[i] = 0
                piece[i] = j
        top = list(range(len(names)))
        for i in reversed(range(len(names))):
            top[i] = i if piece[i] == i else top[piece[i]]
        load, part = [0] * k, {}
        for i in sorted((i for i in range(len(names)) if piece[i] == i), key=lambda i: (-held[i], i)):
            p = min(range(k), key=lambda p: (load[p], p))
            load[p] += held[i]
            part[i] = p + 1
        yield pd.DataFrame({"rank": names, "part": [part[t] for t in top]}, dtype="int64")

    return rows.coalesce(1).mapInPandas(run, "rank long, part int")


def elimination_tree_edges(edges: DataFrame, k: int, eps_ppm: int = 100_000, seed: int = 42) -> PartitionState:
    """Vertices by rising degree, their elimination forest, balanced pieces of it; an edge goes with its lower end.

    What a vertex of many own edges leaves above the capacity moves by hash.
    """
    ws = Workspace(edges.sparkSession, "elimination")
    edges, n = ws.counted(edges.select("u", "v"), "edges")
    degree = arcs(edges).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d")).withColumn("h", mix("v", seed))
    ranks = ws.keep(ranked(ws, degree, [F.col("d"), F.col("h"), F.col("v")], "rank", "degrees").select("v", "rank"), "ranks", free=False)
    both = edges.join(ranks.select(F.col("v").alias("u"), F.col("rank").alias("ru")), "u").join(ranks.select("v", F.col("rank").alias("rv")), "v")
    placed = ws.keep(both.select("u", "v", F.least("ru", "rv").alias("low"), F.greatest("ru", "rv").alias("high")), "placed", free=False)
    own = placed.groupBy(F.col("low").alias("rank")).agg(F.count("*").alias("weight"))
    weights = ranks.select("rank").join(own, "rank", "left").select("rank", F.coalesce("weight", F.lit(0)).alias("weight"))
    cut = cut_tree(weights, elimination_forest(placed.select("low", "high")), k, capacity(n, k, eps_ppm))
    parts = ws.keep(placed.join(cut.select(F.col("rank").alias("low"), "part"), "low").select("u", "v", "part"), "parts", free=False)
    return PartitionState("edges", edges, ws.keep(rebalance_only(parts, "edges", k, eps_ppm, seed), "assign", free=False), k, eps_ppm)


def inc_hash(state: PartitionState, delta: DataFrame, seed: int = 42) -> PartitionState:
    """A control: new elements are placed by hash, nothing else moves. Parts may leave their balance."""
    from partflow.operators.updates import vertices

    ws = Workspace(state.edges.sparkSession, "control")
    edges = ws.keep(apply_updates(state.edges, delta), "edges", free=False)
    order = edge_mix(seed=seed) if state.kind == "edges" else mix("v", seed)
    want = edges if state.kind == "edges" else vertices(edges)
    placed = want.join(state.assign.select(*state.key, "part"), state.key, "left").select(*state.key, F.coalesce("part", order % state.k + 1).cast("int").alias("part"))
    if state.kind == "vertices":
        placed = placed.withColumn("is_start", F.lit(True))
    return PartitionState(state.kind, edges, ws.keep(placed, "assign", free=False), state.k, state.ppm)
