"""Repartitioners that start from an old edge-cut partition: lightweight moves, and multilevel with refinement."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import PPM, PRIME, capacity, mix
from partflow.operators.edgecut import greedy_growth, growth_scores
from partflow.operators.updates import apply_updates, arcs, vertices
from partflow.operators.vertexcut import admit
from partflow.plans.local import LOCAL_EDGES, joined, narrow, numbered, refine
from partflow.plans.state import PartitionState
from partflow.storage import Workspace

#: The share of a part that may move to one other part in a half-step, in ppm, and the least such number.
QUOTA_PPM, QUOTA_LEAST = 20_000, 4


def _sizes(assign: DataFrame, k: int) -> dict[int, int]:
    got = {r["part"]: r["n"] for r in assign.groupBy("part").agg(F.sum("weight").alias("n")).collect()}
    return {p: int(got.get(p, 0)) for p in range(1, k + 1)}


def neighbour_weights(links: DataFrame, assign: DataFrame) -> DataFrame:
    """(v, part, n): weight of the arcs (src, dst, w) of a vertex into each part."""
    return links.join(assign.select(F.col("v").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("v"), "part").agg(F.sum("w").alias("n"))


def moved_weights(near: DataFrame, links: DataFrame, moved: DataFrame) -> DataFrame:
    """The same, kept by what ``moved`` (v, own, part) do to their neighbours."""
    change = F.array(F.struct(F.col("own").alias("part"), (-F.col("w")).alias("n")), F.struct(F.col("part"), F.col("w").alias("n")))
    told = links.join(moved.select(F.col("v").alias("dst"), "own", "part"), "dst").select(F.col("src").alias("v"), F.explode(change).alias("x")).select("v", "x.part", "x.n")
    return near.unionByName(told).groupBy("v", "part").agg(F.sum("n").alias("n")).where("n > 0")


def gains(near: DataFrame, assign: DataFrame, targets: DataFrame, up: bool | None, heavy: list[int], origin: DataFrame | None = None, tau: int = 0) -> DataFrame:
    """(v, own, part, gain, weight): the best move of each vertex in one direction (any, if None).

    A move gains neighbours, or leaves a part of ``heavy``; for those, any part of ``targets`` (part, size; a row a part) will
    do, the least loaded if no neighbour is there. With ``origin`` (v, home), a return home counts ``tau`` more and leaving it as much less.
    """
    own = assign.select("v", F.col("part").alias("own"), "weight")
    inside = near.withColumnRenamed("part", "own").withColumnRenamed("n", "inside")
    offers = own.join(near, "v").join(F.broadcast(targets), "part").select("v", "own", "weight", "part", "n", "size")
    if heavy:
        emptiest = targets.agg(F.min(F.struct("size", "part")).alias("e")).select("e.part", "e.size")
        offers = offers.unionByName(own.where(F.col("own").isin(heavy)).crossJoin(F.broadcast(emptiest)).select("v", "own", "weight", "part", F.lit(0).cast("long").alias("n"), "size"))  # one row
    rows = offers.where("part <> own").join(inside, ["v", "own"], "left")
    if up is not None:
        rows = rows.where("part > own" if up else "part < own")
    gain = F.col("n") - F.coalesce("inside", F.lit(0))
    if origin is not None:
        rows = rows.join(origin, "v", "left")
        home = lambda c: F.coalesce((F.col(c) == F.col("home")).cast("long"), F.lit(0))
        gain = gain + tau * (home("part") - home("own"))
    rows = rows.withColumn("gain", gain).where((F.col("gain") > 0) | F.col("own").isin(heavy or [-1]))
    best = F.min(F.struct((-F.col("gain")).alias("less"), "size", "part"))
    return rows.groupBy("v", "own", "weight").agg(best.alias("b")).select("v", "own", F.col("b.part").alias("part"), (-F.col("b.less")).alias("gain"), "weight")


def _admitted(moves: DataFrame, by: str, room: dict[int, int], seed: int) -> DataFrame:
    """The moves of largest gain, up to a weight for each value of ``by``, a number that stands for a part or a pair of parts."""
    spark = moves.sparkSession
    limit = spark.createDataFrame([(p, n) for p, n in room.items() if n > 0], "part int, room long")
    claims = moves.select("v", "own", F.col("part").alias("to"), "gain", "weight", F.col(by).alias("_by")).select("v", "own", "to", "gain", "weight", F.col("_by").cast("int").alias("part"), (-F.col("gain")).alias("score"))
    return admit(claims, limit, ["v"], seed, more=["own", "to", "gain", "weight"], weight="weight").select("v", "own", F.col("to").alias("part"), "gain", "weight")


class Refiner:
    """Moves vertices (v, part, weight) between parts, keeping the weights of their neighbours by part up to date.

    ``local_edges``: a graph of at most so many edges (and twice as many vertices) is refined in one task, with the same result.
    """

    def __init__(self, links: DataFrame, assign: DataFrame, k: int, cap: int, floor: int, origin: DataFrame | None = None, tau: int = 0, seed: int = 42, local_edges: int = LOCAL_EDGES) -> None:
        self.ws = Workspace(links.sparkSession, "refine")
        self.links, self.k, self.cap, self.floor, self.origin, self.tau, self.seed, self.step, self.local_edges = links, k, cap, floor, origin, tau, seed, 0, local_edges
        self.assign, self.n = self.ws.counted(assign.select("v", F.col("part").cast("int").alias("part"), F.col("weight").cast("long").alias("weight")), "assign0")

    def _targets(self) -> DataFrame:
        return self.ws.spark.createDataFrame([(p, n) for p, n in self.size.items() if n < self.cap], "part int, size long")

    def _take(self, moves: DataFrame) -> int:
        """Does the moves, and tells how many."""
        self.step += 1
        got, n = self.ws.counted(moves, f"moves{self.step}")
        if not n:
            return 0
        for r in got.groupBy("own", "part").agg(F.sum("weight").alias("w")).collect():  # a row for each pair of parts
            self.size[r["own"]] -= r["w"]
            self.size[r["part"]] += r["w"]
        to = got.select("v", F.col("part").alias("to"))
        self.assign = self.ws.keep(self.assign.join(to, "v", "left").select("v", F.coalesce("to", "part").alias("part"), "weight"), f"assign{self.step}", free=False)
        self.near = self.ws.keep(moved_weights(self.near, self.links, got), f"near{self.step}", free=False)
        return n

    def half_step(self, up: bool) -> int:
        """Moves to higher (or lower) part numbers that gain, as many as the quotas of pairs, rooms and floors let."""
        moves = gains(self.near, self.assign, self._targets(), up, [p for p, s in self.size.items() if s > self.cap], self.origin, self.tau)
        quota = {p * (self.k + 1) + q: max(QUOTA_LEAST, n * QUOTA_PPM // PPM, -(-(n - self.cap) // max(1, self.k - 1))) for p, n in self.size.items() for q in self.size if p != q}
        moves = _admitted(moves.withColumn("pair", F.col("own") * (self.k + 1) + F.col("part")), "pair", quota, self.seed)
        moves = _admitted(moves, "part", {p: self.cap - n for p, n in self.size.items()}, self.seed)
        return self._take(_admitted(moves, "own", {p: n - self.floor for p, n in self.size.items()}, self.seed))

    def balance(self) -> None:
        """Moves of least loss out of the parts above the capacity, until there are none."""
        while heavy := [p for p, n in self.size.items() if n > self.cap]:
            moves = gains(self.near, self.assign.where(F.col("part").isin(heavy)), self._targets(), None, heavy, self.origin, self.tau).where(F.col("own").isin(heavy))
            surplus = {p: self.size[p] - self.cap for p in heavy}
            # A unit of weight more than the surplus may leave, lest a heavy vertex block the way.
            most = moves.agg(F.max("weight")).first()[0] or 1
            moves = _admitted(moves, "own", {p: n + most - 1 for p, n in surplus.items()}, self.seed)
            if not self._take(_admitted(moves, "part", {p: self.cap - n for p, n in self.size.items()}, self.seed)):
                return

    def run(self, iterations: int) -> DataFrame:
        if max(self.n, self.links.count()) <= 2 * self.local_edges:
            return self._in_one_task(iterations)
        self.near = self.ws.keep(neighbour_weights(self.links, self.assign), "near0", free=False)
        self.size = _sizes(self.assign, self.k)
        for _ in range(iterations):
            if not self.half_step(True) + self.half_step(False):
                break
        self.balance()
        return self.assign

    def _in_one_task(self, iterations: int) -> DataFrame:
        """The same steps on arrays: vertices with their homes, and each link once, go to one task; their number was checked."""
        none = F.lit(0).cast("long")
        own = self.assign.withColumn("home", F.lit(0)) if self.origin is None else self.assign.join(self.origin, "v", "left")
        own = own.select(F.col("v").alias("a"), F.col("part").cast("long").alias("b"), F.col("weight").alias("w"), F.coalesce(F.col("home").cast("long"), none).alias("home"))
        rows = own.unionByName(self.links.where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("w").cast("long").alias("w"), F.lit(-1).cast("long").alias("home")))
        options = (self.k, self.cap, self.floor, self.tau, self.seed, iterations, QUOTA_PPM, QUOTA_LEAST)

        def run(frames):
            import numpy as np
            import pandas as pd

            nodes, ends, loads = [], [[], []], []
            for f in frames:
                a, b, w, home = (f[c].to_numpy(np.int64) for c in ("a", "b", "w", "home"))
                link = home < 0
                if link.any():
                    ends[0].append(narrow(a[link]))
                    ends[1].append(narrow(b[link]))
                    loads.append(None if (w[link] == 1).all() else w[link])
                nodes.append([x[~link] for x in (a, b, w, home)])
            names, part, weight, home = (joined([x[i] for x in nodes]) for i in range(4))
            order = np.argsort(names)
            names, part, weight, home = (x[order] for x in (names, part, weight, home))
            loads = None if all(x is None for x in loads) else np.concatenate([np.ones(len(e), np.int64) if x is None else x for e, x in zip(ends[0], loads, strict=True)])
            a, b = (numbered(names, x) for x in ends)
            part = refine(names, part, weight, home, a, b, loads, *options)
            for i in range(0, len(names), 100_000):
                s = slice(i, i + 100_000)
                yield pd.DataFrame({"v": names[s], "part": part[s], "weight": weight[s]})

        return self.ws.keep(rows.coalesce(1).mapInPandas(run, "v long, part int, weight long"), "local", free=False)


def _place_new(edges: DataFrame, old: DataFrame, k: int) -> DataFrame:
    """(v, part): old vertices where they are; new ones with most of their placed neighbours, else by hash."""
    alive = old.select("v", "part").join(vertices(edges), "v", "left_semi")
    new = vertices(edges).join(alive, "v", "left_anti")
    near = growth_scores(edges, alive, new).groupBy("v").agg(F.min(F.struct((-F.col("nbr_w")).alias("less"), "part")).alias("b"))
    placed = new.join(near, "v", "left").select("v", F.coalesce("b.part", (mix("v", 42) % k + 1).cast("int")).alias("part"))
    return alive.unionByName(placed)


def _weighted_links(edges: DataFrame) -> DataFrame:
    return arcs(edges).withColumn("w", F.lit(1).cast("long"))


def light_repartition(state: PartitionState, delta: DataFrame, iterations: int = 4, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """Half-steps of gaining moves from the old partition, new vertices placed with most of their neighbours, then balance by least loss."""
    ws = Workspace(state.edges.sparkSession, "light")
    edges = ws.keep(apply_updates(state.edges, delta), "edges", free=False)
    n = vertices(edges).count()
    cap, floor = capacity(n, state.k, state.ppm), n * (PPM - state.ppm) // (state.k * PPM)
    start = _place_new(edges, state.assign, state.k).withColumn("weight", F.lit(1).cast("long"))
    moved = Refiner(ws.keep(_weighted_links(edges), "links", free=False), start, state.k, cap, floor, local_edges=local_edges).run(iterations)
    return PartitionState("vertices", edges, moved.select("v", "part", F.lit(False).alias("is_start")), state.k, state.ppm)


def matching(links: DataFrame, nodes: DataFrame, seed: int = 42) -> DataFrame:
    """(v, mate): each node proposes to its heaviest free neighbour of the same group; mutual proposals are matched. ``nodes``: v, grp."""
    g = nodes.select("v", "grp")
    inside = links.join(g.select(F.col("v").alias("src"), F.col("grp").alias("a")), "src").join(g.select(F.col("v").alias("dst"), F.col("grp").alias("b")), "dst").where("a = b AND src <> dst")
    order = F.max(F.struct("w", mix(F.least("src", "dst") + mix(F.greatest("src", "dst"), seed), seed).alias("h"), "dst"))
    wish = inside.groupBy("src").agg(order.alias("b")).select("src", F.col("b.dst").alias("dst"))
    back = wish.select(F.col("src").alias("dst"), F.col("dst").alias("src"))
    return wish.join(back, ["src", "dst"]).where("src < dst").select(F.col("dst").alias("v"), F.col("src").alias("mate"))


def coarsen(links: DataFrame, nodes: DataFrame, seed: int = 42, rounds: int = 3) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(links, nodes, map): heavy-edge matching inside groups, contracted. ``nodes``: v, grp, weight; map: v, up."""
    ws = Workspace(links.sparkSession, "coarsen")
    left, pairs = nodes, None
    for i in range(rounds):
        free = links.join(left.select(F.col("v").alias("src")), "src", "left_semi").join(left.select(F.col("v").alias("dst")), "dst", "left_semi")
        got = ws.keep(matching(free, left, seed + i), f"match{i}", free=False)
        pairs = got if pairs is None else pairs.unionByName(got)
        left = left.join(got.select(F.explode(F.array("v", "mate")).alias("v")), "v", "left_anti")
    up = ws.keep(nodes.select("v").join(pairs, "v", "left").select("v", F.coalesce("mate", "v").alias("up")), "up", free=False)
    more = links.join(up.select(F.col("v").alias("src"), F.col("up").alias("a")), "src").join(up.select(F.col("v").alias("dst"), F.col("up").alias("b")), "dst").where("a <> b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("w").alias("w"))
    merged = nodes.join(up, "v").groupBy(F.col("up").alias("v")).agg(F.min("grp").alias("grp"), F.sum("weight").alias("weight"))
    return ws.keep(more, "links", free=False), ws.keep(merged, "nodes", free=False), up


def multilevel(edges: DataFrame, k: int, eps_ppm: int = 100_000, old: DataFrame | None = None, tau: int = 1, seed: int = 42, levels: int = 6, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """Coarsen, partition the coarsest graph, project back and refine. With ``old`` (v, part), coarsening stays inside old parts,
    the coarsest graph keeps them, and refinement prefers returns to them by ``tau``."""
    ws = Workspace(edges.sparkSession, "multilevel")
    edges = ws.keep(edges.select("u", "v"), "edges", free=False)
    n = vertices(edges).count()
    cap, floor = capacity(n, k, eps_ppm), n * (PPM - eps_ppm) // (k * PPM)
    nodes = vertices(edges).withColumn("weight", F.lit(1).cast("long"))
    nodes = nodes.join(old.select("v", F.col("part").alias("grp")), "v", "left").select("v", F.coalesce("grp", F.lit(0)).alias("grp"), "weight") if old is not None else nodes.select("v", F.lit(0).alias("grp"), "weight")
    stack, links, count = [], ws.keep(_weighted_links(edges), "links", free=False), n
    base = (links, ws.keep(nodes, "nodes", free=False))
    links, nodes = base
    for _ in range(levels):
        if count <= 20 * k:
            break
        below, merged, up = coarsen(links, nodes, seed)
        now = merged.count()
        if now > 0.9 * count:
            break
        stack.append((links, nodes, up))
        links, nodes, count = below, merged, now
    if old is None:
        plain = links.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"))
        grown = greedy_growth(plain, k, eps_ppm, select_frac=0.3, seed=seed, weights=nodes.select("v", "weight")).assign
        parts = nodes.join(grown.select("v", "part"), "v", "left").select("v", F.coalesce("part", (mix("v", seed) % k + 1).cast("int")).alias("part"), "weight")
        origin = None
    else:
        parts = nodes.select("v", F.when(F.col("grp") > 0, F.col("grp")).otherwise((mix("v", seed) % k + 1).cast("int")).alias("part"), "weight")
        origin = old.select("v", F.col("part").alias("home"))
    parts = Refiner(links, parts, k, cap, floor, origin, tau, seed, local_edges).run(1)
    for links, nodes, up in reversed(stack):
        parts = nodes.join(up, "v").join(parts.select(F.col("v").alias("up"), "part"), "up").select("v", "part", "weight")
        parts = Refiner(links, parts, k, cap, floor, origin, tau, seed, local_edges).run(1)
    return PartitionState("vertices", edges, parts.select("v", "part", F.lit(False).alias("is_start")), k, eps_ppm)


def multilevel_repartition(state: PartitionState, delta: DataFrame, tau: int = 1, seed: int = 42, local_edges: int = LOCAL_EDGES) -> PartitionState:
    edges = apply_updates(state.edges, delta)
    return multilevel(edges, state.k, state.ppm, _place_new(edges, state.assign, state.k), tau, seed, local_edges=local_edges)


def spectral_bisect(edges: DataFrame, iterations: int = 30, seed: int = 42) -> DataFrame:
    """(v, part): halves by the sign order of the second eigenvector of the normalised walk, by power iteration.

    It shows what the incremental frame cannot express: a change anywhere changes every entry.
    """
    ws = Workspace(edges.sparkSession, "spectral")
    links = ws.keep(arcs(edges), "links", free=False)
    degree = ws.keep(links.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d")), "degree", free=False)
    x = degree.select("v", "d", (mix("v", seed) / float(PRIME) - 0.5).alias("x"))
    for i in range(iterations):
        mean = F.broadcast(x.agg((F.sum(F.col("x") * F.col("d")) / F.sum("d")).alias("m")))
        flat = x.crossJoin(mean).select("v", "d", (F.col("x") - F.col("m")).alias("x"))
        pushed = links.join(flat.select(F.col("v").alias("src"), "x"), "src").groupBy(F.col("dst").alias("v")).agg(F.sum("x").alias("s"))
        nxt = flat.join(pushed, "v").select("v", "d", (0.5 * F.col("x") + 0.5 * F.col("s") / F.col("d")).alias("x"))
        norm = F.broadcast(nxt.agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm")))
        x = ws.keep(nxt.crossJoin(norm).select("v", "d", (F.col("x") / F.col("norm")).alias("x")), f"x{i}", free=False)
    half = x.agg(F.percentile_approx("x", 0.5, 10_000).alias("mid"))
    return x.crossJoin(F.broadcast(half)).select("v", F.when(F.col("x") <= F.col("mid"), 1).otherwise(2).alias("part"))
