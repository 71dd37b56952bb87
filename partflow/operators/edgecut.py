"""Edge-cut partitioners that grow vertex sets best first: batch, sequential, two-way, and incremental.

A round: each unassigned vertex next to a part asks for one part, the one with most neighbours of it among those with room;
a part takes its requests of largest score (neighbours inside less unassigned neighbours) up to its room; a part without
requests draws an unassigned vertex by hash, which is marked as a start. Scores come from assigned neighbours only.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, mix
from partflow.operators.updates import arcs, arcs_of, vertices
from partflow.operators.vertexcut import admit
from partflow.plans.local import LOCAL_EDGES, grow, joined, narrow, neighbours, numbered
from partflow.plans.state import Accounting, IterativePartitioner, PartitionState, Region, small, turns
from partflow.storage import Workspace


def hash_vertices(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """(v, part, is_start): the random start distribution."""
    return vertices(edges).select("v", (mix("v", seed) % k + 1).cast("int").alias("part"), F.lit(True).alias("is_start"))


# ---------------------------------------------------------------- kernels


def growth_scores(edges: DataFrame, assign: DataFrame, some: DataFrame | None = None, weights: DataFrame | None = None) -> DataFrame:
    """(v, part, nbr_w): weight of a vertex's neighbours in each part that holds some. ``weights``: v, weight."""
    links = arcs(edges) if some is None else arcs_of(edges, some)
    held = assign.where("part IS NOT NULL").select(F.col("v").alias("dst"), "part")
    if weights is not None:
        held = held.join(weights.select(F.col("v").alias("dst"), "weight"), "dst", "left")
    w = F.coalesce("weight", F.lit(1)) if weights is not None else F.lit(1)
    return links.join(held, "dst").groupBy(F.col("src").alias("v"), "part").agg(F.sum(w).cast("long").alias("nbr_w"))


def unallocated(edges: DataFrame, assign: DataFrame, some: DataFrame | None = None) -> DataFrame:
    """(v, unalloc): unassigned neighbours of each vertex that has any."""
    links = arcs(edges) if some is None else arcs_of(edges, some)
    held = assign.where("part IS NOT NULL").select(F.col("v").alias("dst"))
    return links.join(held, "dst", "left_anti").groupBy(F.col("src").alias("v")).agg(F.count("*").alias("unalloc"))


def requests(scores: DataFrame, free: DataFrame, sizes: DataFrame) -> DataFrame:
    """(v, part, score): one request for each vertex, to a part of ``sizes`` (those with room) with a neighbour of it."""
    open_scores = scores.join(F.broadcast(sizes), "part")
    best = open_scores.groupBy("v").agg(F.min(F.struct((-F.col("nbr_w")).alias("less"), "size", "part")).alias("b"))
    return best.join(free, "v", "left").select("v", F.col("b.part").alias("part"), (-F.col("b.less") - F.coalesce("unalloc", F.lit(0))).alias("score"))


def top_requests(asked: DataFrame, room: DataFrame, k_select: int, select_frac: float = 0.0, seed: int = 42) -> DataFrame:
    """(v, part): the requests that each part takes this round: a count by part, then admission by falling score."""
    n = asked.groupBy("part").agg(F.count("*").alias("n"))
    most = F.greatest(F.lit(k_select), F.ceil(F.col("n") * select_frac)) if select_frac else F.lit(k_select)
    limit = n.join(F.broadcast(room), "part").select("part", F.least("room", most).cast("long").alias("room"))
    return admit(asked.select("v", "part", (-F.col("score")).alias("score")), limit, ["v"], seed)


def score_delta(edges: DataFrame, scores: DataFrame, joined: DataFrame) -> DataFrame:
    """Scores kept by what new members (v, part) add to their neighbours."""
    more = arcs_of(edges, joined).join(joined.select(F.col("v").alias("src"), "part"), "src").groupBy(F.col("dst").alias("v"), "part").agg(F.count("*").alias("nbr_w"))
    return scores.unionByName(more).groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w")).where("nbr_w <> 0")


# ---------------------------------------------------------------- runs


@dataclass(frozen=True)
class GrowthStatus:
    """A round's status. ``scores``: (v, part, nbr_w) of unassigned vertices; part 0 counts their unassigned neighbours."""

    ws: Workspace
    region: Region
    scores: DataFrame
    links: DataFrame
    size: dict
    left: int
    taken: tuple
    log: Accounting
    number: int = 1


class GreedyGrowth(IterativePartitioner):
    """The rounds of greedy growth. ``start``: the first vertex of each part, [(part, v)]. ``weights``: (v, weight).

    ``parts_open``: the parts that may grow (all, if none); with ``until_full`` the run ends when they are full.
    ``local_edges``: a region of at most so many edges runs its rounds in one task, with the same result.
    """

    kind = "vertices"

    def __init__(self, k_select: int = 2, select_frac: float = 0.0, seed: int = 42, start: list[tuple] | None = None, weights: DataFrame | None = None, parts_open: list[int] | None = None, until_full: bool = False, local_edges: int = LOCAL_EDGES) -> None:
        self.k_select, self.select_frac, self.seed, self.start, self.weights, self.parts_open, self.until_full, self.local_edges = k_select, select_frac, seed, start, weights, parts_open, until_full, local_edges

    def begin(self, region: Region) -> GrowthStatus:
        ws = Workspace(region.free.sparkSession, "growth")
        links = region.links.select("src", "dst")
        inner = links.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("n"))
        zero = region.free.select("v").join(inner, "v", "left").select("v", F.lit(0).alias("part"), F.coalesce("n", F.lit(0)).alias("nbr_w"))
        near = region.near.select("v", F.col("part").cast("int").alias("part"), F.col("nbr_w").cast("long").alias("nbr_w"))
        scores = ws.keep(zero.unionByName(near), "scores0", free=False)
        return GrowthStatus(ws, region, scores, links, dict(region.size), region.n, (), Accounting())

    def open_parts(self, status: GrowthStatus) -> list[int]:
        return [p for p in self.parts_open or sorted(status.size) if status.size[p] < status.region.cap]

    def done(self, status: GrowthStatus) -> bool:
        return not status.left or (self.until_full and not self.open_parts(status))

    def scope(self, status: GrowthStatus) -> DataFrame:
        """(v, part, is_start): the requests that the parts take this round."""
        ws, spark, parts, number = status.ws, status.ws.spark, self.open_parts(status), status.number
        if number == 1 and self.start is not None:
            return spark.createDataFrame([(v, p, True) for p, v in self.start], "v long, part int, is_start boolean")
        room = small(spark, [(p, status.region.cap - status.size[p]) for p in parts], "part int, room long")
        sizes = spark.createDataFrame([(p, status.size[p]) for p in parts], "part int, size long")
        free = status.scores.where("part = 0").select("v", F.col("nbr_w").alias("unalloc"))
        asked = requests(status.scores.where("part > 0 AND nbr_w > 0"), free, sizes)
        got = ws.keep(top_requests(asked, room, self.k_select, self.select_frac, self.seed).withColumn("is_start", F.lit(False)), f"asked{number}", free=False)
        busy = {r["part"] for r in got.select("part").distinct().collect()}
        idle = [p for p in parts if p not in busy]
        if idle:
            drawn = free.join(got, "v", "left_anti").orderBy(mix("v", self.seed + number), "v").limit(len(idle)).collect()  # one row a part at most
            got = got.unionByName(spark.createDataFrame([(r["v"], p, True) for p, r in zip(idle, drawn, strict=False)], "v long, part int, is_start boolean"))
        return got

    def update(self, status: GrowthStatus, scope: DataFrame) -> GrowthStatus:
        """Takes the requests, and tells the neighbours of new members that are still unassigned."""
        ws, number = status.ws, status.number
        got = ws.keep(scope.select("v", F.col("part").cast("int").alias("part"), "is_start"), f"got{number}", free=False)
        size, now, starts = dict(status.size), 0, 0
        for r in got.groupBy("part").agg(F.count("*").alias("n"), F.count_if("is_start").alias("starts")).collect():
            size[r["part"]] += r["n"]
            now, starts = now + r["n"], starts + r["starts"]
        if not now:
            raise RuntimeError("a round without progress")
        first = number == 1 and self.start is not None
        status.log.add(rows=status.left, assigned=now, restarts=0 if first else starts)
        left, taken = status.left - now, (*status.taken, f"got{number}")
        if not left:
            return replace(status, size=size, left=0, taken=taken)
        rest = status.scores.join(got.select("v"), "v", "left_anti")
        told = status.links.join(got.select(F.col("v").alias("dst"), "part"), "dst").join(rest.where("part = 0").select(F.col("v").alias("src")), "src", "left_semi")
        w = F.lit(1).cast("long")
        if self.weights is not None:
            told = told.join(self.weights.select(F.col("v").alias("dst"), F.col("weight").cast("long").alias("w")), "dst", "left")
            w = F.coalesce("w", F.lit(1).cast("long"))
        news = told.select(F.col("src").alias("v"), F.explode(F.array(F.struct(F.col("part"), w.alias("nbr_w")), F.struct(F.lit(0).alias("part"), F.lit(-1).cast("long").alias("nbr_w")))).alias("x")).select("v", "x.part", "x.nbr_w")
        scores = ws.keep(rest.unionByName(news).groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w")), f"scores{number}", free=number % 8 == 0)
        links = status.links
        if number % 4 == 0:
            open_vertices = scores.where("part = 0").select(F.col("v").alias("src"))
            links = ws.keep(links.join(open_vertices, "src", "left_semi"), f"links{number}", free=False)
        ws.drop(f"scores{number - 1}", f"asked{number}")
        return replace(status, scores=scores, links=links, size=size, left=left, taken=taken, number=number + 1)

    def result(self, status: GrowthStatus) -> tuple[DataFrame, Accounting]:
        schema = "v long, part int, is_start boolean"
        if not status.taken:
            return status.ws.spark.createDataFrame([], schema), status.log
        return status.ws.spark.read.schema(schema).parquet(*map(status.ws.path, status.taken)), status.log

    def run(self, region: Region, max_rounds: int | None = None) -> tuple[DataFrame, Accounting]:
        if not region.n:
            return _none(region.free.sparkSession), Accounting()
        ws = Workspace(region.free.sparkSession, "growth")
        links, n_links = ws.counted(region.links.select("src", "dst"), "links")
        region = replace(region, links=links)
        if n_links > 2 * self.local_edges or region.n > 2 * self.local_edges:
            return super().run(region, max_rounds)
        return self._in_one_task(region, max_rounds)

    def _in_one_task(self, region: Region, max_rounds: int | None) -> tuple[DataFrame, Accounting]:
        """The rounds on arrays: the free vertices, their scores and the arcs among them go to one task."""
        zero = F.lit(0).cast("long")
        own = region.free.select(F.lit(0).alias("what"), F.col("v").alias("a"), zero.alias("b"), F.lit(1).cast("long").alias("w"))
        if self.weights is not None:
            own = region.free.join(self.weights, "v", "left").select(F.lit(0).alias("what"), F.col("v").alias("a"), zero.alias("b"), F.coalesce(F.col("weight").cast("long"), F.lit(1).cast("long")).alias("w"))
        near = region.near.select(F.lit(1).alias("what"), F.col("v").alias("a"), F.col("part").cast("long").alias("b"), F.col("nbr_w").cast("long").alias("w"))
        # Arcs go both ways among free vertices; one way is enough to send.
        rows = own.unionByName(near).unionByName(region.links.where("src < dst").select(F.lit(2).alias("what"), F.col("src").alias("a"), F.col("dst").alias("b"), zero.alias("w")))
        options = (region.k, region.cap, region.size, self.start, self.k_select, self.select_frac, self.seed)
        parts_open, until_full = self.parts_open, self.until_full

        def run(frames):
            import numpy as np
            import pandas as pd

            got, ends = [[], []], [[], []]
            for f in frames:
                what, a, b, w = (f[c].to_numpy(np.int64) for c in ("what", "a", "b", "w"))
                link = what == 2
                if link.any():
                    ends[0].append(narrow(a[link]))
                    ends[1].append(narrow(b[link]))
                for i in range(2):
                    got[i].append([x[what == i] for x in (a, b, w)])
            own, around = ([joined([g[c] for g in some]) for c in range(3)] for some in got)
            order = np.argsort(own[0])
            todo, heavy = own[0][order], own[2][order]
            a, b = (numbered(todo, x) for x in ends)
            begin, to = neighbours(a, b, len(todo))
            del a, b, got
            part, starts, rounds = grow(todo, around, begin, to, *options, heavy=heavy, parts_open=parts_open, stop_when_full=until_full, max_rounds=max_rounds)
            placed = part > 0
            yield pd.DataFrame({"v": todo[placed], "part": part[placed], "is_start": starts[placed], "note": pd.Series([None] * int(placed.sum()), dtype=object)})
            yield pd.DataFrame({"v": range(len(rounds)), "part": 0, "is_start": False, "note": [",".join(map(str, r)) for r in rounds]})

        done = Workspace(rows.sparkSession, "growth").keep(rows.coalesce(1).mapInPandas(run, "v long, part int, is_start boolean, note string"), "local", free=False)
        log = Accounting()
        for r in done.where("note IS NOT NULL").orderBy("v").collect():
            log.add(**dict(zip(("rows", "assigned", "restarts"), map(int, r["note"].split(",")), strict=True)))
        return done.where("note IS NULL").drop("note"), log


def _none(spark) -> DataFrame:
    return spark.createDataFrame([], "v long, part int, is_start boolean")


def whole_vertices(edges: DataFrame, k: int, eps_ppm: int, cap: int | None = None) -> Region:
    """The region of a batch run: every vertex is free."""
    spark = edges.sparkSession
    ws = Workspace(spark, "region")
    free, n = ws.counted(vertices(edges), "free")
    links, n_links = ws.counted(arcs(edges), "links")
    none = spark.createDataFrame([], "v long, part int, nbr_w long")
    return Region(free, none, links, dict.fromkeys(range(1, k + 1), 0), k, capacity(n, k, eps_ppm) if cap is None else cap, n, (n_links // 2, n))


def batch_vertices(method: IterativePartitioner, edges: DataFrame, k: int, eps_ppm: int) -> PartitionState:
    ws = Workspace(edges.sparkSession, "batch")
    edges = ws.keep(edges.select("u", "v"), "edges", free=False)
    assign, log = method.run(whole_vertices(edges, k, eps_ppm))
    return PartitionState("vertices", edges, ws.keep(assign, "assign", free=False), k, eps_ppm, tuple(log.rounds))


def greedy_growth(edges: DataFrame, k: int, eps_ppm: int = 100_000, k_select: int = 2, select_frac: float = 0.0, seed: int = 42, seeds: list[int] | None = None, weights: DataFrame | None = None, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """All parts grow in the same rounds. ``seeds``: the first vertex of each part. ``weights``: (v, weight), of neighbours in scores."""
    start = None if seeds is None else list(enumerate(seeds, 1))
    return batch_vertices(GreedyGrowth(k_select, select_frac, seed, start, weights, local_edges=local_edges), edges, k, eps_ppm)


def greedy_growth_seq(edges: DataFrame, k: int, eps_ppm: int = 100_000, seed: int = 42, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """One vertex for each part and round."""
    return greedy_growth(edges, k, eps_ppm, k_select=1, seed=seed, local_edges=local_edges)


def greedy_bisect(edges: DataFrame, eps_ppm: int = 100_000, select_frac: float = 0.2, seed: int = 42, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """One half grows best first, to half of the vertices; the rest is the other half."""
    ws = Workspace(edges.sparkSession, "bisect")
    edges = ws.keep(edges.select("u", "v"), "edges", free=False)
    region = whole_vertices(edges, 2, 0)
    region = replace(region, cap=region.n // 2)
    half, log = GreedyGrowth(1, select_frac, seed, parts_open=[1], until_full=True, local_edges=local_edges).run(region)
    rest = region.free.join(half, "v", "left_anti").select("v", F.lit(2).alias("part"), F.lit(True).alias("is_start"))
    return PartitionState("vertices", edges, ws.keep(half.unionByName(rest), "assign", free=False), 2, eps_ppm, tuple(log.rounds))


def bfs_levels(edges: DataFrame, sources: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """(v, level) by breadth-first rounds from ``sources`` (v); a round follows the arcs of the last level only."""
    ws = Workspace(edges.sparkSession, "bfs")
    links = ws.keep(arcs(edges), "links", free=False)
    seen = ws.keep(sources.select("v", F.lit(0).alias("level")), "level0", free=False)
    last = seen
    for number in turns(max_rounds):
        near = links.join(last.select(F.col("v").alias("src")), "src", "left_semi").select(F.col("dst").alias("v")).distinct()
        last = ws.keep(near.join(seen, "v", "left_anti").select("v", F.lit(number).alias("level")), f"level{number}", free=False)
        if last.isEmpty():
            break
        seen = seen.unionByName(last)
        if number % 10 == 0:
            seen = ws.keep(seen, f"seen{number}", free=False)
    return seen


def bfs_growth(edges: DataFrame, start: int, eps_ppm: int = 100_000, seed: int = 42) -> PartitionState:
    """Half of the vertices breadth first from ``start``, the last level trimmed by hash; the others are the second half.

    Where a component ends before half is reached, the search goes on from an unreached vertex by hash, its levels
    counted on.
    """
    spark = edges.sparkSession
    ws = Workspace(spark, "halves")
    every, n = ws.counted(vertices(edges), "vertices")
    levels, reached, counts, turn = None, 0, [], 0
    while reached < n // 2:
        base = counts[-1][0] + 1 if counts else 0
        found = bfs_levels(edges, spark.createDataFrame([(start,)], "v long")).withColumn("level", F.col("level") + base)
        levels = ws.keep(found if levels is None else levels.unionByName(found), f"levels{turn}", free=False)
        counts = sorted((r["level"], r["n"]) for r in levels.groupBy("level").agg(F.count("*").alias("n")).collect())
        reached, turn = sum(c for _, c in counts), turn + 1
        rest = every.join(levels, "v", "left_anti").orderBy(mix("v", seed + turn), "v").first()
        start = rest["v"] if rest else None
    before, cut, take = 0, -1, 0
    for level, size in counts:
        if before + size >= n // 2:
            cut, take = level, n // 2 - before
            break
        before += size
    if levels is None:
        levels = spark.createDataFrame([], "v long, level int")
    edge = admit(levels.where(F.col("level") == cut).select("v", F.lit(1).alias("part"), F.lit(0).cast("long").alias("score")), small(spark, [(1, take)], "part int, room long"), ["v"], seed)
    first = levels.where(F.col("level") < cut).select("v").unionByName(edge.select("v"))
    assign = every.join(first.withColumn("one", F.lit(1)), "v", "left").select("v", F.coalesce("one", F.lit(2)).cast("int").alias("part"), (F.col("v") == F.lit(start)).alias("is_start"))
    return PartitionState("vertices", edges, ws.keep(assign.withColumn("is_start", F.coalesce("is_start", F.lit(False))), "assign", free=False), 2, eps_ppm)


# ---------------------------------------------------------------- incremental


def weak_vertices(edges: DataFrame, assign: DataFrame, touched: DataFrame, mode: str = "best_other", tau: int = 0, phi: float = 0.5) -> DataFrame:
    """(v): touched vertices whose own part is a poor place.

    ``best_other``: another part holds more neighbours; ``threshold``: the score is at most ``tau``; ``fraction``: at most
    ``phi`` of the neighbours are in the own part; ``all``: every one; ``off``: none.
    """
    some = touched.select("v").join(assign.where("part IS NOT NULL"), "v")
    if mode == "off":
        return some.select("v").limit(0)
    if mode == "all":
        return some.select("v")
    scores = growth_scores(edges, assign, some.select("v"))
    own = some.select("v", F.col("part").alias("own"))
    rated = own.join(scores, "v", "left").groupBy("v", "own").agg(F.coalesce(F.max(F.when(F.col("part") == F.col("own"), F.col("nbr_w"))), F.lit(0)).alias("inside"), F.coalesce(F.max(F.when(F.col("part") != F.col("own"), F.col("nbr_w"))), F.lit(0)).alias("other"), F.coalesce(F.sum("nbr_w"), F.lit(0)).alias("all"))
    if mode == "threshold":
        rated = rated.join(unallocated(edges, assign, some.select("v")), "v", "left")
        return rated.where(F.col("inside") - F.coalesce("unalloc", F.lit(0)) <= tau).select("v")
    if mode == "fraction":
        return rated.where(F.col("inside") <= phi * F.col("all")).select("v")
    return rated.where("inside < other").select("v")


def restart_frontier(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(v): unassigned vertices next to an assigned one."""
    held = assign.where("part IS NOT NULL").select("v")
    return vertices(edges).join(held, "v", "left_anti").join(arcs(edges).join(held.select(F.col("v").alias("dst")), "dst", "left_semi").select(F.col("src").alias("v")), "v", "left_semi")


def inc_greedy_growth(state: PartitionState, delta: DataFrame, mode: str = "best_other", k_select: int = 2, select_frac: float = 0.0, seed: int = 42, split: str = "touched", local_edges: int = LOCAL_EDGES) -> PartitionState:
    """Resets what the batch and the balance call for, and resumes the searches from the saved assignment."""
    from partflow.operators.incremental import Incrementalizer

    return Incrementalizer(GreedyGrowth(k_select, select_frac, seed, local_edges=local_edges), mode=mode, split=split, seed=seed).step(state, delta)


def inc_bfs_growth(state: PartitionState, delta: DataFrame, seed: int = 42, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """Vertices that the batch covers are unassigned and go to their neighbours' part."""
    return inc_greedy_growth(state, delta, "all", seed=seed, local_edges=local_edges)


def seed_bubble(edges: DataFrame, k: int, iterations: int = 2, eps_ppm: int = 100_000, seed: int = 42, select_frac: float = 0.3) -> PartitionState:
    """Parts grow from k seeds; each seed moves to its part's centre (the member last reached from the rim); repeat."""
    spark = edges.sparkSession
    drawn = vertices(edges).orderBy(mix("v", seed), "v").limit(k).collect()
    seeds = [r["v"] for r in drawn]
    for turn in range(iterations + 1):
        state = greedy_growth(edges, k, eps_ppm, select_frac=select_frac, seed=seed, seeds=seeds)
        if turn == iterations:
            return state
        part = state.assign.select("v", "part")
        joined = edges.join(part.select(F.col("v").alias("u"), F.col("part").alias("pu")), "u").join(part.withColumnRenamed("part", "pv"), "v")
        rim = joined.where("pu <> pv").select(F.explode(F.array("u", "v")).alias("v")).distinct()
        inner = joined.where("pu = pv").select("u", "v")
        depth = bfs_levels(inner, rim) if not rim.isEmpty() else part.select("v", F.lit(0).alias("level"))
        centre = part.join(depth, "v", "left").groupBy("part").agg(F.max_by("v", F.struct(F.coalesce("level", F.lit(0)), -mix("v", seed))).alias("v"))
        seeds = [r["v"] for r in centre.orderBy("part").collect()]
    return state
