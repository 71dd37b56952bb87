"""Vertex-cut partitioners that grow edge sets: batch, one part after another, and incremental.

A round: every part with room picks boundary vertices with the fewest free edges (a part without a boundary draws a free
vertex by hash); their free edges become its candidates; an edge wanted by several parts goes to one by a fixed order;
parts admit up to their room; vertices new to a part then bring in free edges to vertices that the part already covers.
A round reads the free edges of its region, their degrees, and the cover of vertices that still have some; what it
assigns is written once and not read again before the run ends.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, edge_mix, mix
from partflow.operators.updates import arcs
from partflow.plans.local import LOCAL_EDGES, SLICES, expand, joined, names_of, narrow, numbered
from partflow.plans.state import Accounting, IterativePartitioner, PartitionState, Region, Rounds, small
from partflow.storage import Workspace


def hash_edges(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """(u, v, part): the random start distribution; no shuffle."""
    return edges.select("u", "v", (edge_mix(seed=seed) % k + 1).cast("int").alias("part"))


# ---------------------------------------------------------------- kernels of a round


def free_degree(free: DataFrame) -> DataFrame:
    """(v, score): free edges of each vertex that has any."""
    return arcs(free).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("score"))


def free_degree_delta(degrees: DataFrame, gone: DataFrame) -> DataFrame:
    """Degrees kept by what the assigned edges take from their ends; vertices without free edges go."""
    less = arcs(gone).groupBy(F.col("src").alias("v")).agg((-F.count("*")).alias("score"))
    return degrees.unionByName(less).groupBy("v").agg(F.sum("score").alias("score")).where("score > 0")


def select_min(boundary: DataFrame, k_select: int, select_frac: float = 0.0, seed: int = 42) -> DataFrame:
    """(part, v, score): the boundary vertices of least score, at least ``k_select`` and a share of the boundary.

    A count by part sets how many; they are admitted like claims, so no boundary is sorted in one task.
    """
    n = boundary.groupBy("part").agg(F.count("*").alias("n"))
    most = F.greatest(F.lit(k_select), F.ceil(F.col("n") * select_frac)) if select_frac else F.lit(k_select)
    return admit(boundary, n.select("part", most.cast("long").alias("room")), ["v"], seed, more=["score"]).select("part", "v", "score")


def propose_one_hop(free: DataFrame, chosen: DataFrame) -> DataFrame:
    """(u, v, part, score): free edges of the chosen vertices."""
    ends = F.explode(F.array("u", "v")).alias("at")
    return free.select("u", "v", ends).join(chosen.select(F.col("v").alias("at"), "part", "score"), "at").select("u", "v", "part", "score")


def propose_two_hop(free: DataFrame, fresh: DataFrame, covered: DataFrame) -> DataFrame:
    """(u, v, part): free edges from a vertex new to a part into a vertex that the part covers."""
    pairs = free.select("u", "v", F.explode(F.array(F.struct(F.col("u").alias("at"), F.col("v").alias("to")), F.struct(F.col("v").alias("at"), F.col("u").alias("to")))).alias("x")).select("u", "v", "x.at", "x.to")
    near = pairs.join(fresh.select(F.col("v").alias("at"), "part"), "at")
    return near.join(covered.select(F.col("v").alias("to"), "part"), ["to", "part"], "left_semi").select("u", "v", "part").distinct()


def arbitrate_edges(claims: DataFrame, sizes: DataFrame, seed: int = 42) -> DataFrame:
    """One part for each claimed edge: least score (where claims have one), then least size, then a hash, then the part."""
    score = F.col("score") if "score" in claims.columns else F.lit(0).cast("long")
    order = F.struct(score.alias("score"), F.col("size"), mix(mix("u", seed) + F.col("v") + F.col("part"), seed).alias("h"), F.col("part"))
    return claims.join(F.broadcast(sizes), "part").groupBy("u", "v").agg(F.min(order).alias("best")).select("u", "v", "best.part", "best.score")


def admit(claims: DataFrame, room: DataFrame, key: list[str], seed: int = 42, slices: int = SLICES, more: list[str] | None = None, weight: str | None = None) -> DataFrame:
    """The first claims of each part, by score then hash, up to its room (part, room); with the columns ``more``.

    A histogram by part and score finds the score at which the room ends; only the claims at that score are ranked, and
    those by hash slice, so a part is never sorted in one task. With ``weight``, a claim fills as much room as that column says.
    """
    h = (edge_mix(seed=seed) if key == ["u", "v"] else mix("v", seed)).alias("h")
    fills = [weight] if weight else []
    out = [*key, "part", *(more or [])]
    rows = claims.select(*dict.fromkeys([*out, "score", *fills]), h).withColumn("slice", (F.col("h") % slices).cast("int"))
    amount = F.sum(weight) if weight else F.count("*")
    counts = rows.groupBy("part", "score", "slice").agg(amount.alias("_n"))
    before = Window.partitionBy("part").orderBy("score", "slice").rowsBetween(Window.unboundedPreceding, -1)
    cuts = counts.withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0))).join(F.broadcast(room), "part").where("_before < room")
    placed = rows.join(cuts.select("part", "score", "slice", "_n", "_before", "room"), ["part", "score", "slice"])
    order = Window.partitionBy("part", "score", "slice").orderBy("h", *key)
    upto = F.sum(weight).over(order.rowsBetween(Window.unboundedPreceding, 0)) if weight else F.row_number().over(order)
    within = placed.where("_before + _n <= room").select(*out)
    edge = placed.where("_before + _n > room").withColumn("_upto", upto).where("_before + _upto <= room").select(*out)
    return within.unionByName(edge)


def restarts(degrees: DataFrame, parts: list[int], seed: int, number: int) -> DataFrame:
    """(part, v, score): a vertex with free edges for each of ``parts``, all distinct, by the hash order of the round."""
    drawn = degrees.orderBy(mix("v", seed + number), "v").limit(len(parts)).collect()  # one row a part at most
    return degrees.sparkSession.createDataFrame([(p, r["v"], r["score"]) for p, r in zip(parts, drawn, strict=False)], "part int, v long, score long")


# ---------------------------------------------------------------- runs


@dataclass(frozen=True)
class ExpansionStatus:
    """A round's status: free edges and their degrees, cover of their ends, sizes, and what is assigned so far."""

    ws: Workspace
    region: Region
    free: DataFrame
    degrees: DataFrame
    cov: DataFrame
    size: dict
    left: int
    taken: tuple
    log: Accounting
    number: int = 1


class NeighborExpansion(IterativePartitioner):
    """The rounds of neighbour expansion. ``start``: the first vertex (part, v) of each part.

    ``local_edges``: a region of at most so many edges runs its rounds in one task, with the same result.
    """

    kind = "edges"

    def __init__(self, k_select: int = 2, select_frac: float = 0.0, seed: int = 42, two_hop: bool = True, one_part: bool = False, start: list[tuple] | None = None, local_edges: int = LOCAL_EDGES) -> None:
        self.k_select, self.select_frac, self.seed, self.two_hop, self.one_part, self.start, self.local_edges = k_select, select_frac, seed, two_hop, one_part, start, local_edges

    def begin(self, region: Region) -> ExpansionStatus:
        ws = Workspace(region.free.sparkSession, "expansion")
        free = ws.keep(region.free.select("u", "v"), "free0", free=False)
        cov = ws.keep(region.near.select("v", F.col("part").cast("int").alias("part")), "cover0", free=False)
        degrees = ws.keep(free_degree(free), "degree0", free=False)
        return ExpansionStatus(ws, region, free, degrees, cov, dict(region.size), region.n, (), Accounting())

    def done(self, status: ExpansionStatus) -> bool:
        return not status.left

    def open_parts(self, size: dict, cap: int) -> list[int]:
        parts = [p for p in sorted(size) if size[p] < cap]
        return parts[:1] if self.one_part else parts

    def scope(self, status: ExpansionStatus) -> tuple[DataFrame, list[int]]:
        """The chosen boundary vertices (part, v, score), and the parts that had to draw one."""
        spark, parts = status.ws.spark, self.open_parts(status.size, status.region.cap)
        if status.number == 1 and self.start is not None:
            first = spark.createDataFrame(self.start, "part int, v long")
            return first.join(status.degrees, "v").select("part", "v", "score"), []
        boundary = status.cov.where(F.col("part").isin(parts)).join(status.degrees, "v").select("part", "v", "score")
        chosen = status.ws.keep(select_min(boundary, self.k_select, self.select_frac, self.seed), f"chosen{status.number}", free=False)
        active = {r["part"] for r in chosen.select("part").distinct().collect()}
        idle = [p for p in parts if p not in active]
        return (chosen.unionByName(restarts(status.degrees, idle, self.seed, status.number)) if idle else chosen), idle

    def update(self, status: ExpansionStatus, scope: tuple[DataFrame, list[int]]) -> ExpansionStatus:
        """One hop, then two hops, and the rest of the region for the next round."""
        ws, spark, cap, number = status.ws, status.ws.spark, status.region.cap, status.number
        chosen, idle = scope
        size, parts = dict(status.size), self.open_parts(status.size, cap)
        sizes = lambda some: spark.createDataFrame([(p, size[p]) for p in some], "part int, size long")
        room = lambda some: small(spark, [(p, cap - size[p]) for p in some], "part int, room long")

        def take(claims: DataFrame, some: list[int], name: str) -> tuple[DataFrame, int]:
            got = ws.keep(admit(arbitrate_edges(claims, sizes(some), self.seed), room(some), ["u", "v"], self.seed), f"{name}{number}", free=False)
            counts = {r["part"]: r["n"] for r in got.groupBy("part").agg(F.count("*").alias("n")).collect()}
            for p, n in counts.items():
                size[p] += n
            return got, sum(counts.values())

        one, n_one = take(propose_one_hop(status.free, chosen), parts, "one")
        fresh, n_fresh = ws.counted(one.select(F.explode(F.array("u", "v")).alias("v"), "part").distinct().join(status.cov, ["v", "part"], "left_anti"), f"fresh{number}")
        now, new, n_two, names = status.cov.unionByName(fresh), one, 0, [f"one{number}"]
        still = [p for p in parts if size[p] < cap]
        if self.two_hop and still and n_one:
            rest = status.free.join(one, ["u", "v"], "left_anti")
            near = propose_two_hop(rest, fresh.where(F.col("part").isin(still)), now)
            two, n_two = take(near, still, "two")
            new = one.unionByName(two)
            names.append(f"two{number}")
        if n_one + n_two == 0 and not idle:
            raise RuntimeError("a round without progress")
        status.log.add(rows=status.left, assigned=n_one + n_two, restarts=len(idle), one_hop=n_one, two_hop=n_two, fresh=n_fresh)
        left, taken = status.left - n_one - n_two, (*status.taken, *names)
        if not left:
            return replace(status, left=0, size=size, taken=taken)
        free = ws.keep(status.free.join(new, ["u", "v"], "left_anti"), f"free{number}", free=False)
        degrees = ws.keep(free_degree_delta(status.degrees, new), f"degree{number}", free=False)
        # The cover is a stack of segments; every few rounds it is merged, without vertices that have no free edge left.
        cov = ws.keep(now.join(degrees.select("v"), "v", "left_semi"), f"cover{number}", free=number % 8 == 0) if number % 4 == 0 else now
        ws.drop(f"free{number - 1}", f"degree{number - 1}", f"chosen{number}")
        return replace(status, free=free, degrees=degrees, cov=cov, size=size, left=left, taken=taken, number=number + 1)

    def result(self, status: ExpansionStatus) -> tuple[DataFrame, Accounting]:
        schema = "u long, v long, part int"
        if not status.taken:
            return status.ws.spark.createDataFrame([], schema), status.log
        return status.ws.spark.read.schema(schema).parquet(*map(status.ws.path, status.taken)), status.log

    def run(self, region: Region, max_rounds: int | None = None) -> tuple[DataFrame, Accounting]:
        if not region.n or region.n > self.local_edges:
            return super().run(region, max_rounds)
        return self._in_one_task(region, max_rounds)

    def _in_one_task(self, region: Region, max_rounds: int | None) -> tuple[DataFrame, Accounting]:
        """The rounds on arrays: free edges and the cover of their ends go to one task; their number was checked."""
        rows = region.free.select("u", "v", F.lit(0).alias("part")).unionByName(region.near.select(F.col("v").alias("u"), F.lit(-1).cast("long").alias("v"), F.col("part").cast("int").alias("part")))
        options = (region.k, region.cap, region.size, self.start, self.k_select, self.select_frac, self.seed, self.two_hop, self.one_part)

        def run(frames):
            import pandas as pd

            us, vs, near = [], [], []
            for f in frames:
                u, v, p = (f[c].to_numpy(np.int64) for c in ("u", "v", "part"))
                own = p == 0
                if own.any():
                    us.append(narrow(u[own]))
                    vs.append(narrow(v[own]))
                near.append((u[~own], p[~own]))
            names = names_of(us + vs)
            a, b = numbered(names, us), numbered(names, vs)
            cov_v, cov_p = (joined([x[i] for x in near]) for i in range(2))
            del near
            a, b, part, rounds = expand(names, a, b, cov_v, cov_p, *options, max_rounds=max_rounds)
            for i in range(0, len(a), 100_000):
                s = slice(i, i + 100_000)
                yield pd.DataFrame({"u": names[a[s]], "v": names[b[s]], "part": part[s], "note": pd.Series([None] * len(a[s]), dtype=object)})
            for i in range(0, len(rounds), 1000):
                yield pd.DataFrame({"u": [i], "v": 0, "part": 0, "note": [" ".join(map(str, rounds[i : i + 1000].ravel().tolist()))]})

        done = Workspace(rows.sparkSession, "expansion").keep(rows.coalesce(1).mapInPandas(run, "u long, v long, part int, note string"), "local", free=False)
        rounds = [np.array(r["note"].split(" "), np.int64) for r in done.where("note IS NOT NULL").orderBy("u").collect()]  # a row for 1000 rounds
        log = Accounting(Rounds(("rows", "assigned", "restarts", "one_hop", "two_hop", "fresh"), joined(rounds).reshape(-1, 6)))
        return done.where("note IS NULL").drop("note"), log


def whole_edges(edges: DataFrame, k: int, eps_ppm: int) -> Region:
    """The region of a batch run: every edge is free."""
    spark, n = edges.sparkSession, edges.count()
    none = spark.createDataFrame([], "v long, part int, cnt long")
    return Region(edges.select("u", "v"), none, None, dict.fromkeys(range(1, k + 1), 0), k, capacity(n, k, eps_ppm), n)


def batch_edges(method: IterativePartitioner, edges: DataFrame, k: int, eps_ppm: int) -> PartitionState:
    ws = Workspace(edges.sparkSession, "batch")
    edges = ws.keep(edges.select("u", "v"), "edges", free=False)
    assign, log = method.run(whole_edges(edges, k, eps_ppm))
    return PartitionState("edges", edges, ws.keep(assign, "assign", free=False), k, eps_ppm, log.kept())


def neighbor_expansion(edges: DataFrame, k: int, eps_ppm: int = 100_000, k_select: int = 2, select_frac: float = 0.0, seed: int = 42, seeds: list[int] | None = None, two_hop: bool = True, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """All parts grow in the same rounds. ``seeds``: the first vertex of each part."""
    start = None if seeds is None else list(enumerate(seeds, 1))
    return batch_edges(NeighborExpansion(k_select, select_frac, seed, two_hop, False, start, local_edges), edges, k, eps_ppm)


def neighbor_expansion_seq(edges: DataFrame, k: int, eps_ppm: int = 100_000, seed: int = 42, local_edges: int = LOCAL_EDGES) -> PartitionState:
    """One part after another, always from the one boundary vertex with the fewest free edges."""
    return batch_edges(NeighborExpansion(1, 0.0, seed, True, True, None, local_edges), edges, k, eps_ppm)


def weak_edges(assign: DataFrame, touched: DataFrame, min_support: int = 1) -> DataFrame:
    """(u, v): edges at a touched vertex whose part holds at most ``min_support`` edges of that vertex."""
    near = assign.where("part IS NOT NULL").select("u", "v", "part", F.explode(F.array("u", "v")).alias("at")).join(touched.select(F.col("v").alias("at")), "at", "left_semi")
    counts = near.groupBy("at", "part").agg(F.count("*").alias("cnt")).where(F.col("cnt") <= min_support)
    return near.join(counts, ["at", "part"], "left_semi").select("u", "v").distinct()


def cover_delta(before: DataFrame, removed: DataFrame, added: DataFrame) -> DataFrame:
    """(v, part, cnt) kept by signed counts of the edges that left (u, v, part) and came; rows at zero go."""
    signed = lambda rows, sign: rows.select(F.explode(F.array("u", "v")).alias("v"), "part").groupBy("v", "part").agg((sign * F.count("*")).alias("cnt"))
    return before.unionByName(signed(removed, -1)).unionByName(signed(added, 1)).groupBy("v", "part").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0")


def inc_neighbor_expansion(state: PartitionState, delta: DataFrame, min_support: int = 1, k_select: int = 2, select_frac: float = 0.0, seed: int = 42, split: str = "touched", local_edges: int = LOCAL_EDGES) -> PartitionState:
    """Resets what the batch and the balance call for, and resumes the growth from the saved assignment."""
    from partflow.operators.incremental import Incrementalizer

    return Incrementalizer(NeighborExpansion(k_select, select_frac, seed, local_edges=local_edges), min_support=min_support, split=split, seed=seed).step(state, delta)
