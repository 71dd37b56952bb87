"""One-pass partitioners: elements in a hash order meet the state left by those before.

The mode is the caller's choice and never depends on the size of the input. ``exact`` is sequential by nature: the sorted
elements stream through one task, which holds a number or two for each vertex and no edge. ``batches`` places the elements
in a fixed number of hash-ordered batches on all cores, each as large as all before it; the elements of a batch are
scored against the state after the last one, which costs quality (README has figures). Scores are whole numbers (ppm), so both modes and SQL agree to the unit.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import PPM, PRIME, edge_mix, mix
from partflow.operators.edgecut import batch_vertices
from partflow.operators.measures import cover
from partflow.operators.rebalance import rebalance_only
from partflow.operators.updates import arcs
from partflow.operators.vertexcut import admit, batch_edges
from partflow.plans.state import Accounting, IterativePartitioner, PartitionState, Region, small
from partflow.storage import Workspace

BATCHES = 16
MODES = ("exact", "batches")


@dataclass(frozen=True)
class PassStatus:
    """What is placed of a region (names of written tables), what its state is, and the batch in hand."""

    ws: Workspace
    region: Region
    todo: DataFrame
    state: DataFrame
    size: dict
    left: int
    taken: tuple
    log: Accounting
    batch: int = 0
    number: int = 1


class OnePass(IterativePartitioner):
    """What both one-pass methods share: the mode, the order, and the rounds of batches."""

    key: list[str] = []
    schema = ""

    def __init__(self, seed: int = 42, mode: str = "exact", batches: int = BATCHES) -> None:
        if mode not in MODES:
            raise ValueError(f"mode is one of {MODES}")
        self.seed, self.mode, self.batches = seed, mode, batches

    def order(self) -> Column:
        return edge_mix(seed=self.seed) if self.kind == "edges" else mix("v", self.seed)

    def best(self, status: PassStatus, some: DataFrame, sizes: DataFrame) -> DataFrame:
        """(key, part, score) of each element: its best part against the state, the least score first."""
        raise NotImplementedError

    def grown(self, status: PassStatus, got: DataFrame) -> DataFrame:
        """The state after ``got`` (key, part)."""
        raise NotImplementedError

    def begin(self, region: Region) -> PassStatus:
        ws = Workspace(region.free.sparkSession, "onepass")
        turn = F.greatest(F.lit(0), F.lit(self.batches) + F.floor(F.log2((self.order() + 1) / float(PRIME)))).cast("int")
        todo = ws.keep(region.free.select(*self.key, turn.alias("batch")), "todo0", free=False)
        return PassStatus(ws, region, todo, ws.keep(region.near, "state0", free=False), dict(region.size), region.n, (), Accounting())

    def done(self, status: PassStatus) -> bool:
        return not status.left

    def scope(self, status: PassStatus) -> DataFrame:
        """What is left of the batch in hand."""
        return status.todo.where(F.col("batch") == status.batch).select(*self.key)

    def update(self, status: PassStatus, scope: DataFrame) -> PassStatus:
        """Places as many of the batch as the parts of their choice can take; the rest chooses again."""
        ws, cap, number, size = status.ws, status.region.cap, status.number, dict(status.size)
        allowed = [p for p in size if size[p] < cap]
        sizes = ws.spark.createDataFrame([(p, size[p]) for p in allowed], "part int, size long")
        room = small(ws.spark, [(p, cap - size[p]) for p in allowed], "part int, room long")
        got = ws.keep(admit(self.best(status, scope, sizes), room, self.key, self.seed), f"got{number}", free=False)
        n = 0
        for r in got.groupBy("part").agg(F.count("*").alias("n")).collect():
            size[r["part"]] += r["n"]
            n += r["n"]
        if not n:
            return replace(status, batch=status.batch + 1)
        status.log.add(rows=status.left, assigned=n, restarts=0)
        left, taken = status.left - n, (*status.taken, f"got{number}")
        if not left:
            return replace(status, left=0, size=size, taken=taken)
        todo = ws.keep(status.todo.join(got.select(*self.key), self.key, "left_anti"), f"todo{number}", free=False)
        state = ws.keep(self.grown(status, got), f"state{number}", free=number % 8 == 0)
        ws.drop(f"todo{number - 1}", f"state{number - 1}")
        return replace(status, todo=todo, state=state, size=size, left=left, taken=taken, number=number + 1)

    def result(self, status: PassStatus) -> tuple[DataFrame, Accounting]:
        if not status.taken:
            return status.ws.spark.createDataFrame([], self.schema), status.log
        got = status.ws.spark.read.schema(", ".join(f"{c} long" for c in self.key) + ", part int").parquet(*map(status.ws.path, status.taken))
        return (got if self.kind == "edges" else got.withColumn("is_start", F.lit(False))), status.log

    def run(self, region: Region, max_rounds: int | None = None) -> tuple[DataFrame, Accounting]:
        if self.mode == "batches":
            return super().run(region, max_rounds)
        placed = Workspace(region.free.sparkSession, "onepass").keep(self.in_order(region), "placed", free=False)
        log = Accounting()
        log.add(rows=region.n, assigned=region.n, restarts=0)
        return placed, log

    def in_order(self, region: Region) -> DataFrame:
        """The exact pass over the sorted elements."""
        raise NotImplementedError


# ---------------------------------------------------------------- edges


def edge_scores(batch: DataFrame, covered: DataFrame, degrees: DataFrame, sizes: DataFrame, lam: float = 1.0) -> DataFrame:
    """(u, v, part, total): each edge of a batch against each part (k rows): replicas spared, more at the lower-degree
    end, and a load term. ``degrees``: v, d, counting the edge itself."""
    spread = sizes.agg(F.max("size").alias("most"), F.min("size").alias("least"))
    parts = F.broadcast(sizes.crossJoin(spread))  # k rows
    d = degrees.select("v", "d")
    rows = batch.select("u", "v").join(d.withColumnRenamed("v", "u").withColumnRenamed("d", "du"), "u").join(d.withColumnRenamed("d", "dv"), "v").crossJoin(parts)
    has = covered.select("v", "part").withColumn("has", F.lit(1))
    rows = rows.join(has.withColumnRenamed("v", "u").withColumnRenamed("has", "hu"), ["u", "part"], "left").join(has.withColumnRenamed("has", "hv"), ["v", "part"], "left")
    rep = lambda h, own: F.when(F.col(h) == 1, F.expr(f"({PPM} * (2 * (du + dv) - {own})) div (du + dv)")).otherwise(0)
    load = F.expr(f"({round(lam * PPM)} * (most - size)) div (1 + most - least)")
    return rows.select("u", "v", "part", "size", (rep("hu", "du") + rep("hv", "dv") + load).alias("total"))


def best_edge_part(scores: DataFrame) -> DataFrame:
    """(u, v, part, total): the largest score, then the smaller size, then the lower part."""
    best = F.min(F.struct((-F.col("total")).alias("less"), "size", "part"))
    return scores.groupBy("u", "v").agg(best.alias("b")).select("u", "v", F.col("b.part").alias("part"), (-F.col("b.less")).alias("total"))


class EdgeStream(OnePass):
    """One-pass edge placement by score, or with ``cases`` by the case rules."""

    kind, key, schema = "edges", ["u", "v"], "u long, v long, part int"

    def __init__(self, lam: float = 1.0, seed: int = 42, cases: bool = False, mode: str = "exact", batches: int = BATCHES) -> None:
        super().__init__(seed, mode, batches)
        self.lam, self.cases = lam, cases

    def best(self, status: PassStatus, some: DataFrame, sizes: DataFrame) -> DataFrame:
        if self.cases:
            rest = arcs(status.todo).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
            return edge_cases(some, status.state, rest, sizes).withColumn("score", F.lit(0).cast("long"))
        own = arcs(some).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
        degrees = status.state.groupBy("v").agg(F.sum("cnt").alias("d")).unionByName(own).groupBy("v").agg(F.sum("d").alias("d"))
        return best_edge_part(edge_scores(some, status.state, degrees, sizes, self.lam)).withColumn("score", -F.col("total"))

    def grown(self, status: PassStatus, got: DataFrame) -> DataFrame:
        return status.state.unionByName(cover(got)).groupBy("v", "part").agg(F.sum("cnt").alias("cnt"))

    def in_order(self, region: Region) -> DataFrame:
        near = region.near.select(F.lit(-2).cast("long").alias("h"), F.col("v").alias("u"), F.col("part").cast("long").alias("v"), F.col("cnt").cast("long").alias("cnt"))
        rows = near
        if self.cases:
            rest = arcs(region.free).groupBy(F.col("src").alias("u")).agg(F.count("*").alias("cnt"))
            rows = rows.unionByName(rest.select(F.lit(-1).cast("long").alias("h"), "u", F.lit(0).cast("long").alias("v"), "cnt"))
        rows = rows.unionByName(region.free.select(self.order().alias("h"), "u", "v", F.lit(0).cast("long").alias("cnt")))
        size, cap, lam, cases = region.size, region.cap, self.lam, self.cases

        def run(frames):
            import numpy as np
            import pandas as pd

            place = EdgePlacer(size, cap, lam, cases)
            for frame in frames:
                h, u, v, cnt = (frame[c].to_numpy(np.int64) for c in ("h", "u", "v", "cnt"))
                first = int(np.searchsorted(h, 0))
                for i in range(first):
                    place.know(int(h[i]), int(u[i]), int(v[i]), int(cnt[i]))
                if first < len(h):
                    yield pd.DataFrame({"u": u[first:], "v": v[first:], "part": place.all(u[first:].tolist(), v[first:].tolist())})

        return rows.repartition(1).sortWithinPartitions("h", "u", "v").mapInPandas(run, self.schema)


class EdgePlacer:
    """The state of an exact pass: parts of a vertex as bits of a number, its degree so far, and sizes of parts."""

    def __init__(self, size: dict, cap: int, lam: float, cases: bool) -> None:
        self.load, self.cap, self.lam, self.cases = dict(size), cap, round(lam * PPM), cases
        self.mask: dict = {}
        self.degree: dict = {}
        self.rest: dict = {}
        self.open = sorted(p for p in self.load if self.load[p] < cap)

    def know(self, what: int, x: int, y: int, n: int) -> None:
        """A row of the state: edges of ``x`` in part ``y``, or the edges of ``x`` that are still to come."""
        if what == -1:
            self.rest[x] = n
        else:
            self.mask[x] = self.mask.get(x, 0) | 1 << y
            self.degree[x] = self.degree.get(x, 0) + n

    def all(self, us: list, vs: list) -> list:
        return [self.one(a, b) for a, b in zip(us, vs, strict=True)]

    def one(self, a: int, b: int) -> int:
        load, mask = self.load, self.mask
        ma, mb = mask.get(a, 0), mask.get(b, 0)
        if self.cases:
            rest = self.rest
            pick = ma & mb
            if not pick:
                pick = (ma if rest[a] > rest[b] or (rest[a] == rest[b] and a < b) else mb) if ma and mb else ma | mb
            some = [p for p in self.open if pick >> p & 1] or self.open
            best = min(some, key=lambda p: (load[p], p))
            rest[a] -= 1
            rest[b] -= 1
        else:
            degree = self.degree
            da, db = degree.get(a, 0) + 1, degree.get(b, 0) + 1
            degree[a], degree[b] = da, db
            loads = [load[p] for p in self.open]
            most, least = max(loads), min(loads)
            both, spread, lam = da + db, 1 + most - least, self.lam
            wa, wb = PPM * (2 * both - da) // both, PPM * (2 * both - db) // both
            best, top = 0, None
            for p, n in zip(self.open, loads, strict=True):
                value = (wa if ma >> p & 1 else 0) + (wb if mb >> p & 1 else 0) + lam * (most - n) // spread
                if top is None or value > top or (value == top and n < load[best]):
                    best, top = p, value
        load[best] += 1
        mask[a], mask[b] = ma | 1 << best, mb | 1 << best
        if load[best] >= self.cap:
            self.open.remove(best)
        return best


def stream_edge(edges: DataFrame, k: int, eps_ppm: int = 100_000, lam: float = 1.0, seed: int = 42, mode: str = "exact", batches: int = BATCHES) -> PartitionState:
    return batch_edges(EdgeStream(lam, seed, False, mode, batches), edges, k, eps_ppm)


def stream_edge_cases(edges: DataFrame, k: int, eps_ppm: int = 100_000, seed: int = 42, mode: str = "exact", batches: int = BATCHES) -> PartitionState:
    return batch_edges(EdgeStream(1.0, seed, True, mode, batches), edges, k, eps_ppm)


def inc_stream_edge(state: PartitionState, delta: DataFrame, min_support: int = 1, lam: float = 1.0, seed: int = 42, mode: str = "exact", batches: int = BATCHES, split: str = "touched") -> PartitionState:
    """New, cancelled and weakly supported edges are streamed again against the old state."""
    from partflow.operators.incremental import Incrementalizer

    return Incrementalizer(EdgeStream(lam, seed, False, mode, batches), min_support=min_support, split=split, seed=seed).step(state, delta)


def edge_cases(batch: DataFrame, covered: DataFrame, free_degrees: DataFrame, sizes: DataFrame) -> DataFrame:
    """(u, v, part): the case rules for a batch against a snapshot, on sets of parts."""
    sets = covered.groupBy("v").agg(F.sort_array(F.collect_set("part")).alias("parts"))  # at most k parts
    none = F.array().cast("array<int>")
    rows = batch.join(sets.select(F.col("v").alias("u"), F.col("parts").alias("a")), "u", "left").join(sets.withColumnRenamed("parts", "b"), "v", "left")
    rows = rows.join(free_degrees.select(F.col("v").alias("u"), F.col("d").alias("fu")), "u", "left").join(free_degrees.select("v", F.col("d").alias("fv")), "v", "left")
    a, b = F.coalesce("a", none), F.coalesce("b", none)
    both = F.array_intersect(a, b)
    wider = F.when((F.col("fu") > F.col("fv")) | ((F.col("fu") == F.col("fv")) & (F.col("u") < F.col("v"))), a).otherwise(b)
    pick = F.when(F.size(both) > 0, both).when((F.size(a) > 0) & (F.size(b) > 0), wider).otherwise(F.array_union(a, b))
    loads = sizes.agg(F.sort_array(F.collect_list(F.struct("size", "part"))).alias("loads"))  # k entries, by size
    rows = rows.withColumn("pick", pick).crossJoin(F.broadcast(loads))
    allowed = F.filter("loads", lambda x: F.array_contains("pick", x["part"]))
    return rows.select("u", "v", F.coalesce(F.get(allowed, F.lit(0)), F.get("loads", F.lit(0)))["part"].alias("part"))


def hybrid_stream(edges: DataFrame, k: int, eps_ppm: int = 100_000, degree_cut: int = 100, seed: int = 42, batches: int = BATCHES) -> PartitionState:
    """Edges of low-degree vertices stay together where their vertex is placed; those between hubs are hashed by an end.

    Vertices that own edges (their anchor end, the one of lower degree) come in hash-ordered batches; one goes to the part
    that holds most owned edges of its neighbours, less a price that grows with what the part holds of vertices and of
    edges together. What the objective leaves above the capacity moves by hash.
    """
    spark = edges.sparkSession
    ws = Workspace(spark, "hybrid")
    degree = arcs(edges).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    both = edges.join(degree.select(F.col("v").alias("u"), F.col("d").alias("du")), "u").join(degree.select("v", F.col("d").alias("dv")), "v")
    second = (F.col("dv") < F.col("du")) | ((F.col("dv") == F.col("du")) & (F.col("v") < F.col("u")))
    rows = both.select("u", "v", F.when(second, F.col("v")).otherwise(F.col("u")).alias("anchor"), F.when(second, F.col("u")).otherwise(F.col("v")).alias("other"), (F.least("du", "dv") <= degree_cut).alias("low"))
    rows, n_edges = ws.counted(rows, "rows")
    owners, n_owners = ws.counted(rows.where("low").groupBy(F.col("anchor").alias("v")).agg(F.count("*").alias("n")).withColumn("batch", (mix("v", seed) % batches).cast("int")), "owners")
    a = math.sqrt(k) * n_edges / max(1.0, n_owners**1.5)
    homes, seen = None, spark.createDataFrame([], "other long, home int, n long")
    held, owned = dict.fromkeys(range(1, k + 1), 0), dict.fromkeys(range(1, k + 1), 0)
    for i in range(batches if n_owners else 0):
        mean = max(1, n_edges) / max(1, n_owners)
        price = small(spark, [(p, int(PPM * 1.5 * a * math.sqrt((held[p] + owned[p] / mean) / 2))) for p in held], "home int, price long")
        mine = owners.where(F.col("batch") == i)
        # Neighbours that an owner shares with owners placed before it, by part.
        links = rows.where("low").join(mine.select(F.col("v").alias("anchor")), "anchor", "left_semi").select("anchor", "other")
        near = links.join(seen, "other").groupBy(F.col("anchor").alias("v"), "home").agg(F.count("*").alias("near"))
        score = F.coalesce("near", F.lit(0)) * PPM - F.col("price")
        choice = mine.select("v", "n").crossJoin(price).join(near, ["v", "home"], "left").groupBy("v").agg(F.first("n").alias("n"), F.max_by("home", F.struct(score.alias("s"), -F.col("home"))).alias("home"))  # k rows a vertex
        got = ws.keep(choice, f"homes{i}", free=False)
        for r in got.groupBy("home").agg(F.count("*").alias("c"), F.sum("n").alias("n")).collect():
            held[r["home"]] += r["c"]
            owned[r["home"]] += r["n"]
        homes = got if homes is None else homes.unionByName(got)
        shared = links.join(got.select(F.col("v").alias("anchor"), "home"), "anchor").groupBy("other", "home").agg(F.count("*").alias("n"))
        seen = ws.keep(seen.unionByName(shared).groupBy("other", "home").agg(F.sum("n").alias("n")), f"seen{i}", free=False)
    if homes is None:
        homes = spark.createDataFrame([], "v long, home int")
    home = F.when(F.col("low"), F.col("home")).otherwise((mix("other", seed) % k + 1).cast("int"))
    parts = ws.keep(rows.join(homes.select(F.col("v").alias("anchor"), "home"), "anchor", "left").select("u", "v", home.alias("part")), "placed", free=False)
    return PartitionState("edges", edges, ws.keep(rebalance_only(parts, "edges", k, eps_ppm, seed), "assign", free=False), k, eps_ppm)


# ---------------------------------------------------------------- vertices


def vertex_scores(batch: DataFrame, scores: DataFrame, sizes: DataFrame, k: int, n_edges: int, n_vertices: int) -> DataFrame:
    """(v, part, size, total) of each vertex (v) and part (k rows): neighbours inside, less a growing price of the part's size."""
    a = math.sqrt(k) * n_edges / (n_vertices * math.sqrt(n_vertices))
    rows = batch.select("v").crossJoin(F.broadcast(sizes)).join(scores, ["v", "part"], "left")
    price = F.floor(F.lit(PPM * 1.5 * a) * F.sqrt(F.col("size").cast("double"))).cast("long")
    return rows.select("v", "part", "size", (F.coalesce("nbr_w", F.lit(0)) * PPM - price).alias("total"))


def best_vertex_part(scores: DataFrame) -> DataFrame:
    best = F.min(F.struct((-F.col("total")).alias("less"), "size", "part"))
    return scores.groupBy("v").agg(best.alias("b")).select("v", F.col("b.part").alias("part"), (-F.col("b.less")).alias("total"))


class VertexStream(OnePass):
    """One-pass vertex placement: neighbours inside, less a price of the part's size."""

    kind, key, schema = "vertices", ["v"], "v long, part int, is_start boolean"

    def best(self, status: PassStatus, some: DataFrame, sizes: DataFrame) -> DataFrame:
        near = status.state.where("nbr_w > 0").select("v", F.col("part").cast("int").alias("part"), "nbr_w")
        return best_vertex_part(vertex_scores(some, near, sizes, status.region.k, *status.region.totals)).withColumn("score", -F.col("total"))

    def grown(self, status: PassStatus, got: DataFrame) -> DataFrame:
        told = status.region.links.join(got.select(F.col("v").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("v"), "part").agg(F.count("*").alias("nbr_w"))
        return status.state.unionByName(told).groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w"))

    def in_order(self, region: Region) -> DataFrame:
        n_edges, n_vertices = region.totals
        price = PPM * 1.5 * (math.sqrt(region.k) * n_edges / (n_vertices * math.sqrt(n_vertices))) if n_vertices else 0.0
        zero = F.lit(0).cast("long")
        rows = region.near.select("v", F.lit(0).alias("what"), F.col("part").cast("long").alias("x"), F.col("nbr_w").cast("long").alias("w"))
        rows = rows.unionByName(region.links.select(F.col("src").alias("v"), F.lit(1).alias("what"), F.col("dst").alias("x"), zero.alias("w")))
        rows = rows.unionByName(region.free.select("v", F.lit(2).alias("what"), zero.alias("x"), zero.alias("w")))
        size, cap = region.size, region.cap

        def run(frames):
            import pandas as pd

            load, part, count = dict(size), {}, {}
            names = sorted(load)
            for frame in frames:
                out = []
                for v, what, x, w in zip(*(frame[c].tolist() for c in ("v", "what", "x", "w")), strict=True):
                    if what == 0:
                        count[x] = count.get(x, 0) + w
                    elif what == 1:
                        if p := part.get(x):
                            count[p] = count.get(p, 0) + 1
                    else:
                        best = min((p for p in names if load[p] < cap), key=lambda p: (-(count.get(p, 0) * PPM - math.floor(price * math.sqrt(load[p]))), load[p], p))
                        part[v] = best
                        load[best] += 1
                        count.clear()
                        out.append((v, best, False))
                yield pd.DataFrame(out, columns=["v", "part", "is_start"])

        # A vertex is placed at its own row, which comes after those of its neighbours.
        return rows.withColumn("h", self.order()).repartition(1).sortWithinPartitions("h", "v", "what").select("v", "what", "x", "w").mapInPandas(run, self.schema)


def stream_vertex(edges: DataFrame, k: int, eps_ppm: int = 100_000, seed: int = 42, mode: str = "exact", batches: int = BATCHES) -> PartitionState:
    return batch_vertices(VertexStream(seed, mode, batches), edges, k, eps_ppm)


def inc_stream_vertex(state: PartitionState, delta: DataFrame, weak: str = "best_other", seed: int = 42, mode: str = "exact", batches: int = BATCHES, split: str = "touched") -> PartitionState:
    """Vertices that the batch touches and that sit badly, new ones and cancelled ones are streamed again against the old state."""
    from partflow.operators.incremental import Incrementalizer

    return Incrementalizer(VertexStream(seed, mode, batches), mode=weak, split=split, seed=seed).step(state, delta)
