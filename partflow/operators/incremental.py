"""Increments of iterative partitioners: reset what a batch of updates calls for, then resume the same rounds.

The method is given; what is added is its first scope. Deleted elements leave, parts above the new capacity cancel just
enough, elements at a touched vertex that have little support in their part are reset, and the method's own rounds go on
from the saved assignment on that region alone. All tables that a step reads are buckets of touched vertices, of what
was cancelled and of the ends of what was reset; what it writes are rows of changes. ``account`` of the new state
counts both.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity
from partflow.operators.rebalance import pick_cancelled, plan_cancellations
from partflow.operators.updates import arcs, net, vertices
from partflow.plans.state import IterativePartitioner, PartitionState, Region
from partflow.plans.store import Store, at_rest, bucket
from partflow.storage import Workspace, observed


def _turned(edges: DataFrame, *more: str) -> DataFrame:
    """(src, dst) both ways, with the columns ``more``."""
    way = lambda a, b: F.struct(F.col(a).alias("src"), F.col(b).alias("dst"), *more)
    return edges.select(F.explode(F.array(way("u", "v"), way("v", "u"))).alias("x")).select("x.*")


class Incrementalizer:
    """``method`` made incremental.

    ``min_support`` (edges): a touched vertex's edge is reset if its part holds at most so many edges of that vertex.
    ``mode``, ``tau``, ``phi`` (vertices): when a touched vertex is reset, as in ``edgecut.weak_vertices``. ``split``:
    how a part's cancellations are dealt to buckets.
    """

    def __init__(self, method: IterativePartitioner, min_support: int = 1, mode: str = "best_other", tau: int = 0, phi: float = 0.5, split: str = "touched", seed: int = 42) -> None:
        self.method, self.min_support, self.mode, self.tau, self.phi, self.split, self.seed = method, min_support, mode, tau, phi, split, seed

    def step(self, state: PartitionState, delta: DataFrame) -> PartitionState:
        """The state after the batch. A state that is not at rest is written to a store first."""
        store = at_rest(state).store.compact()
        ws = Workspace(store.spark, "step")
        last, n = ws.counted(net(delta), "net")
        account = {"updates": n, "read": 0, "region": 0, "changes": 0, "written": 0}
        if not n:
            return store.state(change=self._no_change(store), account=account)
        step = self._edges if store.kind == "edges" else self._vertices
        return step(store, ws, last, account)

    def _no_change(self, store: Store) -> DataFrame:
        key = "u long, v long" if store.kind == "edges" else "v long"
        return store.spark.createDataFrame([], f"{key}, old_part int, new_part int")

    def _scan(self, store: Store, ws: Workspace, account: dict, name: str, table: str, some: list[int], keep) -> DataFrame:
        """``keep`` of a table's rows in some buckets, written; the rows read are added to the account."""
        if not some:
            return ws.keep(keep(store.read(table, some)), name, free=False)
        seen = Observation()
        out = ws.keep(keep(store.read(table, some).observe(seen, F.count(F.lit(1)).alias("n"))), name, free=False)
        account["read"] += observed(seen) or 0
        return out

    def _sizes(self, ws: Workspace, placed: DataFrame, size: dict) -> tuple[DataFrame, int, dict]:
        """What a run placed, its rows, and the sizes of parts with it."""
        placed, n, taken = ws.tallied(placed, "placed", "part", sorted(size))
        return placed, n, {p: m + taken[p] for p, m in size.items()}

    def _plan(self, store: Store, ws: Workspace, gone: DataFrame, at: str, cap: int, touched: list[int]) -> tuple[DataFrame, list[int]]:
        """(bkt, part, r) and the buckets that give something up."""
        less = gone.groupBy(bucket(at, store.buckets).alias("bkt"), "part").agg((-F.count("*")).alias("cnt"))
        stats = store.stats().unionByName(less).groupBy("bkt", "part").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")
        plan = ws.keep(plan_cancellations(stats, store.k, cap, self.split, touched), "plan", free=False)
        return plan, sorted(r["bkt"] for r in plan.select("bkt").distinct().collect())

    # ------------------------------------------------------------ vertex-cut

    def _edges(self, store: Store, ws: Workspace, last: DataFrame, account: dict) -> PartitionState:
        parts = sorted(store.size)
        touched = vertices(last)
        tb = store.buckets_of(touched, n=account["updates"])
        near = self._scan(store, ws, account, "near", "arcs", tb, lambda t: t.join(touched.select(F.col("v").alias("src")), "src", "left_semi"))
        present = near.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "part")
        effective, n_effective, lost_by = ws.tallied(last.join(present, ["u", "v"], "left").where("(op = 'delete') = (part IS NOT NULL)"), "effective", "part", parts)
        gone = effective.where("op = 'delete'").select("u", "v", "part")
        gone_both = _turned(gone)
        size = {p: n - lost_by[p] for p, n in store.size.items()}
        n_edges = sum(size.values()) + n_effective - sum(lost_by.values())
        cap = capacity(n_edges, store.k, store.ppm)
        pieces = [effective.where("op = 'insert'").select("u", "v", F.lit(None).cast("int").alias("old"))]
        alive = near.join(gone_both, ["src", "dst"], "left_anti")
        if max(size.values()) > cap:
            plan, pb = self._plan(store, ws, gone, "u", cap, tb)
            pool = self._scan(store, ws, account, "pool", "arcs", pb, lambda t: t.where("src < dst").join(gone_both, ["src", "dst"], "left_anti").select(F.col("src").alias("u"), F.col("dst").alias("v"), "part"))
            cancelled = ws.keep(pick_cancelled(pool, "edges", plan, store.buckets, self.seed), "cancelled", free=False)
            alive = alive.join(_turned(cancelled), ["src", "dst"], "left_anti")
            pieces.append(cancelled.select("u", "v", F.col("part").alias("old")))
        if self.min_support:
            few = alive.groupBy("src", "part").agg(F.count("*").alias("cnt")).where(F.col("cnt") <= self.min_support)
            pieces.append(alive.join(few, ["src", "part"], "left_semi").select(F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v"), F.col("part").alias("old")).distinct())
        free = pieces[0]
        for piece in pieces[1:]:
            free = free.unionByName(piece)
        free, n_free, freed = ws.tallied(free, "free", "old", parts)
        size = {p: n - freed[p] for p, n in size.items()}
        ends = vertices(free)
        vb = store.buckets_of(ends, n=n_free)
        away = gone_both.unionByName(_turned(free))
        cov = self._scan(store, ws, account, "cover", "arcs", vb, lambda t: t.join(ends.select(F.col("v").alias("src")), "src", "left_semi").join(away, ["src", "dst"], "left_anti").groupBy(F.col("src").alias("v"), "part").agg(F.count("*").alias("cnt")))
        placed, log = self.method.run(Region(free, cov, None, size, store.k, cap, n_free, (n_edges, 0)))
        placed, _, size = self._sizes(ws, placed, size)
        moved = free.join(placed.select("u", "v", "part"), ["u", "v"]).where("NOT (old <=> part)").select("u", "v", F.col("old").alias("old_part"), F.col("part").alias("new_part"))
        lost = gone.select("u", "v", F.col("part").alias("old_part"), F.lit(None).cast("int").alias("new_part"))
        change, n_change = ws.counted(moved.unionByName(lost), "change")
        rows = _turned(change, "new_part").select("src", "dst", F.col("new_part").alias("part"), F.col("new_part").isNotNull().alias("alive"))
        signed = change.select(bucket("u", store.buckets).alias("bkt"), F.explode(F.array(F.struct(F.col("old_part").alias("part"), F.lit(-1).cast("long").alias("n")), F.struct(F.col("new_part").alias("part"), F.lit(1).cast("long").alias("n")))).alias("x")).where("x.part IS NOT NULL")
        account |= {"region": n_free, "changes": n_change, "written": 2 * n_change, "rounds": len(log.rounds)}
        written = store.buckets_of(vertices(change), n=n_change) if n_change else []
        new = store.append({"arcs": (rows, 2 * n_change)}, signed.groupBy("bkt", "x.part").agg(F.sum("x.n").alias("cnt")), written, n_edges=n_edges, size=size)
        return new.state(log.kept(), change, account)

    # ------------------------------------------------------------ edge-cut

    def _vertices(self, store: Store, ws: Workspace, last: DataFrame, account: dict) -> PartitionState:
        parts = sorted(store.size)
        touched = ws.keep(vertices(last), "touched", free=False)
        tb = store.buckets_of(touched, n=account["updates"])
        near = self._scan(store, ws, account, "near", "arcs", tb, lambda t: t.join(touched.select(F.col("v").alias("src")), "src", "left_semi"))
        old = self._scan(store, ws, account, "old", "nodes", tb, lambda t: t.join(touched, "v", "left_semi"))
        present = near.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), F.lit(True).alias("there"))
        effective = last.join(present, ["u", "v"], "left").where("(op = 'delete') = (there IS NOT NULL)").drop("there")
        sign = F.when(F.col("op") == "insert", 1).otherwise(-1).cast("long")
        steps, n_steps, signs = ws.tallied(_turned(effective.withColumn("n", sign), "n"), "steps", "n", [1, -1])
        # Degrees after the batch tell which touched vertices vanish and which are new.
        degree = near.select(F.col("src").alias("v"), F.lit(1).cast("long").alias("n")).unionByName(steps.select(F.col("src").alias("v"), "n")).groupBy("v").agg(F.sum("n").alias("d"))
        seen = touched.join(degree, "v", "left").join(old.select("v", "part"), "v", "left").select("v", "part", (F.coalesce("d", F.lit(0)) > 0).alias("lives"))
        seen = seen.where("part IS NOT NULL OR lives").withColumn("fate", F.when(F.col("part").isNull(), 0).when(F.col("lives"), -1).otherwise(F.col("part")))
        seen, _, fates = ws.tallied(seen, "seen", "fate", [0, *parts])
        vanished = seen.where("part IS NOT NULL AND NOT lives").select("v", "part")
        fresh = seen.where("part IS NULL").select("v")
        size = {p: n - fates[p] for p, n in store.size.items()}
        n_vertices = sum(size.values()) + fates[0]
        n_edges = store.n_edges + (signs[1] - signs[-1]) // 2
        cap = capacity(n_vertices, store.k, store.ppm)
        # What the updates do to the scores of their ends, by the old parts of the other ends.
        first = steps.join(old.select(F.col("v").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("v"), "part").agg(F.sum("n").alias("nbr_w")).where("nbr_w <> 0")
        first = ws.keep(first, "first", free=False)
        pieces, shifts = [fresh.withColumn("old", F.lit(None).cast("int"))], [first]
        stay = seen.where("part IS NOT NULL AND lives").select("v", "part")
        if max(size.values()) > cap:
            plan, pb = self._plan(store, ws, vanished, "v", cap, tb)
            pool = self._scan(store, ws, account, "pool", "nodes", pb, lambda t: t.join(vanished.select("v"), "v", "left_anti").select("v", "part"))
            cancelled = ws.keep(pick_cancelled(pool, "vertices", plan, store.buckets, self.seed), "cancelled", free=False)
            around = self._scan(store, ws, account, "around", "arcs", store.buckets_of(cancelled), lambda t: t.join(cancelled.select(F.col("v").alias("src"), "part"), "src").groupBy(F.col("dst").alias("v"), "part").agg((-F.count("*")).alias("nbr_w")))
            shifts.append(around)
            stay = stay.join(cancelled.select("v"), "v", "left_anti")
            pieces.append(cancelled.select("v", F.col("part").alias("old")))
        weak = self._weak(store, ws, account, touched, tb, stay, shifts, near, steps)
        pieces.append(weak)
        free = pieces[0]
        for piece in pieces[1:]:
            free = free.unionByName(piece.select("v", "old"))
        free, n_free, freed = ws.tallied(free, "free", "old", parts)
        size = {p: n - freed[p] for p, n in size.items()}
        fb = store.buckets_of(free, n=n_free)
        mine = free.select(F.col("v").alias("src"))
        after = steps.join(mine, "src", "left_semi")
        links = self._scan(store, ws, account, "links", "arcs", fb, lambda t: t.join(mine, "src", "left_semi").join(after, ["src", "dst"], "left_anti").unionByName(after.where("n > 0").select("src", "dst")))
        inner = ws.keep(links.join(free.select(F.col("v").alias("dst"), "old"), "dst"), "inner", free=False)
        lent = inner.where("old IS NOT NULL").select(F.col("src").alias("v"), F.col("old").alias("part"), F.lit(-1).cast("long").alias("nbr_w"))
        scores = self._scan(store, ws, account, "scores", "scores", fb, lambda t: t.join(free, "v", "left_semi").unionByName(first.join(free, "v", "left_semi")).unionByName(lent).groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w")).where("nbr_w > 0"))
        placed, log = self.method.run(Region(free.select("v"), scores, inner.select("src", "dst"), size, store.k, cap, n_free, (n_edges, n_vertices)))
        both, _, size = self._sizes(ws, free.join(placed.select("v", "part", "is_start"), "v"), size)
        moved = both.where("NOT (old <=> part)").select("v", F.col("old").alias("old_part"), F.col("part").alias("new_part"))
        lost = vanished.select("v", F.col("part").alias("old_part"), F.lit(None).cast("int").alias("new_part"))
        change, n_change = ws.counted(moved.unionByName(lost), "change")
        # Segments: arcs that came and went, nodes, and what moved vertices do to the scores of their neighbours.
        told = links.join(moved.select(F.col("v").alias("src"), "old_part", "new_part"), "src").select(F.col("dst").alias("v"), F.explode(F.array(F.struct(F.col("old_part").alias("part"), F.lit(-1).cast("long").alias("nbr_w")), F.struct(F.col("new_part").alias("part"), F.lit(1).cast("long").alias("nbr_w")))).alias("x")).where("x.part IS NOT NULL").select("v", "x.part", "x.nbr_w")
        told, n_told = ws.counted(told.unionByName(first).groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w")).where("nbr_w <> 0"), "told")
        nodes = both.select("v", "part", "is_start", F.lit(True).alias("alive")).unionByName(vanished.select("v", "part", F.lit(False).alias("is_start"), F.lit(False).alias("alive")))
        signed = change.select(bucket("v", store.buckets).alias("bkt"), F.explode(F.array(F.struct(F.col("old_part").alias("part"), F.lit(-1).cast("long").alias("n")), F.struct(F.col("new_part").alias("part"), F.lit(1).cast("long").alias("n")))).alias("x")).where("x.part IS NOT NULL")
        account |= {"region": n_free, "changes": n_change, "written": n_steps + n_free + n_told, "rounds": len(log.rounds)}
        written = sorted({*tb, *fb, *store.buckets_of(told, n=n_told)})
        tables = {"arcs": (steps.select("src", "dst", (F.col("n") > 0).alias("alive")), n_steps), "nodes": (nodes, n_free), "scores": (told, n_told)}
        new = store.append(tables, signed.groupBy("bkt", "x.part").agg(F.sum("x.n").alias("cnt")), written, n_edges=n_edges, n_vertices=n_vertices, size=size)
        return new.state(log.kept(), change, account)

    def _weak(self, store: Store, ws: Workspace, account: dict, touched: DataFrame, tb: list[int], stay: DataFrame, shifts: list[DataFrame], near: DataFrame, steps: DataFrame) -> DataFrame:
        """(v, old): touched vertices that keep a part which is a poor place, by the kept scores."""
        out = stay.select("v", F.col("part").alias("old"))
        if self.mode == "off":
            return out.limit(0)
        if self.mode == "all":
            return out

        def fold(table: DataFrame) -> DataFrame:
            rows = table.join(stay.select("v"), "v", "left_semi")
            for shift in shifts:
                rows = rows.unionByName(shift.join(stay.select("v"), "v", "left_semi").select("v", "part", "nbr_w"))
            rows = out.join(rows, "v", "left").groupBy("v", "old", "part").agg(F.coalesce(F.sum("nbr_w"), F.lit(0)).alias("w"))
            own = F.col("part") == F.col("old")
            return rows.groupBy("v", "old").agg(F.coalesce(F.max(F.when(own, F.col("w"))), F.lit(0)).alias("inside"), F.coalesce(F.max(F.when(~own, F.col("w"))), F.lit(0)).alias("other"), F.sum("w").alias("whole"))

        rated = self._scan(store, ws, account, "rated", "scores", tb, fold)
        if self.mode == "threshold":
            # Neighbours that have no part: what the degree holds beyond the scores.
            degree = near.select(F.col("src").alias("v"), F.lit(1).cast("long").alias("n")).unionByName(steps.select(F.col("src").alias("v"), "n")).groupBy("v").agg(F.sum("n").alias("d"))
            return rated.join(degree, "v").where(F.col("inside") - (F.col("d") - F.col("whole")) <= self.tau).select("v", "old")
        if self.mode == "fraction":
            return rated.where(F.col("inside") <= self.phi * F.col("whole")).select("v", "old")
        return rated.where("inside < other").select("v", "old")
