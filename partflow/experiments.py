"""The experiments: increments against batch runs over update shares, parts, update kinds, real windows and growing graphs.

Each row is one setting, with what was measured of the incremental run and of the batch run on the updated graph (cut or
replicas, migration, balance, rows read and written). ``*_holds`` queries state, for the same settings, which of the
reported behaviours hold; SQL checks those. Times are ``bench.py``'s.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.operators import apps, edgecut, measures, onepass, outside, repartition, updates, vertexcut
from partflow.plans.state import PartitionState
from partflow.plans.store import at_rest
from partflow.sources.graphs import Tables, graph, session_dated, synthetic
from partflow.storage import Workspace, side_by_side

EPS, FRAC, SEED = 100_000, 0.3, 42

#: Batch run and increment of each method.
METHODS: dict[str, tuple[Callable, Callable]] = {
    "neighbor_expansion": (lambda e, k: vertexcut.neighbor_expansion(e, k, EPS, select_frac=FRAC), lambda s, d: vertexcut.inc_neighbor_expansion(s, d, select_frac=FRAC)),
    "greedy_growth": (lambda e, k: edgecut.greedy_growth(e, k, EPS, select_frac=FRAC), lambda s, d: edgecut.inc_greedy_growth(s, d, select_frac=FRAC)),
    "stream_edge": (lambda e, k: onepass.stream_edge(e, k, EPS), lambda s, d: onepass.inc_stream_edge(s, d)),
    "stream_vertex": (lambda e, k: onepass.stream_vertex(e, k, EPS), lambda s, d: onepass.inc_stream_vertex(s, d)),
    "light_repartition": (lambda e, k: edgecut.greedy_growth(e, k, EPS, select_frac=FRAC), lambda s, d: repartition.light_repartition(s, d)),
    "multilevel_repartition": (lambda e, k: edgecut.greedy_growth(e, k, EPS, select_frac=FRAC), lambda s, d: repartition.multilevel_repartition(s, d)),
}
SCHEMA = "graph string, method string, k int, share int, kind string, edges long, inc_cut_ppm long, batch_cut_ppm long, inc_moved_ppm long, batch_moved_ppm long, inc_balanced boolean, batch_balanced boolean, read long, region long, written long"
PAIR = ("neighbor_expansion", "greedy_growth")


def cut_ppm(state: PartitionState) -> int:
    """Replicas of a vertex, or the share of edges cut, in ppm."""
    if state.kind == "edges":
        return measures.replicas(state.assign).first()["replica_ppm"]
    return measures.edge_cut(state.edges, state.assign).first()["cut_ppm"]


def balanced(state: PartitionState) -> bool:
    return measures.balance(state.assign.select("part"), state.k, state.ppm).first()["balanced"]


class Setting:
    """A graph and its update batches, written once."""

    def __init__(self, spark: SparkSession, name: str, edges: DataFrame) -> None:
        self.name, self.ws, self.batches = name, Workspace(spark, "experiment"), {}
        self.edges, self.n = self.ws.counted(edges.select("u", "v"), "edges")

    def batch(self, share: int, kind: str = "both", seed: int = SEED) -> tuple[DataFrame, DataFrame]:
        key = (share, kind, seed)
        if key not in self.batches:
            base, delta = updates.random_updates(self.edges, share, kind, seed)
            tag = f"{share}-{kind}-{seed}"
            self.batches[key] = self.ws.keep(base, f"base-{tag}", free=False), self.ws.keep(delta, f"delta-{tag}", free=False)
        return self.batches[key]

    def measure(self, method: str, k: int, share: int, kind: str = "both") -> tuple:
        """One row of SCHEMA."""
        base, delta = self.batch(share, kind)
        run, inc = METHODS[method]
        old = at_rest(run(base, k))
        new = inc(old, delta)
        again = run(new.edges, k)
        # The store is read once for all measures; the new run has written the edges.
        new = replace(new, edges=again.edges, assign=self.ws.keep(new.assign, f"assign-{method}-{k}-{share}-{kind}", free=False))
        moved = lambda s: measures.migration(old.assign, s.assign, old.key).first()["moved_ppm"]
        account = new.account
        return (self.name, method, k, share, kind, self.n, cut_ppm(new), cut_ppm(again), moved(new), moved(again), balanced(new), balanced(again), account.get("read"), account.get("region"), account.get("written"))


def _grid(spark: SparkSession, folder: str, name: str, settings: list[tuple]) -> DataFrame:
    """Rows for (method, k, share, kind) of one graph."""
    s = Setting(spark, name, graph(spark, folder, name))
    side_by_side(spark, [partial(s.batch, *x) for x in dict.fromkeys(x[2:] for x in settings)], s.n)
    return spark.createDataFrame(side_by_side(spark, [partial(s.measure, *x) for x in settings], s.n), SCHEMA)


def by_share(spark: SparkSession, folder: str, name: str = "trade", k: int = 8, methods: tuple = PAIR, shares: tuple = (10, 30, 50)) -> DataFrame:
    """Cut and migration over the share of edges that a batch updates."""
    return _grid(spark, folder, name, [(m, k, p, "both") for m in methods for p in shares])


def by_parts(spark: SparkSession, folder: str, name: str = "trade", methods: tuple = PAIR, parts: tuple = (2, 8, 32)) -> DataFrame:
    """Cut and migration over the number of parts, at a share of a tenth."""
    return _grid(spark, folder, name, [(m, k, 10, "both") for m in methods for k in parts])


def one_way(spark: SparkSession, folder: str, name: str = "basket", k: int = 8, methods: tuple = PAIR) -> DataFrame:
    """Batches of insertions alone and of deletions alone."""
    return _grid(spark, folder, name, [(m, k, 10, kind) for m in methods for kind in ("insert", "delete")])


def road(spark: SparkSession, folder: str) -> DataFrame:
    """The graph of small degrees and a long diameter."""
    return by_share(spark, folder, "road", shares=(10,))


def baselines(spark: SparkSession, folder: str, name: str = "session") -> DataFrame:
    """All increments and both repartitioners on one graph."""
    return _grid(spark, folder, name, [(m, 4, 10, "both") for m in METHODS])


def windows(spark: SparkSession, folder: str, k: int = 4, count: int = 5, first: int = 3, methods: tuple = PAIR) -> DataFrame:
    """Real meetings in consecutive windows of three days: each window's first meetings and expired edges are a batch."""
    ws = Workspace(spark, "windows")
    feed = ws.keep(updates.session_windows(session_dated(Tables(spark, folder)), "2024-01-01"), "feed", free=False)
    number = F.when(F.col("op") == "insert", 0).otherwise(1)
    rows = []
    for name in methods:
        run, inc = METHODS[name]
        # The graph as the windows before the first left it.
        born = feed.where((F.col("window") < first) & (F.col("op") == "insert")).select("u", "v")
        gone = feed.where((F.col("window") < first) & (F.col("op") == "delete")).select("u", "v")
        state = at_rest(run(born.join(gone, ["u", "v"], "left_anti"), k))
        for w in range(first, first + count):
            delta = ws.keep(feed.where(F.col("window") == w).select(number.alias("seq"), "op", "u", "v"), f"delta-{name}-{w}", free=False)
            old, state = state, inc(state, delta)
            moved = measures.migration(old.assign, state.assign, old.key).first()["moved_ppm"]
            rows.append((name, w, state.store.n_edges, balanced(state), moved, cut_ppm(state), state.account["read"], state.account["written"]))
    return spark.createDataFrame(rows, "method string, window int, edges long, balanced boolean, moved_ppm long, cut_ppm long, read long, written long")


def growth(spark: SparkSession, folder: str, base: int | None = None, k: int = 8, scales: tuple = (1.0, 2.6, 4.1), batch: int = 200) -> DataFrame:
    """Generated graphs that grow while the batch does not: what a step reads and changes. ``base``: edges of the smallest."""
    base = base or max(2_000, graph(spark, folder, "session").count())

    def start(scale: float) -> tuple[Setting, DataFrame, DataFrame]:
        n = int(base * scale)
        s = Setting(spark, f"synthetic-{scale}", synthetic(spark, n, max(64, n // 10), 0.5))
        before, delta = s.batch(10)
        return s, before, s.ws.keep(delta.orderBy("seq").limit(batch), "few", free=False)

    def step(scale: float, s: Setting, before: DataFrame, few: DataFrame, name: str) -> tuple:
        run, inc = METHODS[name]
        new = inc(at_rest(run(before, k)), few)
        return name, scale, s.n, new.account["region"], new.account["changes"], new.account["written"], balanced(new)

    most = int(base * max(scales))
    starts = side_by_side(spark, [partial(start, scale) for scale in scales], most)
    rows = side_by_side(spark, [partial(step, scale, *x, name) for scale, x in zip(scales, starts, strict=True) for name in PAIR], most)
    return spark.createDataFrame(rows, "method string, scale double, edges long, region long, changes long, written long, balanced boolean")


def applications(spark: SparkSession, folder: str, name: str = "trade", k: int = 8, iterations: int = 10) -> DataFrame:
    """(method, run, app, messages, bytes): what three applications send over the partitions of every method."""
    s = Setting(spark, name, graph(spark, folder, name))
    base, delta = s.batch(10)
    source = updates.vertices(base).agg(F.min("v")).first()[0]
    out = None
    for method in ("neighbor_expansion", "greedy_growth", "stream_edge", "stream_vertex", "light_repartition"):
        run, inc = METHODS[method]
        new = inc(at_rest(run(base, k)), delta)
        for tag, state in (("incremental", new), ("batch", run(new.edges, k))):
            if method != "light_repartition" or tag == "incremental":
                got = apps.app_report(state, source, iterations).select(F.lit(method).alias("method"), F.lit(tag).alias("run"), "app", "messages", "bytes")
                out = got if out is None else out.unionByName(got)
    return out


def control(spark: SparkSession, folder: str, name: str = "trade", k: int = 8, batches: int = 10) -> DataFrame:
    """The increment against placing new edges by hash, over ten batches: the cut after the last, after how many of them a part
    was over its capacity, and whether there were none. A batch deletes a twentieth of the edges and inserts a fortieth of the first graph's."""
    s = Setting(spark, name, graph(spark, folder, name))
    base, _ = s.batch(10)
    good = at_rest(METHODS["neighbor_expansion"][0](base, k))
    plain, edges, over = good, base, [0, 0]
    for i in range(batches):
        delta = s.ws.keep(updates.random_updates(edges, 5, "delete", SEED + i)[1].unionByName(updates.random_pairs(edges, s.n // 40, SEED + i)), f"step{i}", free=False)
        good, plain = METHODS["neighbor_expansion"][1](good, delta), outside.inc_hash(plain, delta)
        # Both hold the same graph; that of the control is a table.
        edges = plain.edges
        over = [n + (not balanced(x)) for n, x in zip(over, (good, plain), strict=True)]
    rows = [(run, cut_ppm(x), n, not n) for run, x, n in zip(("incremental", "hash"), (good, plain), over, strict=True)]
    return spark.createDataFrame(rows, "run string, cut_ppm long, over int, balanced boolean")


# ---------------------------------------------------------------- what holds of it


def _holds(rows: DataFrame, most: int = 115) -> DataFrame:
    """Balance of both runs, less migration by the increment than by a new run, a cut of at most ``most`` percent of the new run's."""
    near = F.col("inc_cut_ppm") * 100 <= F.col("batch_cut_ppm") * most
    return rows.select("method", "k", "share", "kind", (F.col("inc_balanced") & F.col("batch_balanced")).alias("balanced"), (F.col("inc_moved_ppm") < F.col("batch_moved_ppm")).alias("moves_less"), near.alias("cut_near"))


def _want(settings: list[tuple]) -> str:
    rows = ", ".join(f"('{m}', CAST({k} AS INTEGER), CAST({p} AS INTEGER), '{kind}')" for m, k, p, kind in settings)
    return f"SELECT *, true AS balanced, true AS moves_less, true AS cut_near FROM (VALUES {rows}) t(method, k, share, kind)"


def _windows_hold(spark: SparkSession, folder: str) -> DataFrame:
    return windows(spark, folder, count=3).select("method", "window", "edges", "balanced")


_FEED = "WITH g AS (SELECT least(a, b) AS u, greatest(a, b) AS v, min(ts) AS f, max(ts) + INTERVAL 10 DAY AS l FROM (SELECT user_id AS a, lead(user_id) OVER (ORDER BY ts, event_id) AS b, ts FROM events) WHERE a <> b GROUP BY 1, 2), x AS (SELECT u, v, CAST(floor((epoch(date_trunc('second', f)) - epoch(TIMESTAMP '2024-01-01')) / 259200) AS INTEGER) AS b, CAST(floor((epoch(date_trunc('second', l)) - epoch(TIMESTAMP '2024-01-01')) / 259200) AS INTEGER) AS d FROM g)"


def _growth_holds(spark: SparkSession, folder: str) -> DataFrame:
    """With a batch of one size, what a step changes does not grow with the graph: at most twice what it is on the smallest."""
    got = growth(spark, folder)
    return got.groupBy("method").agg(F.count("*").alias("sizes"), (F.max_by("changes", "scale") <= 2 * F.min_by("changes", "scale") + 100).alias("flat"), F.min("balanced").alias("balanced"))


def _apps_hold(spark: SparkSession, folder: str) -> DataFrame:
    """Over each method's partitions: what a superstep of all vertices sends after the increment is at most 1.15 times that after a new run."""
    s = Setting(spark, "trade", graph(spark, folder, "trade"))
    base, delta = s.batch(10)

    def near(method: str) -> tuple[str, bool]:
        run, inc = METHODS[method]
        new = inc(at_rest(run(base, 8)), delta)
        again = run(new.edges, 8)
        new = replace(new, edges=again.edges)
        sent = [(measures.comm_vertexcut(x.assign) if x.kind == "edges" else measures.comm_edgecut(x.edges, x.assign)).first()["messages"] for x in (new, again)]
        return method, sent[0] * 100 <= sent[1] * 115

    methods = ("neighbor_expansion", "greedy_growth", "stream_edge", "stream_vertex")
    return spark.createDataFrame(side_by_side(spark, [partial(near, m) for m in methods], s.n), "method string, sends_near boolean")


_SHARES = [(m, 8, p, "both") for m in PAIR for p in (10, 50)]
_PARTS = [(m, k, 10, "both") for m in PAIR for k in (2, 32)]
_WAYS = [(m, 8, 10, kind) for m in PAIR for kind in ("insert", "delete")]
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "exp_share_holds": lambda s, d: _holds(by_share(s, d, shares=(10, 50))),
    "exp_parts_holds": lambda s, d: _holds(by_parts(s, d, parts=(2, 32))),
    "exp_one_way_holds": lambda s, d: _holds(one_way(s, d)),
    # The reported cuts are of skewed graphs; on the grid, whose cut is tiny, an increment is held to 1.5 times.
    "exp_road_holds": lambda s, d: _holds(road(s, d), 150),
    "exp_windows_holds": _windows_hold,
    "exp_growth_holds": _growth_holds,
    "exp_apps_holds": _apps_hold,
    "exp_control": lambda s, d: control(s, d).select("run", "balanced"),
    "exp_baselines": lambda s, d: _grid(s, d, "session", [(m, 4, 10, "both") for m in ("neighbor_expansion", "greedy_growth", "light_repartition")]),
}
SQL: dict[str, str] = {
    "exp_share_holds": _want(_SHARES),
    "exp_parts_holds": _want(_PARTS),
    "exp_one_way_holds": _want(_WAYS),
    "exp_road_holds": _want([(m, 8, 10, "both") for m in PAIR]),
    "exp_windows_holds": _FEED + " SELECT method, CAST(w AS INTEGER) AS \"window\", count(*) FILTER (b <= w AND d > w) AS edges, true AS balanced FROM x, range(3, 6) r(w), (VALUES ('neighbor_expansion'), ('greedy_growth')) t(method) GROUP BY 1, 2",
    "exp_growth_holds": "SELECT method, CAST(3 AS BIGINT) AS sizes, true AS flat, true AS balanced FROM (VALUES ('neighbor_expansion'), ('greedy_growth')) t(method)",
    "exp_control": "SELECT * FROM (VALUES ('incremental', true), ('hash', false)) t(run, balanced)",
    "exp_apps_holds": "SELECT method, true AS sends_near FROM (VALUES ('neighbor_expansion'), ('greedy_growth'), ('stream_edge'), ('stream_vertex')) t(method)",
}


def main() -> None:
    """``python -m partflow.experiments FOLDER [NAME]``: all rows of one experiment, or of all."""
    import sys

    spark = SparkSession.builder.appName("experiments").getOrCreate()
    every = {f.__name__: f for f in (by_share, by_parts, one_way, road, baselines, windows, growth, applications, control)}
    for name in sys.argv[2:] or every:
        every[name](spark, sys.argv[1]).show(100, truncate=False)


if __name__ == "__main__":
    main()
