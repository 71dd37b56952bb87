"""The library's queries and the SQL that checks them.

Most start from the trade graph, an update batch of a tenth of its edges, and hash partitions of the base graph, which
SQL can state; a kernel is checked on those. Whole runs return counts and verdicts, checked against counts from the tables.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import cached_property, partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.functions.hashing import PPM, edge_mix_sql, mix, mix_sql
from partflow.functions.udf import gini
from partflow.operators import apps, edgecut, exact, measures, onepass, outside, rebalance, repartition, updates, vertexcut
from partflow.plans.store import at_rest
from partflow.sources.graphs import GRAPHS, Tables, clique_instance, graph, insert_instance, session_dated, trade_dated, unbounded_instance, worked_graph
from partflow.storage import Workspace, side_by_side

K, EPS, SEED, BUCKETS, FRAC = 8, 100_000, 42, 16, 0.3
CAP_MUL, CAP_ADD, CAP_DIV = PPM + EPS, K * PPM - 1, K * PPM

# ---------------------------------------------------------------- SQL of the graphs

LEAD = "lead({0}) OVER (ORDER BY {1})"
PAIRS = {
    "trade": "SELECT o_custkey * 16 AS a, l_suppkey * 16 + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "supply": "SELECT l_partkey * 16 + 2 AS a, l_suppkey * 16 + 1 AS b FROM lineitem",
    "taste": "SELECT o_custkey * 16 AS a, l_partkey * 16 + 2 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "basket": "SELECT l_orderkey * 16 + 3 AS a, l_partkey * 16 + 2 AS b FROM lineitem",
    "co_supply": "SELECT x.l_suppkey * 16 + 1 AS a, y.l_suppkey * 16 + 1 AS b FROM lineitem x JOIN lineitem y USING (l_orderkey) WHERE x.l_suppkey < y.l_suppkey",
    "co_part": "SELECT x.l_partkey * 16 + 2 AS a, y.l_partkey * 16 + 2 AS b FROM lineitem x JOIN lineitem y USING (l_orderkey) WHERE x.l_partkey < y.l_partkey",
    "customer_sequence": "SELECT o_custkey * 16 AS a, lead(o_custkey) OVER (ORDER BY o_orderdate, o_orderkey) * 16 AS b FROM orders",
    "calendar": "SELECT o_orderkey * 16 + 3 AS a, lead(o_orderkey) OVER (ORDER BY o_orderdate, o_orderkey) * 16 + 3 AS b FROM orders UNION ALL SELECT o_orderkey * 16 + 3, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) * 16 + 3 FROM orders",
    "session": "SELECT user_id * 16 + 4 AS a, lead(user_id) OVER (ORDER BY ts, event_id) * 16 + 4 AS b FROM events",
    "road": "WITH r AS (SELECT o_orderkey AS k, row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS n, CAST(ceil(sqrt(count(*) OVER ())) AS BIGINT) AS w FROM orders), g AS (SELECT k, n // w AS gr, n % w AS gc, " + mix_sql("k", 7) + " % 10 AS h FROM r) SELECT p.k * 16 + 3 AS a, q.k * 16 + 3 AS b FROM g p JOIN g q ON p.gr = q.gr AND q.gc = p.gc + 1 UNION ALL SELECT p.k * 16 + 3, q.k * 16 + 3 FROM g p JOIN g q ON q.gr = p.gr + 1 AND p.gc = q.gc AND p.h < 4",
    "web": "WITH l AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages) SELECT page_id * 16 + 5 AS a, dense_rank() OVER (ORDER BY link) * 16 + 6 AS b FROM l",
    "tree": "SELECT CAST(n_nationkey AS BIGINT) * 16 + 10 AS a, CAST(n_regionkey AS BIGINT) * 16 + 11 AS b FROM nation UNION ALL SELECT c_custkey * 16, CAST(c_nationkey AS BIGINT) * 16 + 10 FROM customer UNION ALL SELECT s_suppkey * 16 + 1, CAST(s_nationkey AS BIGINT) * 16 + 10 FROM supplier",
    "threads": "SELECT (x.conv_id * 64 + x.turn) * 16 + 9 AS a, (y.conv_id * 64 + y.turn) * 16 + 9 AS b FROM conversations x JOIN conversations y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1",
}


def edges_sql(name: str) -> str:
    return f"SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM ({PAIRS[name]}) WHERE a <> b"


def cap_sql(n: str) -> str:
    return f"((({n}) * {CAP_MUL} + {CAP_ADD}) // {CAP_DIV})"


#: The common start: graph e, update rows, base graph, graph after, hash partitions, covers, arcs.
START = f"""
WITH e AS ({edges_sql('trade')}), t AS (SELECT count(*) * 10 // 100 // 2 AS n FROM e),
del AS (SELECT u, v FROM e ORDER BY {edge_mix_sql(seed=SEED)}, u, v LIMIT (SELECT n FROM t)),
ins AS (SELECT u, v FROM e ANTI JOIN del USING (u, v) ORDER BY {edge_mix_sql(seed=SEED + 1)}, u, v LIMIT (SELECT n FROM t)),
base AS (SELECT u, v FROM e ANTI JOIN ins USING (u, v)), after AS (SELECT u, v FROM e ANTI JOIN del USING (u, v)),
delta AS (SELECT u, v, 'delete' AS op FROM del UNION ALL SELECT u, v, 'insert' FROM ins),
bv AS (SELECT u AS v FROM base UNION SELECT v FROM base), av AS (SELECT u AS v FROM after UNION SELECT v FROM after),
tv AS (SELECT u AS v FROM delta UNION SELECT v FROM delta),
ep AS (SELECT u, v, CAST({edge_mix_sql(seed=SEED)} % {K} + 1 AS INTEGER) AS part FROM base),
ep2 AS (SELECT u, v, CAST({edge_mix_sql(seed=7)} % {K} + 1 AS INTEGER) AS part FROM after),
vp AS (SELECT v, CAST({mix_sql('v', SEED)} % {K} + 1 AS INTEGER) AS part FROM bv),
vp2 AS (SELECT v, CAST({mix_sql('v', 7)} % {K} + 1 AS INTEGER) AS part FROM av),
arcs AS (SELECT u AS src, v AS dst FROM base UNION ALL SELECT v, u FROM base),
inc AS (SELECT u AS node, u, v, part FROM ep UNION ALL SELECT v, u, v, part FROM ep),
cov AS (SELECT node AS v, part, count(*) AS cnt FROM inc GROUP BY 1, 2),
free AS (SELECT u, v FROM base WHERE {edge_mix_sql(seed=3)} % 4 = 0),
farcs AS (SELECT u AS src, v AS dst FROM free UNION ALL SELECT v, u FROM free),
kept AS (SELECT * FROM ep ANTI JOIN free USING (u, v)),
kinc AS (SELECT u AS node, part FROM kept UNION ALL SELECT v, part FROM kept),
kcov AS (SELECT node AS v, part, count(*) AS cnt FROM kinc GROUP BY 1, 2),
score AS (SELECT src AS v, count(*) AS score FROM farcs GROUP BY 1),
vk AS (SELECT v, part FROM vp WHERE {mix_sql('v', 3)} % 4 <> 0),
gs AS (SELECT a.src AS v, k.part, count(*) AS nbr_w FROM arcs a JOIN vk k ON a.dst = k.v GROUP BY 1, 2),
fr AS (SELECT a.src AS v, count(*) AS unalloc FROM arcs a ANTI JOIN vk ON a.dst = vk.v GROUP BY 1),
sz AS (SELECT CAST(p AS INTEGER) AS part, coalesce(size, 0) AS size FROM range(1, {K + 1}) r(p) LEFT JOIN (SELECT part, count(*) AS size FROM kept GROUP BY 1) ON part = p),
vsz AS (SELECT CAST(p AS INTEGER) AS part, coalesce(size, 0) AS size FROM range(1, {K + 1}) r(p) LEFT JOIN (SELECT part, count(*) AS size FROM vk GROUP BY 1) ON part = p),
asz AS (SELECT CAST(p AS INTEGER) AS part, coalesce(size, 0) AS size FROM range(1, {K + 1}) r(p) LEFT JOIN (SELECT part, count(*) AS size FROM ep SEMI JOIN after USING (u, v) GROUP BY 1) ON part = p)
"""


_STARTS: dict = {}


class Start:
    """The same start as DataFrames, written once."""

    def __init__(self, spark: SparkSession, folder: str, name: str = "trade") -> None:
        self.spark, self.ws, self.runs = spark, Workspace(spark, "start"), {}
        self.e, self.n = self.ws.counted(graph(spark, folder, name), "e")
        self.base, delta = updates.random_updates(self.e, 10, seed=SEED)
        self.delta = self.ws.keep(delta, "delta", free=False)
        self.base = self.ws.keep(self.base, "base", free=False)

    @classmethod
    def of(cls, spark: SparkSession, folder: str, name: str = "trade") -> Start:
        """The start of a folder and graph, written once for each application."""
        key = (spark.sparkContext.applicationId, folder, name)
        if key not in _STARTS:
            _STARTS[key] = cls(spark, folder, name)
        return _STARTS[key]

    def run(self, name: str):
        """A batch run on the base graph, made once."""
        if name not in self.runs:
            self.runs[name] = RUNS[name][1](self)
        return self.runs[name]

    def rest(self, name: str):
        """The same at rest in a store, as an increment finds it."""
        self.runs[name] = at_rest(self.run(name))
        return self.runs[name]

    @cached_property
    def after(self):
        return self.ws.keep(updates.apply_updates(self.base, self.delta), "after", free=False)

    @cached_property
    def ep(self):
        return vertexcut.hash_edges(self.base, K, SEED)

    @cached_property
    def vp(self):
        return edgecut.hash_vertices(self.base, K, SEED)

    @cached_property
    def ep2(self):
        return vertexcut.hash_edges(self.after, K, 7)

    @cached_property
    def vp2(self):
        return edgecut.hash_vertices(self.after, K, 7)

    @cached_property
    def free(self):
        from partflow.functions.hashing import edge_mix

        return self.base.where(edge_mix(seed=3) % 4 == 0)

    @cached_property
    def kept(self):
        return self.ep.join(self.free, ["u", "v"], "left_anti")

    @cached_property
    def vk(self):
        return self.vp.where(mix("v", 3) % 4 != 0).select("v", "part")

    def sizes(self, assign):
        return measures.sizes(assign, K)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(name: str, make: Callable[[Start], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = lambda spark, folder: make(Start.of(spark, folder))
    if sql:
        SQL[name] = START + sql


def add_plain(name: str, make: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = make
    if sql:
        SQL[name] = sql


# ---------------------------------------------------------------- graphs and hash partitions

for _name in GRAPHS:
    add_plain(f"g_{_name}_edges", lambda s, d, n=_name: graph(s, d, n), edges_sql(_name))
add_plain("g_session_dated", lambda s, d: session_dated(Tables(s, d)), f"SELECT least(a, b) AS u, greatest(a, b) AS v, min(ts) AS first_ts, max(ts) AS last_ts, count(*) AS w FROM (SELECT user_id * 16 + 4 AS a, lead(user_id) OVER (ORDER BY ts, event_id) * 16 + 4 AS b, ts FROM events) WHERE a <> b GROUP BY 1, 2")
add("hash_edges_sizes", lambda s: measures.sizes(s.ep, K), f"SELECT CAST(p AS INTEGER) AS part, count(ep.part) AS size FROM range(1, {K + 1}) r(p) LEFT JOIN ep ON ep.part = p GROUP BY 1")
add("hash_vertices_cut", lambda s: measures.edge_cut(s.base, s.vp), f"SELECT count(*) AS edges, count(*) FILTER (a.part <> b.part) AS cut, count(*) FILTER (a.part <> b.part) * {PPM} // count(*) AS cut_ppm FROM base JOIN vp a ON base.u = a.v JOIN vp b ON base.v = b.v")


def _hashed_sql(name: str, k: int, *seeds: int) -> str:
    """A derived graph g, its vertices gv, and hash partitions of both, one for each seed: he0, hv0, he1, ..."""
    made = [f"WITH g AS ({edges_sql(name)}), gv AS (SELECT u AS v FROM g UNION SELECT v FROM g)"]
    for i, seed in enumerate(seeds):
        made += [f"he{i} AS (SELECT u, v, CAST({edge_mix_sql(seed=seed)} % {k} + 1 AS INTEGER) AS part FROM g)", f"hv{i} AS (SELECT v, CAST({mix_sql('v', seed)} % {k} + 1 AS INTEGER) AS part FROM gv)"]
    return ", ".join(made) + " "


add_plain("edge_cut_size", lambda s, d: measures.edge_cut(graph(s, d, "basket"), edgecut.hash_vertices(graph(s, d, "basket"), 4, 5)).select("cut"), _hashed_sql("basket", 4, 5) + "SELECT count(*) AS cut FROM g JOIN hv0 a ON a.v = g.u JOIN hv0 b ON b.v = g.v WHERE a.part <> b.part")
add_plain("edge_cut_ratio", lambda s, d: measures.edge_cut(graph(s, d, "session"), edgecut.hash_vertices(graph(s, d, "session"), 3, 5)).select("cut_ppm"), _hashed_sql("session", 3, 5) + f"SELECT count(*) FILTER (a.part <> b.part) * {PPM} // count(*) AS cut_ppm FROM g JOIN hv0 a ON a.v = g.u JOIN hv0 b ON b.v = g.v")

# ---------------------------------------------------------------- updates and changes

add("random_updates", lambda s: s.delta.select("op", "u", "v"), "SELECT op, u, v FROM delta")
add("upd_apply", lambda s: updates.update_summary(s.base, s.delta), "SELECT (SELECT count(*) FROM base) AS edges_before, (SELECT count(*) FROM after) AS edges_after, (SELECT count(*) FROM bv) AS vertices_before, (SELECT count(*) FROM av) AS vertices_after, (SELECT count(*) FROM ins) AS inserted, (SELECT count(*) FROM del) AS deleted, (SELECT count(*) FROM delta) AS updates, CAST(0 AS BIGINT) AS no_ops")
_DIFF = "SELECT coalesce(a.v, b.v) AS v, a.part AS old_part, b.part AS new_part FROM vp a FULL JOIN vp2 b ON a.v = b.v WHERE a.part IS DISTINCT FROM b.part"
add("chg_diff", lambda s: measures.diff_partitions(s.vp, s.vp2, ["v"]), _DIFF)
add("chg_roundtrip", lambda s: measures.apply_changes(s.vp, measures.diff_partitions(s.vp, s.vp2, ["v"]), ["v"]), "SELECT v, part FROM vp2")
add("changed_size", lambda s: measures.changed(s.delta, measures.diff_partitions(s.vp, s.vp2, ["v"])), f"SELECT (SELECT count(*) FROM delta) AS updates, (SELECT count(*) FROM ({_DIFF})) AS changes, (SELECT count(*) FROM delta) + (SELECT count(*) FROM ({_DIFF})) AS changed")
add("touched_arcs", lambda s: updates.arcs_of(s.base, updates.touched(s.delta)), "SELECT src, dst FROM arcs SEMI JOIN tv ON arcs.src = tv.v")
_BKT = lambda c: f"{mix_sql(c, 0)} % {BUCKETS}"
add("delta_routing", lambda s: updates.route(s.delta, measures.cover(s.ep), BUCKETS), f"SELECT u, v, op, CASE WHEN (u IN (FROM bv)) = (v IN (FROM bv)) THEN least({_BKT('u')}, {_BKT('v')}) WHEN u IN (FROM bv) THEN {_BKT('u')} ELSE {_BKT('v')} END AS bkt FROM delta")
add_plain("session_windows", lambda s, d: updates.session_windows(session_dated(Tables(s, d)), "2024-01-01").groupBy("window", "op").agg(F.count("*").alias("n")), "WITH g AS (SELECT least(a, b) AS u, greatest(a, b) AS v, min(ts) AS f, max(ts) + INTERVAL 10 DAY AS l FROM (SELECT user_id AS a, lead(user_id) OVER (ORDER BY ts, event_id) AS b, ts FROM events) WHERE a <> b GROUP BY 1, 2), x AS (SELECT f AS moment, 'insert' AS op FROM g UNION ALL SELECT l, 'delete' FROM g), y AS (SELECT CAST(floor((epoch(date_trunc('second', moment)) - epoch(TIMESTAMP '2024-01-01')) / 259200) AS INTEGER) AS w, op FROM x) SELECT w AS \"window\", op, count(*) AS n FROM y WHERE w BETWEEN 0 AND 9 GROUP BY 1, 2")

# ---------------------------------------------------------------- rebalancing

_STATS = f"SELECT CAST({_BKT('u')} AS INTEGER) AS bkt, part, count(*) AS cnt FROM ep GROUP BY 1, 2"
_STATSV = f"SELECT CAST({_BKT('v')} AS INTEGER) AS bkt, part, count(*) AS cnt FROM vp GROUP BY 1, 2"


def _plan_sql(stats: str, cap: str) -> str:
    return f"SELECT bkt, part, r FROM (SELECT bkt, part, need * cnt // size + CASE WHEN row_number() OVER (PARTITION BY part ORDER BY need * cnt % size DESC, bkt) <= need - sum(need * cnt // size) OVER (PARTITION BY part) THEN 1 ELSE 0 END AS r FROM (SELECT *, CAST(sum(cnt) OVER (PARTITION BY part) AS BIGINT) AS size, CAST(greatest(0, sum(cnt) OVER (PARTITION BY part) - {cap}) AS BIGINT) AS need FROM ({stats})) WHERE need > 0) WHERE r > 0"


#: A capacity under the mean, so that every part has something to cancel.
_TIGHT_E, _TIGHT_V = f"((SELECT count(*) FROM ep) // {K} - 20)", f"((SELECT count(*) FROM vp) // {K} - 4)"


def _plan(s: Start, kind: str):
    assign = s.ep if kind == "edges" else s.vp
    cap = assign.count() // K - (20 if kind == "edges" else 4)
    return rebalance.plan_cancellations(rebalance.local_stats(assign, kind, BUCKETS), K, cap)


add("coord_stats", lambda s: rebalance.local_stats(s.ep, "edges", BUCKETS), _STATS)
add("rebalance_plan", lambda s: _plan(s, "edges"), _plan_sql(_STATS, _TIGHT_E))
add("rebalance_plan_v", lambda s: _plan(s, "vertices"), _plan_sql(_STATSV, _TIGHT_V))
add("rebalance_pick", lambda s: rebalance.pick_cancelled(s.ep, "edges", _plan(s, "edges"), BUCKETS, SEED), f", plan AS ({_plan_sql(_STATS, _TIGHT_E)}) SELECT u, v, part FROM (SELECT u, v, ep.part, r, row_number() OVER (PARTITION BY bkt, ep.part ORDER BY {edge_mix_sql(seed=SEED)}, u, v) AS turn FROM ep JOIN plan ON plan.part = ep.part AND plan.bkt = {_BKT('u')}) WHERE turn <= r")
_SKEWED = lambda s: s.vp.select("v", F.when(F.col("part") <= 2, 1).otherwise(F.col("part")).alias("part"))
add("rebalance_only_moves", lambda s: rebalance.rebalance_moves(_SKEWED(s), K, EPS).agg(F.sum("leaves").alias("leaves"), F.sum("takes").alias("takes"), F.max("cap").alias("cap"), F.max(F.col("size") - F.col("leaves") + F.col("takes")).alias("largest")), f", x AS (SELECT part, count(*) AS n FROM (SELECT CASE WHEN part <= 2 THEN 1 ELSE part END AS part FROM vp) GROUP BY 1), c AS (SELECT {cap_sql('sum(n)')} AS cap FROM x) SELECT CAST(sum(greatest(0, n - cap)) AS BIGINT) AS leaves, CAST(sum(greatest(0, n - cap)) AS BIGINT) AS takes, CAST(max(cap) AS BIGINT) AS cap, CAST(max(cap) AS BIGINT) AS largest FROM x, c")
add("rebalance_only_run", lambda s: measures.balance(rebalance.rebalance_only(_SKEWED(s), "vertices", K, EPS), K, EPS).select("elements", "balanced"), "SELECT count(*) AS elements, true AS balanced FROM vp")
add("certificate_check", lambda s: measures.certificate(s.base, s.vp, measures.diff_partitions(s.vp, s.vp2, ["v"]), K, EPS, 1000, 10), f", c AS (SELECT max(n) AS m, {cap_sql('sum(n)')} AS cap FROM (SELECT part, count(*) AS n FROM vp GROUP BY 1)) SELECT m <= cap AS balanced, (SELECT count(*) FILTER (a.part <> b.part) FROM base JOIN vp a ON base.u = a.v JOIN vp b ON base.v = b.v) <= 1000 AS cut_within, (SELECT count(*) FROM ({_DIFF})) <= 10 AS moves_within FROM c")

# ---------------------------------------------------------------- kernels of edge growth

_CHOSEN = "(SELECT part, v, score FROM (SELECT k.part, k.v, s.score, row_number() OVER (PARTITION BY k.part ORDER BY s.score, " + mix_sql("k.v", SEED) + " % 1024, " + mix_sql("k.v", SEED) + ", k.v) AS turn FROM kcov k JOIN score s ON k.v = s.v) WHERE turn <= 40)"
_ONE = f"(SELECT f.u, f.v, c.part, c.score FROM free f JOIN {_CHOSEN} c ON c.v = f.u OR c.v = f.v)"
_ARB = f"(SELECT u, v, part, score FROM (SELECT o.u, o.v, o.part, o.score, row_number() OVER (PARTITION BY o.u, o.v ORDER BY o.score, sz.size, {mix_sql(mix_sql('o.u', SEED) + ' + o.v + o.part', SEED)}, o.part) AS turn FROM {_ONE} o JOIN sz ON sz.part = o.part) WHERE turn = 1)"


def _boundary(s: Start):
    return measures.cover(s.kept).join(vertexcut.free_degree(s.free), "v").select("v", "part", "score")


def _chosen(s: Start):
    return vertexcut.select_min(_boundary(s), 40, 0.0, SEED)


def _one(s: Start):
    return vertexcut.propose_one_hop(s.free, _chosen(s))


def _room(s: Start):
    return s.spark.createDataFrame([(p, 40 + p) for p in range(1, K + 1)], "part int, room long")


add("nx_scores", lambda s: vertexcut.free_degree(s.free), "SELECT v, score FROM score")
add("topk_boundary", _chosen, f"SELECT part, v, score FROM {_CHOSEN}")
add("nx_one_hop", _one, f"SELECT u, v, part, score FROM {_ONE}")
add("nx_arbitrate", lambda s: vertexcut.arbitrate_edges(_one(s), s.sizes(s.kept), SEED), f"SELECT u, v, part, score FROM {_ARB}")
add("capacity_admit", lambda s: vertexcut.admit(vertexcut.arbitrate_edges(_one(s), s.sizes(s.kept), SEED), _room(s), ["u", "v"], SEED), f"SELECT u, v, part FROM (SELECT *, row_number() OVER (PARTITION BY part ORDER BY score, {edge_mix_sql(seed=SEED)} % 1024, {edge_mix_sql(seed=SEED)}, u, v) AS turn FROM {_ARB}) WHERE turn <= 40 + part")


def _two(spark: SparkSession, folder: str) -> DataFrame:
    """Two-hop proposals on the session graph, after the edges of one drawn vertex a part."""
    s = Start.of(spark, folder, "session")
    chosen = vertexcut.restarts(vertexcut.free_degree(s.base), list(range(1, K + 1)), SEED, 1)
    got = vertexcut.arbitrate_edges(vertexcut.propose_one_hop(s.base, chosen), s.sizes(s.ep.limit(0)), SEED)
    fresh = got.select(F.explode(F.array("u", "v")).alias("v"), "part").distinct()
    return vertexcut.propose_two_hop(s.base.join(got, ["u", "v"], "left_anti"), fresh, fresh)


#: One drawn vertex a part, and the edges that its part gets of it when all parts are empty.
_SEEDS = f"(SELECT v, CAST(row_number() OVER (ORDER BY {mix_sql('v', SEED + 1)}, v) AS INTEGER) AS part FROM bv QUALIFY part <= {K})"
_FIRST = f"""bdeg AS (SELECT src AS v, count(*) AS d FROM arcs GROUP BY 1), ch AS (SELECT s.v, s.part, d AS score FROM {_SEEDS} s JOIN bdeg USING (v)),
one AS (SELECT u, v, part FROM (SELECT b.u, b.v, ch.part, row_number() OVER (PARTITION BY b.u, b.v ORDER BY ch.score, {mix_sql(mix_sql('b.u', SEED) + ' + b.v + ch.part', SEED)}, ch.part) AS turn FROM base b JOIN ch ON ch.v = b.u OR ch.v = b.v) WHERE turn = 1),
cv AS (SELECT DISTINCT x AS v, part FROM (SELECT u AS x, part FROM one UNION ALL SELECT v, part FROM one)), rest AS (SELECT u, v FROM base ANTI JOIN one USING (u, v))"""
START_SESSION = START.replace(edges_sql("trade"), edges_sql("session"))
add_plain("nx_two_hop", _two, START_SESSION + f", {_FIRST} SELECT DISTINCT r.u, r.v, a.part FROM rest r JOIN cv a ON a.v = r.u JOIN cv b ON b.v = r.v AND b.part = a.part")
add("nx_degree_delta", lambda s: vertexcut.free_degree_delta(vertexcut.free_degree(s.base), s.kept), "SELECT v, score FROM score")
add("weak_edges", lambda s: vertexcut.weak_edges(s.ep, updates.touched(s.delta), 4), ", w AS (SELECT v, part FROM cov SEMI JOIN tv USING (v) WHERE cnt <= 4) SELECT DISTINCT u, v FROM inc JOIN w ON w.v = inc.node AND w.part = inc.part".replace("SELECT DISTINCT u, v FROM inc", "SELECT DISTINCT inc.u, inc.v FROM inc"))
add("cover_delta", lambda s: vertexcut.cover_delta(measures.cover(s.ep), s.ep.join(s.free, ["u", "v"], "left_semi"), vertexcut.hash_edges(s.free, K, 7)), f", x AS (SELECT u, v, part FROM kept UNION ALL SELECT u, v, CAST({edge_mix_sql(seed=7)} % {K} + 1 AS INTEGER) FROM free), y AS (SELECT u AS v, part FROM x UNION ALL SELECT v, part FROM x) SELECT v, part, count(*) AS cnt FROM y GROUP BY 1, 2")

# ---------------------------------------------------------------- kernels of vertex growth

_REQ = "(SELECT v, part, nbr_w - coalesce(unalloc, 0) AS score FROM (SELECT gs.*, row_number() OVER (PARTITION BY gs.v ORDER BY nbr_w DESC, size, gs.part) AS turn FROM gs JOIN vsz ON vsz.part = gs.part ANTI JOIN vk ON vk.v = gs.v) LEFT JOIN fr USING (v) WHERE turn = 1)"


def _asked(s: Start):
    free = updates.vertices(s.base).join(s.vk, "v", "left_anti")
    return edgecut.requests(edgecut.growth_scores(s.base, s.vk, free), edgecut.unallocated(s.base, s.vk, free), s.sizes(s.vk))


add("gg_scores", lambda s: edgecut.growth_scores(s.base, s.vk), "SELECT v, part, nbr_w FROM gs")
add("gg_requests", _asked, f"SELECT v, part, score FROM {_REQ}")
add("gg_topk", lambda s: edgecut.top_requests(_asked(s), _room(s), 5, 0.0, SEED), f"SELECT v, part FROM (SELECT *, row_number() OVER (PARTITION BY part ORDER BY score DESC, {mix_sql('v', SEED)} % 1024, {mix_sql('v', SEED)}, v) AS turn FROM {_REQ}) WHERE turn <= 5")
add("score_delta", lambda s: edgecut.score_delta(s.base, edgecut.growth_scores(s.base, s.vk), s.vp.select("v", "part").join(s.vk, "v", "left_anti")), "SELECT a.src AS v, p.part, count(*) AS nbr_w FROM arcs a JOIN vp p ON a.dst = p.v GROUP BY 1, 2")
add("weak_vertices", lambda s: edgecut.weak_vertices(s.base, s.vp, updates.touched(s.delta)), ", s AS (SELECT a.src AS v, p.part, count(*) AS n FROM arcs a JOIN vp p ON a.dst = p.v GROUP BY 1, 2) SELECT v FROM (SELECT vp.v, coalesce(max(n) FILTER (s.part = vp.part), 0) AS inside, coalesce(max(n) FILTER (s.part <> vp.part), 0) AS other FROM vp SEMI JOIN tv USING (v) LEFT JOIN s ON s.v = vp.v GROUP BY 1) WHERE inside < other")
add("restart_frontier", lambda s: edgecut.restart_frontier(s.base, s.vk).select("v"), "SELECT DISTINCT src AS v FROM arcs SEMI JOIN vk ON vk.v = arcs.dst ANTI JOIN vk k2 ON k2.v = arcs.src")

# ---------------------------------------------------------------- measures

add("replica_count", lambda s: measures.replicas(s.ep), f"SELECT count(*) AS vertices, CAST(sum(n - 1) AS BIGINT) AS replicas, CAST(sum(n - 1) AS BIGINT) * {PPM} // count(*) AS replica_ppm FROM (SELECT v, count(*) AS n FROM cov GROUP BY 1)")
add_plain("replica_ratio", lambda s, d: measures.replicas(vertexcut.hash_edges(graph(s, d, "basket"), 4, 5)).select("replica_ppm"), _hashed_sql("basket", 4, 5) + f"SELECT CAST(sum(n - 1) * {PPM} // count(*) AS BIGINT) AS replica_ppm FROM (SELECT v, count(DISTINCT part) AS n FROM (SELECT u AS v, part FROM he0 UNION ALL SELECT v, part FROM he0) GROUP BY 1)")
add("replica_histogram", lambda s: measures.replica_histogram(s.ep), "SELECT parts, count(*) AS vertices FROM (SELECT v, count(*) AS parts FROM cov GROUP BY 1) GROUP BY 1")
_BAL = lambda t: f"SELECT CAST(sum(n) AS BIGINT) AS elements, CAST({cap_sql('sum(n)')} AS BIGINT) AS cap, max(n) AS largest, min(n) AS smallest, max(n) <= {cap_sql('sum(n)')} AS balanced, CAST(greatest(0, (max(n) * {K} * {PPM} + sum(n) - 1) // sum(n) - {PPM}) AS BIGINT) AS least_slack_ppm FROM (SELECT part, count(*) AS n FROM {t} GROUP BY 1)"
add("balance_edges", lambda s: measures.balance(s.ep, K, EPS), _BAL("ep"))
add("balance_vertices", lambda s: measures.balance(s.vp, K, EPS), _BAL("vp"))
add("part_sizes", lambda s: measures.part_sizes(s.vp, K, EPS), f"SELECT part, count(*) AS size, {cap_sql('SELECT count(*) FROM vp')} AS cap, count(*) > {cap_sql('SELECT count(*) FROM vp')} AS over FROM vp GROUP BY 1")
add("migration_ratio_v", lambda s: measures.migration(s.vp, s.vp2, ["v"]), f"SELECT count(*) AS common, count(*) FILTER (a.part <> b.part) AS moved, count(*) FILTER (a.part <> b.part) * {PPM} // count(*) AS moved_ppm FROM vp a JOIN vp2 b USING (v)")
add("migration_ratio_e", lambda s: measures.migration(s.ep, s.ep2, ["u", "v"]), f"SELECT count(*) AS common, count(*) FILTER (a.part <> b.part) AS moved, count(*) FILTER (a.part <> b.part) * {PPM} // count(*) AS moved_ppm FROM ep a JOIN ep2 b USING (u, v)")
add_plain("migration_count", lambda s, d: measures.migration(vertexcut.hash_edges(graph(s, d, "road"), 8, 5), vertexcut.hash_edges(graph(s, d, "road"), 8, 6), ["u", "v"]).select("moved"), _hashed_sql("road", 8, 5, 6) + "SELECT count(*) AS moved FROM he0 a JOIN he1 b USING (u, v) WHERE a.part <> b.part")
add_plain("udaf_gini", lambda s, d: measures.sizes(vertexcut.hash_edges(graph(s, d, "session"), 8, 5), 8).agg(F.round(gini("size") * PPM).cast("long").alias("gini_ppm")), _hashed_sql("session", 8, 5) + f"SELECT CAST(round((2 * sum(i * n) / (count(*) * sum(n)) - (count(*) + 1) / count(*)) * {PPM}) AS BIGINT) AS gini_ppm FROM (SELECT n, row_number() OVER (ORDER BY n) AS i FROM (SELECT part, count(*) AS n FROM he0 GROUP BY 1))")
add_plain("web_components", lambda s, d: measures.components(graph(s, d, "web")), f"WITH RECURSIVE g AS ({edges_sql('web')}), a AS (SELECT u AS src, v AS dst FROM g UNION ALL SELECT v, u FROM g), r(v, root) AS (SELECT DISTINCT src, src FROM a UNION SELECT a.dst, r.root FROM r JOIN a ON a.src = r.v), c AS (SELECT v, min(root) AS root FROM r GROUP BY 1) SELECT count(*) AS components, max(n) AS largest FROM (SELECT root, count(*) AS n FROM c GROUP BY 1)")
add_plain("trade_months", lambda s, d: trade_dated(Tables(s, d)).groupBy(F.date_trunc("month", "first_ts").cast("date").alias("month")).agg(F.count("*").alias("edges")), "WITH g AS (SELECT o_custkey * 16 AS u, l_suppkey * 16 + 1 AS v, min(l_shipdate) AS f FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2) SELECT CAST(date_trunc('month', f) AS DATE) AS month, count(*) AS edges FROM g GROUP BY 1")
add("reuse_ratio", lambda s: measures.reuse(s.vp, s.vp2, s.after), f", k AS (SELECT v FROM vp JOIN vp2 USING (v) WHERE vp.part = vp2.part), c AS (SELECT count(*) AS n FROM after WHERE u IN (FROM k) AND v IN (FROM k)) SELECT (SELECT count(*) FROM vp2) AS vertices, (SELECT count(*) FROM k) AS kept, (SELECT count(*) FROM k) * {PPM} // (SELECT count(*) FROM vp2) AS kept_ppm, (SELECT count(*) FROM after) AS edges, n AS covered, n * {PPM} // (SELECT count(*) FROM after) AS covered_ppm FROM c")
add("work_skew", lambda s: measures.work_skew(s.base, s.vp, K), f"SELECT max(n) AS most, CAST(sum(n) AS BIGINT) AS total, CAST(max(n) * {K} * {PPM} // sum(n) AS BIGINT) AS skew_ppm FROM (SELECT part, count(*) AS n FROM arcs JOIN vp ON vp.v = src GROUP BY 1)")
add("degree_histogram", lambda s: measures.degree_histogram(s.base), "SELECT degree, count(*) AS vertices FROM (SELECT src, count(*) AS degree FROM arcs GROUP BY 1) GROUP BY 1")
add("graph_profile", lambda s: measures.profile(s.base), "SELECT count(*) AS vertices, CAST(sum(d) // 2 AS BIGINT) AS edges, max(d) AS max_degree, count(*) FILTER (d = 1) AS leaves FROM (SELECT src, count(*) AS d FROM arcs GROUP BY 1)")
add("comm_edgecut", lambda s: measures.comm_edgecut(s.base, s.vp), "SELECT count(DISTINCT (src, b.part)) AS messages, count(*) AS uncombined, count(DISTINCT (src, b.part)) * 16 AS bytes FROM arcs JOIN vp a ON a.v = src JOIN vp b ON b.v = dst WHERE a.part <> b.part")
add("comm_vertexcut", lambda s: measures.comm_vertexcut(s.ep), "SELECT CAST(sum(2 * (n - 1)) AS BIGINT) AS messages, CAST(sum(2 * (n - 1)) * 16 AS BIGINT) AS bytes FROM (SELECT v, count(*) AS n FROM cov GROUP BY 1)")
QUERIES["pagerank_comm_edgecut"] = lambda spark, d: measures.comm_edgecut(Start.of(spark, d).base, Start.of(spark, d).vp).select((10 * F.col("messages")).alias("messages"))
SQL["pagerank_comm_edgecut"] = START + "SELECT 10 * count(DISTINCT (src, b.part)) AS messages FROM arcs JOIN vp a ON a.v = src JOIN vp b ON b.v = dst WHERE a.part <> b.part"
add("pagerank_comm_vertexcut", lambda s: measures.comm_vertexcut(s.ep).select((10 * F.col("messages")).alias("messages")), "SELECT CAST(10 * sum(2 * (n - 1)) AS BIGINT) AS messages FROM (SELECT v, count(*) AS n FROM cov GROUP BY 1)")

# ---------------------------------------------------------------- steps of one-pass methods

_B = "free"
_DEG = f"(SELECT x AS v, count(*) AS d FROM (SELECT u AS x FROM kept UNION ALL SELECT v FROM kept UNION ALL SELECT u FROM {_B} UNION ALL SELECT v FROM {_B}) GROUP BY 1)"


def _batch(s: Start):
    return s.free


def _degrees(s: Start):
    return updates.arcs(s.kept.select("u", "v").unionByName(_batch(s))).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))


add("stream_edge_step", lambda s: onepass.best_edge_part(onepass.edge_scores(_batch(s), measures.cover(s.kept), _degrees(s), s.sizes(s.kept))), f"SELECT u, v, part, total FROM (SELECT *, row_number() OVER (PARTITION BY u, v ORDER BY total DESC, size, part) AS turn FROM (SELECT b.u, b.v, sz.part, sz.size, CASE WHEN cu.v IS NULL THEN 0 ELSE {PPM} * (2 * (du.d + dv.d) - du.d) // (du.d + dv.d) END + CASE WHEN cv.v IS NULL THEN 0 ELSE {PPM} * (2 * (du.d + dv.d) - dv.d) // (du.d + dv.d) END + {PPM} * ((SELECT max(size) FROM sz) - sz.size) // (1 + (SELECT max(size) - min(size) FROM sz)) AS total FROM {_B} b JOIN {_DEG} du ON du.v = b.u JOIN {_DEG} dv ON dv.v = b.v CROSS JOIN sz LEFT JOIN kcov cu ON cu.v = b.u AND cu.part = sz.part LEFT JOIN kcov cv ON cv.v = b.v AND cv.part = sz.part)) WHERE turn = 1")


def _vertex_step(s: Start):
    free = updates.vertices(s.base).join(s.vk, "v", "left_anti")
    scores = onepass.vertex_scores(free, edgecut.growth_scores(s.base, s.vk, free), s.sizes(s.vk), K, s.base.count(), updates.vertices(s.base).count())
    return onepass.best_vertex_part(scores)


_PRICE = f"CAST(floor({PPM * 1.5} * (sqrt({K}) * (SELECT count(*) FROM base) / ((SELECT count(*) FROM bv) * sqrt((SELECT count(*) FROM bv)))) * sqrt(CAST(vsz.size AS DOUBLE))) AS BIGINT)"
add("stream_vertex_step", _vertex_step, f"SELECT v, part, total FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY total DESC, size, part) AS turn FROM (SELECT f.v, vsz.part, vsz.size, coalesce(nbr_w, 0) * {PPM} - {_PRICE} AS total FROM (SELECT v FROM bv ANTI JOIN vk USING (v)) f CROSS JOIN vsz LEFT JOIN gs ON gs.v = f.v AND gs.part = vsz.part)) WHERE turn = 1")
add("edge_cases_step", lambda s: onepass.edge_cases(_batch(s), measures.cover(s.kept), vertexcut.free_degree(s.free).select("v", F.col("score").alias("d")), s.sizes(s.kept)), f", st AS (SELECT v, list(part) AS parts FROM kcov GROUP BY 1), x AS (SELECT b.u, b.v, coalesce(a.parts, []) AS a, coalesce(c.parts, []) AS b, fu.score AS fu, fv.score AS fv FROM {_B} b LEFT JOIN st a ON a.v = b.u LEFT JOIN st c ON c.v = b.v LEFT JOIN score fu ON fu.v = b.u LEFT JOIN score fv ON fv.v = b.v), y AS (SELECT u, v, CASE WHEN len(list_intersect(a, b)) > 0 THEN list_intersect(a, b) WHEN len(a) > 0 AND len(b) > 0 THEN CASE WHEN fu > fv OR (fu = fv AND u < v) THEN a ELSE b END ELSE list_concat(a, b) END AS pick FROM x) SELECT u, v, part FROM (SELECT u, v, sz.part, row_number() OVER (PARTITION BY u, v ORDER BY sz.size, sz.part) AS turn FROM y JOIN sz ON len(pick) = 0 OR list_contains(pick, sz.part)) WHERE turn = 1")
add("hybrid_split", lambda s: _hybrid_split(s), ", d AS (SELECT src AS v, count(*) AS d FROM arcs GROUP BY 1) SELECT least(a.d, b.d) <= 20 AS low, count(*) AS edges FROM base JOIN d a ON a.v = base.u JOIN d b ON b.v = base.v GROUP BY 1")


def _hybrid_split(s: Start):
    d = updates.arcs(s.base).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    both = s.base.join(d.select(F.col("v").alias("u"), F.col("d").alias("du")), "u").join(d, "v")
    return both.groupBy((F.least("du", "d") <= 20).alias("low")).agg(F.count("*").alias("edges"))


# ---------------------------------------------------------------- whole runs: counts and verdicts


def quality(state, edges: DataFrame) -> DataFrame:
    """n, n_assigned, n_dupes, balanced, and whether the cut is below that of a hash partition of the same graph."""
    key, a = state.key, state.assign
    want = edges.select("u", "v") if state.kind == "edges" else updates.vertices(edges)
    rows = want.join(a.where("part IS NOT NULL").select(*key, "part"), key, "left").agg(F.count("*").alias("n"), F.count("part").alias("n_assigned"))
    dupes = a.groupBy(*key).agg(F.count("*").alias("c")).agg(F.count_if(F.col("c") > 1).alias("n_dupes"))
    bal = measures.balance(a.select("part"), state.k, state.ppm).select("balanced")
    if state.kind == "edges":
        cut = lambda x: measures.replicas(x).select(F.col("replicas").alias("cut"))
        other = cut(vertexcut.hash_edges(edges, state.k, SEED))
    else:
        cut = lambda x: measures.edge_cut(edges, x).select("cut")
        other = cut(edgecut.hash_vertices(edges, state.k, SEED))
    better = cut(a).crossJoin(other.withColumnRenamed("cut", "hashed")).select((F.col("cut") < F.col("hashed")).alias("beats_hash"))
    return rows.crossJoin(dupes).crossJoin(bal).crossJoin(better)  # single rows


def _want(table: str) -> str:
    return f"SELECT count(*) AS n, count(*) AS n_assigned, CAST(0 AS BIGINT) AS n_dupes, true AS balanced, true AS beats_hash FROM {table}"


RUNS = {
    "nx_batch": ("edges", lambda s: vertexcut.neighbor_expansion(s.base, K, EPS, select_frac=FRAC)),
    "nx_seq": ("edges", lambda s: vertexcut.neighbor_expansion_seq(s.base, K, EPS)),
    "stream_edge": ("edges", lambda s: onepass.stream_edge(s.base, K, EPS)),
    "stream_edge_cases": ("edges", lambda s: onepass.stream_edge_cases(s.base, K, EPS)),
    "hybrid": ("edges", lambda s: onepass.hybrid_stream(s.base, K, EPS, 20)),
    "stream_edge_batches": ("edges", lambda s: onepass.stream_edge(s.base, K, EPS, mode="batches")),
    "elimination_tree": ("edges", lambda s: outside.elimination_tree_edges(s.base, K, EPS)),
    "gg_batch": ("vertices", lambda s: edgecut.greedy_growth(s.base, K, EPS, select_frac=FRAC)),
    "gg_seq": ("vertices", lambda s: edgecut.greedy_growth_seq(s.base, K, EPS)),
    "greedy_bisect": ("vertices", lambda s: edgecut.greedy_bisect(s.base, EPS)),
    "bisect_bfs": ("vertices", lambda s: edgecut.bfs_growth(s.base, _first(s), EPS)),
    "bubble": ("vertices", lambda s: edgecut.seed_bubble(s.base, K, 1, EPS)),
    "stream_vertex": ("vertices", lambda s: onepass.stream_vertex(s.base, K, EPS)),
    "multilevel": ("vertices", lambda s: repartition.multilevel(s.base, K, EPS)),
}
INC = {
    "inc_nx": ("edges", "nx_batch", lambda st, d: vertexcut.inc_neighbor_expansion(st, d, select_frac=FRAC)),
    "inc_stream_edge": ("edges", "stream_edge", lambda st, d: onepass.inc_stream_edge(st, d)),
    "inc_gg": ("vertices", "gg_batch", lambda st, d: edgecut.inc_greedy_growth(st, d, select_frac=FRAC)),
    "inc_bfs": ("vertices", "bisect_bfs", lambda st, d: edgecut.inc_bfs_growth(st, d)),
    "inc_stream_vertex": ("vertices", "stream_vertex", lambda st, d: onepass.inc_stream_vertex(st, d)),
    "light": ("vertices", "gg_batch", lambda st, d: repartition.light_repartition(st, d)),
    "multilevel_re": ("vertices", "gg_batch", lambda st, d: repartition.multilevel_repartition(st, d)),
}
for _name, (_kind, _run) in RUNS.items():
    if _name == "bisect_bfs":
        continue
    add(f"{_name}_quality", lambda s, n=_name: quality(s.run(n), s.base), _want("base" if _kind == "edges" else "bv"))
for _name, (_kind, _from, _run) in INC.items():
    add(f"{_name}_quality", lambda s, f=_from, r=_run: quality(r(s.rest(f), s.delta), s.after), _want("after" if _kind == "edges" else "av"))


def _tree_halves(spark: SparkSession, folder: str) -> DataFrame:
    """Breadth-first halves of the tree graph."""
    tree = Workspace(spark, "halves").keep(graph(spark, folder, "tree"), "tree", free=False)
    return quality(edgecut.bfs_growth(tree, updates.vertices(tree).agg(F.min("v")).first()[0], EPS), tree)


add_plain("bfs_growth_quality", _tree_halves, f"WITH e AS ({edges_sql('tree')}) SELECT count(*) AS n, count(*) AS n_assigned, CAST(0 AS BIGINT) AS n_dupes, true AS balanced, true AS beats_hash FROM (SELECT u AS v FROM e UNION SELECT v FROM e)")


def _stable(s: Start, batch: str, inc: str) -> DataFrame:
    """An empty batch changes nothing; a real one moves less than a new batch run does."""
    old = s.rest(batch)
    run = INC[inc][2]
    same = measures.diff_partitions(old.assign, run(old, s.delta.limit(0)).assign, old.key).agg(F.count("*").alias("changes_of_empty"))
    after = type("Again", (), {"base": s.after})
    new, again = side_by_side(s.spark, [lambda: run(old, s.delta), lambda: RUNS[batch][1](after)], s.n)
    moved = measures.migration(old.assign, new.assign, old.key).select(F.col("moved").alias("a"))
    anew = measures.migration(old.assign, again.assign, old.key).select(F.col("moved").alias("b"))
    return same.crossJoin(moved.crossJoin(anew).select((F.col("a") < F.col("b")).alias("moves_less")))


for _inc, _batch_name in (("inc_nx", "nx_batch"), ("inc_gg", "gg_batch"), ("inc_stream_edge", "stream_edge")):
    add(f"{_inc}_stable", lambda s, b=_batch_name, i=_inc: _stable(s, b, i), "SELECT CAST(0 AS BIGINT) AS changes_of_empty, true AS moves_less")


def _nx_bound(s: Start) -> DataFrame:
    """Replicas of a batch run against their bound, and the potential of every round against the vertices it drew."""
    st = s.run("nx_batch")
    steps, drawn = measures.expansion_bound(st.log, updates.vertices(s.base).count(), K)
    return measures.replicas(st.assign).crossJoin(s.base.agg(F.count("*").alias("m"))).select((F.col("replicas") <= F.col("m") + K).alias("replicas_within"), F.lit(steps).alias("rounds_within"), F.lit(drawn).alias("restarts_within"), F.lit(sum(r["assigned"] for r in st.log)).cast("long").alias("assigned"))


add("nx_bound", _nx_bound, "SELECT true AS replicas_within, true AS rounds_within, true AS restarts_within, count(*) AS assigned FROM base")


def _restarts(s: Start) -> DataFrame:
    """Vertices drawn at random by the vertex-cut methods, batch and incremental: k in the first round of a batch run."""
    old = s.rest("nx_batch")
    new = vertexcut.inc_neighbor_expansion(old, s.delta, select_frac=FRAC)
    return s.spark.createDataFrame([("batch", old.log[0]["restarts"]), ("incremental", new.log[0]["restarts"])], "run string, first_round long")


add_plain("restart_count", lambda sp, d: _restarts(Start.of(sp, d)), f"SELECT * FROM (VALUES ('batch', CAST({K} AS BIGINT)), ('incremental', 0)) t(run, first_round)")


def _gg_bound(s: Start) -> DataFrame:
    """Every vertex but a start joins a part that holds a neighbour, so the cut is at most the edges less those vertices."""
    st = s.run("gg_batch")
    n = st.assign.agg(F.count("*").alias("n"), F.count_if("is_start").alias("starts"))
    return measures.edge_cut(s.base, st.assign).crossJoin(n).select("edges", (F.col("cut") <= F.col("edges") - (F.col("n") - F.col("starts"))).alias("within"))  # single rows


add("gg_bound", _gg_bound, "SELECT count(*) AS edges, true AS within FROM base")


def _gg_starts(s: Start) -> DataFrame:
    """Vertices without a neighbour in their part must be starts; the log counts the starts."""
    st = s.run("gg_batch")
    drawn = sum(r["restarts"] for r in st.log)
    got = measures.cut_bound_vertices(s.base, st.assign).select("unsupported", "starts")
    return got.select("unsupported", (F.col("starts") == drawn).alias("counted"))


add("gg_starts", _gg_starts, "SELECT CAST(0 AS BIGINT) AS unsupported, true AS counted")


def _bounded(s: Start) -> DataFrame:
    """Of growing batches of updates: what a step looks at and writes, against the graph, for both growth methods."""

    def steps(name: str, run: Callable) -> list[tuple]:
        old, rows = at_rest(replace(s.run(name), store=None), buckets=256), []
        edges = old.store.n_edges
        for n in (1, 8, 64):
            few = s.ws.keep(s.delta.orderBy("seq").limit(n), f"few-{name}-{n}", free=False)
            got = run(old, few, select_frac=FRAC).account
            rows.append((name, n, got["updates"], got["read"], got["region"], got["changes"], got["written"], 2 * edges))
        return rows

    if "bounded" not in s.runs:
        both = (("nx_batch", vertexcut.inc_neighbor_expansion), ("gg_batch", edgecut.inc_greedy_growth))
        s.runs["bounded"] = sum(side_by_side(s.spark, [partial(steps, *x) for x in both], s.n), [])
    return s.spark.createDataFrame(s.runs["bounded"], "method string, updates long, net long, read long, region long, changes long, written long, stored long")


add("boundedness_report", _bounded)


def _bounded_growth(s: Start) -> DataFrame:
    """Cost follows the change: a step reads a part of the stored rows that shrinks with the batch, and writes rows in proportion to it."""
    got = _bounded(s).groupBy("method").agg(
        F.min_by(F.col("read") * 4 < F.col("stored"), "updates").alias("reads_a_part"),
        (F.min_by("read", "updates") < F.max_by("read", "updates")).alias("grows_with_batch"),
        (F.max("changes") <= 200 * F.max("updates")).alias("few_changes"),
    )
    return got


add_plain("bounded_growth", lambda sp, d: _bounded_growth(Start.of(sp, d)), "SELECT * FROM (VALUES ('nx_batch', true, true, true), ('gg_batch', true, true, true)) t(method, reads_a_part, grows_with_batch, few_changes)")


def _store_matches(s: Start) -> DataFrame:
    """Tables kept by segments against tables made anew: edges, and for edge-cut the scores, after a batch and its inverse."""
    rows = []
    back = s.delta.select("seq", F.when(F.col("op") == "insert", "delete").otherwise("insert").alias("op"), "u", "v")
    for name, run in (("nx_batch", vertexcut.inc_neighbor_expansion), ("gg_batch", edgecut.inc_greedy_growth)):
        st = run(run(s.rest(name), s.delta, select_frac=FRAC), back, select_frac=FRAC)
        wrong = st.edges.exceptAll(s.base).count() + s.base.exceptAll(st.edges).count()
        counts = {(r["part"], r["cnt"]) for r in st.store.stats().groupBy("part").agg(F.sum("cnt").alias("cnt")).collect()}
        wrong += counts != set(st.sizes().items())
        if st.kind == "vertices":
            kept, anew = st.store.read("scores"), edgecut.growth_scores(s.base, st.assign)
            wrong += kept.exceptAll(anew).count() + anew.exceptAll(kept).count()
        rows.append((name, st.store.n_edges, wrong, max(st.sizes().values()) <= st.cap()))
    return s.spark.createDataFrame(rows, "method string, edges long, wrong long, balanced boolean")


add("store_matches", _store_matches, "SELECT method, count(*) AS edges, CAST(0 AS BIGINT) AS wrong, true AS balanced FROM base, (VALUES ('nx_batch'), ('gg_batch')) t(method) GROUP BY 1")


def _rounds_equal(spark: SparkSession, folder: str) -> DataFrame:
    """On the session graph: distributed rounds against the rounds of one task, batch and incremental; elements that differ."""
    s, rows = Start.of(spark, folder, "session"), []
    for name, batch, inc in (("nx", vertexcut.neighbor_expansion, vertexcut.inc_neighbor_expansion), ("gg", edgecut.greedy_growth, edgecut.inc_greedy_growth)):
        one, many = batch(s.base, 4, EPS, select_frac=0.5), batch(s.base, 4, EPS, select_frac=0.5, local_edges=0)
        rows.append((f"{name}_batch", measures.diff_partitions(one.assign, many.assign, one.key).count(), list(one.log) == list(many.log)))
        old = at_rest(one)
        a, b = inc(old, s.delta, select_frac=0.5), inc(old, s.delta, select_frac=0.5, local_edges=0)
        rows.append((f"{name}_inc", measures.diff_partitions(a.assign, b.assign, a.key).count(), list(a.log) == list(b.log)))
    return spark.createDataFrame(rows, "run string, differ long, same_log boolean")


add_plain("rounds_equal", _rounds_equal, "SELECT run, CAST(0 AS BIGINT) AS differ, true AS same_log FROM (VALUES ('nx_batch'), ('nx_inc'), ('gg_batch'), ('gg_inc')) t(run)")


def _nx_round1(s: Start) -> DataFrame:
    """The first distributed round of neighbour expansion from drawn vertices: (u, v, part) of what it assigns."""
    method = vertexcut.NeighborExpansion(2, FRAC, SEED, local_edges=0)
    first = method.begin(vertexcut.whole_edges(s.base, K, EPS))
    return method.result(method.update(first, method.scope(first)))[0]


add("nx_round1", _nx_round1, f""", {_FIRST}, os AS (SELECT part, count(*) AS size FROM one GROUP BY 1),
two AS (SELECT r.u, r.v, a.part, row_number() OVER (PARTITION BY r.u, r.v ORDER BY size, {mix_sql(mix_sql('r.u', SEED) + ' + r.v + a.part', SEED)}, a.part) AS turn FROM rest r JOIN cv a ON a.v = r.u JOIN cv b ON b.v = r.v AND b.part = a.part JOIN os ON os.part = a.part)
SELECT u, v, part FROM one UNION ALL SELECT u, v, part FROM two WHERE turn = 1""")


def _gg_round2(s: Start) -> DataFrame:
    """The first two distributed rounds of greedy growth: vertices drawn, then the requests around them."""
    method = edgecut.GreedyGrowth(2, FRAC, SEED, local_edges=0)
    status = method.begin(edgecut.whole_vertices(s.base, K, EPS))
    for _ in range(2):
        status = method.update(status, method.scope(status))
    return method.result(status)[0].select("v", "part")


add("gg_round2", _gg_round2, f""", sd AS {_SEEDS}, near AS (SELECT a.src AS v, sd.part, count(*) AS n FROM arcs a JOIN sd ON sd.v = a.dst ANTI JOIN sd x ON x.v = a.src GROUP BY 1, 2), un AS (SELECT a.src AS v, count(*) AS unalloc FROM arcs a ANTI JOIN sd ON sd.v = a.dst GROUP BY 1),
ask AS (SELECT v, part, n - coalesce(unalloc, 0) AS score FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY n DESC, part) AS turn FROM near) LEFT JOIN un USING (v) WHERE turn = 1),
top AS (SELECT v, part, row_number() OVER (PARTITION BY part ORDER BY score DESC, {mix_sql('v', SEED)} % 1024, {mix_sql('v', SEED)}, v) AS turn, count(*) OVER (PARTITION BY part) AS asked FROM ask),
took AS (SELECT v, part FROM top WHERE turn <= greatest(2, ceil(asked * CAST({FRAC} AS DOUBLE)))),
idle AS (SELECT part, row_number() OVER (ORDER BY part) AS i FROM sd ANTI JOIN took USING (part)),
next AS (SELECT v, row_number() OVER (ORDER BY {mix_sql('v', SEED + 2)}, v) AS i FROM bv ANTI JOIN sd USING (v) ANTI JOIN took USING (v))
SELECT v, part FROM sd UNION ALL SELECT v, part FROM took UNION ALL SELECT v, part FROM next JOIN idle USING (i)""")

# ---------------------------------------------------------------- worked graph, tiny optima, instances


def _worked(spark: SparkSession, _: str) -> DataFrame:
    """Examples on the 80-vertex graph: sizes, cuts and replicas of both growth methods from given seeds."""
    g, names = worked_graph(spark)
    seeds = [names[x] for x in ("v10", "v'10", "u10", "u'10")]
    nx = vertexcut.neighbor_expansion(g, 4, 1000, seeds=seeds)
    gg = edgecut.greedy_growth(g, 4, 1000, seeds=seeds)
    rep = measures.replicas(nx.assign).select(F.col("replicas").alias("nx_replicas"))
    return rep.crossJoin(measures.balance(nx.assign, 4, 1000).select(F.col("largest").alias("nx_largest"), F.col("cap").alias("nx_cap"))).crossJoin(measures.edge_cut(g, gg.assign).select(F.col("cut").alias("gg_cut"))).crossJoin(measures.balance(gg.assign, 4, 1000).select(F.col("cap").alias("gg_cap")))


add_plain("worked_examples", _worked, "SELECT CAST(4 AS BIGINT) AS nx_replicas, CAST(30 AS BIGINT) AS nx_largest, CAST(31 AS BIGINT) AS nx_cap, CAST(8 AS BIGINT) AS gg_cut, CAST(21 AS BIGINT) AS gg_cap")


def _segments(spark: SparkSession, folder: str) -> tuple[list, list]:
    """A tiny graph of the tables: market segments and order priorities, and an edge for each pair with more orders than the average pair. Its edges and vertices."""
    t = Tables(spark, folder)
    rows = t.orders.join(t.customer, F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_mktsegment").alias("s"), F.col("o_orderpriority").alias("p")).count().collect()  # a row a pair of names
    at = {x: i for i, x in enumerate(sorted({(0, r["s"]) for r in rows} | {(1, r["p"]) for r in rows}))}
    total = sum(r["count"] for r in rows)
    return sorted((at[0, r["s"]], at[1, r["p"]]) for r in rows if r["count"] * len(rows) > total), sorted(at.values())


_SEGMENTS = """WITH t AS (SELECT c_mktsegment AS s, o_orderpriority AS p, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2),
v AS (SELECT kind, name, row_number() OVER (ORDER BY kind, name) - 1 AS i FROM (SELECT 0 AS kind, s AS name FROM t UNION SELECT 1, p FROM t)),
e AS (SELECT a.i AS a, b.i AS b FROM t JOIN v a ON a.kind = 0 AND a.name = s JOIN v b ON b.kind = 1 AND b.name = p WHERE n * (SELECT count(*) FROM t) > (SELECT sum(n) FROM t)),
m AS (SELECT count(*) AS n FROM v), c AS (SELECT unnest(range(CAST(pow(2, n) AS BIGINT))) AS id FROM m),
x AS (SELECT id, (SELECT count(*) FROM e WHERE (id >> a) & 1 <> (id >> b) & 1) AS cut FROM c, m WHERE greatest(bit_count(id), n - bit_count(id)) <= (n + 1) // 2)"""


def _segments_edgecut(spark: SparkSession, folder: str) -> DataFrame:
    edges, items = _segments(spark, folder)
    return exact.exact_search(edges, 2, 0, spark, items=items).select("cut", "moved")


add_plain("exact_tiny_edgecut", _segments_edgecut, _SEGMENTS + " SELECT min(cut) AS cut, CAST(0 AS BIGINT) AS moved FROM x")


def _flags_vertexcut(spark: SparkSession, folder: str) -> DataFrame:
    """The tiny graph of return flags and line states: an edge for each pair that a line item has."""
    rows = Tables(spark, folder).lineitem.select("l_returnflag", "l_linestatus").distinct().collect()  # a row a pair of names
    at = {x: i for i, x in enumerate(sorted({(0, r[0]) for r in rows} | {(1, r[1]) for r in rows}))}
    return exact.exact_search([(at[0, r[0]], at[1, r[1]]) for r in rows], 2, 0, spark, "edges").select("cut", "moved")


add_plain("exact_tiny_vertexcut", _flags_vertexcut, """WITH e AS (SELECT a, b, row_number() OVER (ORDER BY a, b) - 1 AS i FROM (SELECT DISTINCT l_returnflag AS a, l_linestatus AS b FROM lineitem)),
n AS (SELECT count(*) AS n FROM e), c AS (SELECT unnest(range(CAST(pow(2, n) AS BIGINT))) AS id FROM n),
m AS (SELECT id, i, 'flag ' || a AS v FROM e, c UNION ALL SELECT id, i, 'state ' || b FROM e, c),
x AS (SELECT id, CAST(count(DISTINCT (v, (id >> i) & 1)) - count(DISTINCT v) AS BIGINT) AS cut FROM m, n WHERE greatest(bit_count(id), n - bit_count(id)) <= (n + 1) // 2 GROUP BY 1) SELECT min(cut) AS cut, CAST(0 AS BIGINT) AS moved FROM x""")


def _segments_migration(spark: SparkSession, folder: str) -> DataFrame:
    """The same graph from an old partition that deals its vertices in turn: the least cut, then the fewest moves."""
    edges, items = _segments(spark, folder)
    return exact.exact_search(edges, 2, 0, spark, old={v: v % 2 + 1 for v in items}, items=items).select("cut", "moved")


add_plain("exact_tiny_migration", _segments_migration, _SEGMENTS + " SELECT cut, (SELECT count(*) FROM v WHERE (id >> i) & 1 <> i % 2) AS moved FROM x ORDER BY cut, moved LIMIT 1")


def _unbounded(spark: SparkSession, _: str) -> DataFrame:
    """Without slack one inserted edge forces the optimum to move 2 n vertices; an increment moves none, and pays by its cut."""
    rows = []
    for n in (1, 2, 3):
        edges, delta, old = unbounded_instance(spark, n)
        # A path of one vertex has no edge: the exhaustive search is told of every vertex by its old part.
        links = sorted((r["u"], r["v"]) for r in updates.apply_updates(edges, delta).collect())
        parts = {r["v"]: r["part"] for r in old.collect()}
        best = exact.exact_search(links, 2, 0, spark, old=parts, items=sorted(parts)).first()
        rows.append((n, best["cut"], best["moved"]))
    return spark.createDataFrame(rows, "n long, cut long, moved long")


def _chain_cut(n: int) -> str:
    ends = ", ".join(f"({i}, {i + 1})" for i in range(4 * n) if i % n != n - 1)
    links = f"(VALUES {ends + ', ' if ends else ''}(0, {2 * n})) t(a, b)"
    old = sum(1 << i for i in range(2 * n, 4 * n))
    return f"(SELECT {n} AS n, cut, moved FROM (SELECT (SELECT count(*) FROM {links} WHERE (id >> a) & 1 <> (id >> b) & 1) AS cut, CAST(bit_count(xor(id, {old})) AS BIGINT) AS moved FROM (SELECT range AS id FROM range({2 ** (4 * n)})) WHERE bit_count(id) = {2 * n}) ORDER BY cut, moved LIMIT 1)"


add_plain("unbounded_instance", _unbounded, "SELECT CAST(n AS BIGINT) AS n, cut, moved FROM (" + " UNION ALL ".join(map(_chain_cut, (1, 2, 3))) + ")")


def _inc_moves(spark: SparkSession, _: str) -> DataFrame:
    """On larger such instances: vertices that change their part under an incremental run, slack or not."""
    rows = []
    for n in (20, 40, 80):
        edges, delta, old = unbounded_instance(spark, n)
        ws = Workspace(spark, "unbounded")
        state = vertexcut.PartitionState("vertices", ws.keep(edges, "e", free=False), ws.keep(old, "old", free=False), 2, 0)
        new = edgecut.inc_greedy_growth(state, delta)
        moved = measures.migration(old, new.assign, ["v"]).first()["moved"]
        rows.append((n, moved <= 4, measures.edge_cut(new.edges, new.assign).first()["cut"]))
    return spark.createDataFrame(rows, "n long, few_moves boolean, cut long")


add_plain("unbounded_increment", _inc_moves, "SELECT CAST(n AS BIGINT) AS n, true AS few_moves, CAST(1 AS BIGINT) AS cut FROM (VALUES (20), (40), (80)) t(n)")


def _clique(spark: SparkSession, _: str) -> DataFrame:
    """The cut of a clique between two paths, by how many of its members go with the second path."""
    n, size = 6, 5
    edges = Workspace(spark, "clique").keep(clique_instance(spark, n, size), "e", free=False)
    rows = []
    for away in range(size + 1):
        part = updates.vertices(edges).select("v", F.when((F.col("v") >= n) & (F.col("v") < 2 * n) | (F.col("v") >= 2 * n + size - away), 2).otherwise(1).alias("part"))
        rows.append((away, measures.edge_cut(edges, part).first()["cut"]))
    return spark.createDataFrame(rows, "away long, cut long")


add_plain("clique_cut_effect", _clique, "SELECT a AS away, CAST((SELECT count(*) FROM range(12, 17) x(i), range(12, 17) y(j) WHERE i < j AND (i >= 17 - a) <> (j >= 17 - a)) + CASE WHEN a = 5 THEN 1 ELSE 0 END + CASE WHEN a = 5 THEN 0 ELSE 1 END AS BIGINT) AS cut FROM range(6) r(a)")


def _two_new(spark: SparkSession, folder: str) -> DataFrame:
    """The batch from which hardness follows, one edge between two new vertices, taken in by both growth methods."""
    s, rows = Start.of(spark, folder, "session"), []
    edges, delta = insert_instance(s.base)
    for name, batch, inc in (("nx", vertexcut.neighbor_expansion, vertexcut.inc_neighbor_expansion), ("gg", edgecut.greedy_growth, edgecut.inc_greedy_growth)):
        new = inc(batch(edges, 4, EPS, select_frac=0.5), delta)
        rows.append((name, new.store.n_edges, new.change.where("old_part IS NULL").count(), max(new.sizes().values()) <= new.cap()))
    return spark.createDataFrame(rows, "method string, edges long, placed long, balanced boolean")


add_plain("hard_instance_insert", _two_new, START_SESSION + "SELECT method, count(*) + 1 AS edges, max(CAST(n AS BIGINT)) AS placed, true AS balanced FROM base, (VALUES ('nx', 1), ('gg', 2)) t(method, n) GROUP BY 1")

# ---------------------------------------------------------------- applications

_SRC = "(SELECT min(v) FROM bv)"


def _first(s: Start) -> int:
    return updates.vertices(s.base).agg(F.min("v")).first()[0]


add("sssp_dist", lambda s: apps.sssp(s.base, _first(s))[0].groupBy("dist").agg(F.count("*").alias("vertices")), f", d0 AS (SELECT {_SRC} AS v), d1 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d0 ON d0.v = src), d2 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d1 ON d1.v = src), d3 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d2 ON d2.v = src), d4 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d3 ON d3.v = src), d5 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d4 ON d4.v = src), d6 AS (SELECT DISTINCT dst AS v FROM arcs SEMI JOIN d5 ON d5.v = src), l AS (SELECT v, 0 AS dist FROM d0 UNION ALL SELECT v, 1 FROM d1 UNION ALL SELECT v, 2 FROM d2 UNION ALL SELECT v, 3 FROM d3 UNION ALL SELECT v, 4 FROM d4 UNION ALL SELECT v, 5 FROM d5 UNION ALL SELECT v, 6 FROM d6) SELECT CAST(dist AS BIGINT) AS dist, count(*) AS vertices FROM (SELECT v, min(dist) AS dist FROM l GROUP BY 1) GROUP BY 1")
add("bfs_growth_levels", lambda s: edgecut.bfs_levels(s.base, s.spark.createDataFrame([(_first(s),)], "v long")).groupBy(F.col("level").cast("long").alias("dist")).agg(F.count("*").alias("vertices")), SQL["sssp_dist"][len(START):])
_TREE = edges_sql("tree")
_WCC_SQL = f"WITH RECURSIVE e AS ({_TREE}), a AS (SELECT u AS src, v AS dst FROM e UNION ALL SELECT v, u FROM e), r(v, root) AS (SELECT DISTINCT src, src FROM a UNION SELECT a.dst, r.root FROM r JOIN a ON a.src = r.v) SELECT v, min(root) AS component FROM r GROUP BY 1"
_REGION = "SELECT v, min(w) OVER (PARTITION BY root) AS component FROM (SELECT CAST(r_regionkey AS BIGINT) * 16 + 11 AS v, r_regionkey AS root FROM region WHERE r_regionkey IN (SELECT n_regionkey FROM nation) UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 16 + 10, n_regionkey FROM nation UNION ALL SELECT c_custkey * 16, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT s_suppkey * 16 + 1, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey) t(v, root), LATERAL (SELECT v AS w)"
add_plain("wcc_labels", lambda s, d: apps.wcc(graph(s, d, "tree"))[0], _REGION)
add_plain("wcc_stars", lambda s, d: apps.wcc_stars(graph(s, d, "tree")), _REGION)


def _pagerank_sql(rounds: int = 10) -> str:
    ctes = ["deg AS (SELECT src AS v, count(*) AS d FROM arcs GROUP BY 1)", f"r0 AS (SELECT v, d, {apps.NANO} // (SELECT count(*) FROM deg) AS rank FROM deg)"]
    for i in range(rounds):
        ctes.append(f"r{i + 1} AS (SELECT deg.v, deg.d, CAST({15 * apps.NANO} // (100 * (SELECT count(*) FROM deg)) + 85 * sum(p.rank // p.d) // 100 AS BIGINT) AS rank FROM arcs JOIN r{i} p ON p.v = src JOIN deg ON deg.v = dst GROUP BY 1, 2)")
    return ", " + ", ".join(ctes) + f" SELECT v, rank FROM r{rounds} ORDER BY rank DESC, v LIMIT 50"


add("pagerank_top", lambda s: apps.pagerank(s.base)[0].orderBy(F.desc("rank"), "v").limit(50), _pagerank_sql())
_REP = "(SELECT v, count(*) AS n FROM cov GROUP BY 1)"
_LEVELS = SQL["sssp_dist"][len(START):].split(" SELECT CAST(dist AS BIGINT)")[0]
add("sssp_comm_vertexcut", lambda s: s.spark.createDataFrame([(apps.sssp(s.base, _first(s), vertexcut.PartitionState("edges", s.base, s.ep, K, EPS))[1],)], "messages long"), _LEVELS + f" SELECT CAST(sum(2 * (n - 1)) AS BIGINT) AS messages FROM {_REP} SEMI JOIN l USING (v)")
add("sssp_comm_edgecut", lambda s: s.spark.createDataFrame([(apps.sssp(s.base, _first(s), vertexcut.PartitionState("vertices", s.base, s.vp, K, EPS))[1],)], "messages long"), _LEVELS + " SELECT count(DISTINCT (src, b.part)) AS messages FROM arcs JOIN vp a ON a.v = src JOIN vp b ON b.v = dst WHERE a.part <> b.part AND src IN (SELECT v FROM l)")
_W = "1 + (u + v) % 5"


def _weighted(s: Start) -> DataFrame:
    return apps.sssp(s.base.withColumn("w", F.expr(_W)), _first(s))[0].groupBy("dist").agg(F.count("*").alias("vertices"))


def _weighted_sql(rounds: int = 12) -> str:
    """Shortest distances by unrolled rounds of relaxation: more of them than any shortest path here has edges."""
    made = [f"wa AS (SELECT u AS src, v AS dst, {_W} AS w FROM base UNION ALL SELECT v, u, {_W} FROM base)", f"w0 AS (SELECT {_SRC} AS v, CAST(0 AS BIGINT) AS d)"]
    made += [f"w{i + 1} AS (SELECT v, min(d) AS d FROM (SELECT v, d FROM w{i} UNION ALL SELECT dst, d + w FROM w{i} JOIN wa ON src = v) GROUP BY 1)" for i in range(rounds)]
    return ", " + ", ".join(made) + f" SELECT CAST(d AS BIGINT) AS dist, count(*) AS vertices FROM w{rounds} GROUP BY 1"


add("sssp_weighted", _weighted, _weighted_sql())


def _wcc_sql(cost: str, rounds: int = 8) -> str:
    """Label propagation by unrolled rounds: the vertices that changed last and what they send."""
    made = ["c0 AS (SELECT v, v AS c FROM bv)", "x0 AS (SELECT v FROM bv)"]
    for i in range(rounds):
        made.append(f"c{i + 1} AS (SELECT v, min(c) AS c FROM (SELECT v, c FROM c{i} UNION ALL SELECT dst, c FROM arcs JOIN c{i} ON v = src SEMI JOIN x{i} ON x{i}.v = src) GROUP BY 1)")
        made.append(f"x{i + 1} AS (SELECT a.v FROM c{i + 1} a JOIN c{i} b ON a.v = b.v WHERE a.c <> b.c)")
    sent = " UNION ALL ".join(f"({cost.format(x=f'x{i}')})" for i in range(rounds))
    return ", " + ", ".join(made) + f" SELECT CAST(sum(m) AS BIGINT) AS messages FROM ({sent}) t(m)"


add("wcc_comm_vertexcut", lambda s: s.spark.createDataFrame([(apps.wcc(s.base, vertexcut.PartitionState("edges", s.base, s.ep, K, EPS))[1],)], "messages long"), _wcc_sql("SELECT coalesce(sum(2 * (n - 1)), 0) FROM " + _REP + " SEMI JOIN {x} USING (v)"))
add("wcc_comm_edgecut", lambda s: s.spark.createDataFrame([(apps.wcc(s.base, vertexcut.PartitionState("vertices", s.base, s.vp, K, EPS))[1],)], "messages long"), _wcc_sql("SELECT count(DISTINCT (src, b.part)) FROM arcs JOIN vp a ON a.v = src JOIN vp b ON b.v = dst WHERE a.part <> b.part AND src IN (SELECT v FROM {x})"))
add("superstep_skew", lambda s: measures.superstep_skew(s.base, s.vp, edgecut.bfs_levels(s.base, s.spark.createDataFrame([(_first(s),)], "v long")), K), _LEVELS + f", f AS (SELECT v, min(dist) AS level FROM l GROUP BY 1), k AS (SELECT level, part, count(*) AS n FROM arcs JOIN f ON f.v = src JOIN vp ON vp.v = src GROUP BY 1, 2) SELECT CAST(level AS BIGINT) AS level, max(n) AS most, CAST(sum(n) AS BIGINT) AS total, CAST(max(n) * {K} * {PPM} // sum(n) AS BIGINT) AS skew_ppm FROM k GROUP BY 1")

def _spectral(s: Start) -> DataFrame:
    """Halves by the second eigenvector on the road graph: sizes, and a cut far below that of a hash partition."""
    half = repartition.spectral_bisect(s.e, 12)
    other = edgecut.hash_vertices(s.e, 2, SEED)
    got = half.groupBy("part").agg(F.count("*").alias("n")).agg(F.sum("n").alias("vertices"), (F.max("n") * 10 <= F.sum("n") * 6).alias("balanced"))
    cuts = measures.edge_cut(s.e, half).select("cut").crossJoin(measures.edge_cut(s.e, other).select(F.col("cut").alias("hashed")))
    return got.crossJoin(cuts.select((F.col("cut") < F.col("hashed")).alias("beats_hash")))  # single rows


add_plain("spectral_halves", lambda sp, d: _spectral(Start.of(sp, d, "session")), START_SESSION + "SELECT count(*) AS vertices, true AS balanced, true AS beats_hash FROM (SELECT u AS v FROM e UNION SELECT v FROM e)")


def _control(s: Start) -> DataFrame:
    """The control: inserted edges by hash, all others where they are."""
    return outside.inc_hash(vertexcut.PartitionState("edges", s.base, s.ep2.join(s.base, ["u", "v"], "left_semi"), K, EPS), s.delta).assign.groupBy("part").agg(F.count("*").alias("size"))


add("inc_hash_sizes", _control, f"SELECT part, count(*) AS size FROM (SELECT u, v, CAST(CASE WHEN (u, v) IN (SELECT (u, v) FROM ins) THEN {edge_mix_sql(seed=42)} ELSE {edge_mix_sql(seed=7)} END % {K} + 1 AS INTEGER) AS part FROM after) GROUP BY 1")
