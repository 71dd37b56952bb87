"""Worked examples, invariants, and equality of the distributed and the single-task rounds."""

import pytest
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, mix, mix_int
from partflow.operators import edgecut, measures, onepass, outside, rebalance, repartition, updates, vertexcut
from partflow.operators.components import connected_components
from partflow.operators.incremental import Incrementalizer
from partflow.plans.state import PartitionState
from partflow.plans.store import Store, at_rest
from partflow.sources.graphs import synthetic, worked_graph
from partflow.storage import Workspace

SEEDS = ("v10", "v'10", "u10", "u'10")


@pytest.fixture(scope="module")
def worked(spark):
    g, names = worked_graph(spark)
    return Workspace(spark, "t").keep(g, "g"), names


@pytest.fixture(scope="module")
def small(spark):
    g = Workspace(spark, "t").keep(synthetic(spark, 600, 120, 0.5), "g")
    base, delta = updates.random_updates(g, 10)
    ws = Workspace(spark, "t2")
    base, delta = ws.keep(base, "base"), ws.keep(delta, "delta")
    assert g.count() == 600 and base.count() == 570 and delta.count() == 60 and updates.vertices(g).count() > 80
    return base, delta


def test_capacity_in_whole_numbers():
    assert capacity(111, 4, 1000) == 28 and capacity(120, 4, 1000) == 31 and capacity(80, 4, 1000) == 21 and capacity(75, 4, 1000) == 19


def test_mix_is_the_same_in_python(spark):
    got = [r[0] for r in spark.range(50).select(mix("id", 7)).collect()]
    assert got == [mix_int(i, 7) for i in range(50)]


def test_draws_of_two_seeds_are_unrelated():
    import numpy as np

    x = np.arange(100_000, dtype=np.int64) * 16
    for a, b in ((0, 1), (42, 43), (42, 44), (7, 42), (3, 42)):
        p, q = mix_int(x, a), mix_int(x, b)
        assert abs(np.corrcoef(p, q)[0, 1]) < 0.02
        table = np.histogram2d(p % 8, q % 8, bins=8)[0] / len(x) * 64
        assert abs(table - 1).max() < 0.15


def test_generated_graphs_have_the_edges_asked_for(spark):
    for n, v, power in ((5000, 1000, 0.0), (5000, 1000, 1.0)):
        g = synthetic(spark, n, v, power)
        assert g.count() == n and g.where("u >= v").count() == 0 and g.distinct().count() == n


def test_worked_graph_and_edge_growth(worked):
    g, names = worked
    assert g.count() == 120 and updates.vertices(g).count() == 80
    st = vertexcut.neighbor_expansion(g, 4, 1000, seeds=[names[x] for x in SEEDS])
    assert measures.replicas(st.assign).first()["replicas"] == 4
    assert set(st.sizes().values()) == {30}
    assert st.log[0]["one_hop"] == 16 and st.log[0]["two_hop"] == 8


def test_worked_incremental(spark, worked):
    """Twelve deletions and three insertions: parts shrink to 24, 30, 24, 30, two cancellations each in parts 2 and 4."""
    g, names = worked
    st = vertexcut.neighbor_expansion(g, 4, 1000, seeds=[names[x] for x in SEEDS])
    gone = [("w0", "v1"), ("w0", "v2"), ("v1", "v2"), ("v2", "v3"), ("v2", "v4"), ("v3", "v4"), ("w0", "u1"), ("w0", "u2"), ("u1", "u2"), ("u2", "u3"), ("u2", "u4"), ("u3", "u4")]
    new = [(names["w0'"], 80), (80, 81), (81, names["v'1"])]
    rows = [(i, "delete", names[a], names[b]) for i, (a, b) in enumerate(gone)] + [(20 + i, "insert", a, b) for i, (a, b) in enumerate(new)]
    delta = spark.createDataFrame(rows, "seq long, op string, u long, v long")
    after = updates.apply_updates(g, delta)
    assert after.count() == 111 and updates.vertices(after).count() == 75
    alive = st.assign.join(after, ["u", "v"], "left_semi")
    plan = rebalance.plan_cancellations(rebalance.local_stats(alive, "edges", 8), 4, capacity(111, 4, 1000))
    assert {r["part"]: r["n"] for r in plan.groupBy("part").agg(F.sum("r").alias("n")).collect()} == {2: 2, 4: 2}
    out = vertexcut.inc_neighbor_expansion(st, delta)
    assert max(out.sizes().values()) <= 28 and sum(out.sizes().values()) == 111
    assert measures.replicas(out.assign).first()["replicas"] <= 16  # 8 with the best cancellations; ours are drawn by hash


def test_worked_vertex_growth(worked):
    g, names = worked
    st = edgecut.greedy_growth(g, 4, 1000, seeds=[names[x] for x in SEEDS])
    assert measures.edge_cut(g, st.assign).first()["cut"] == 8
    assert max(st.sizes().values()) <= 21


@pytest.mark.parametrize("frac", [0.0, 0.5])
def test_distributed_rounds_equal_those_of_one_task(small, frac):
    base, delta = small
    for batch, inc in ((vertexcut.neighbor_expansion, vertexcut.inc_neighbor_expansion), (edgecut.greedy_growth, edgecut.inc_greedy_growth)):
        k_select = 2 if frac else 12
        a, b = batch(base, 4, k_select=k_select, select_frac=frac), batch(base, 4, k_select=k_select, select_frac=frac, local_edges=0)
        assert a.assign.exceptAll(b.assign).count() == 0 and a.log == b.log
        x, y = inc(a, delta, k_select=k_select, select_frac=frac), inc(b, delta, k_select=k_select, select_frac=frac, local_edges=0)
        assert x.assign.exceptAll(y.assign).count() == 0 and x.log == y.log and x.account == y.account


def check(state, edges):
    want = edges if state.kind == "edges" else updates.vertices(edges)
    assert state.assign.where("part IS NOT NULL").select(*state.key).distinct().count() == state.assign.count() == want.count()
    assert max(state.sizes().values()) <= state.cap()


PAIRS = {
    "nx": (lambda g: vertexcut.neighbor_expansion(g, 4, select_frac=0.3), vertexcut.inc_neighbor_expansion),
    "gg": (lambda g: edgecut.greedy_growth(g, 4, select_frac=0.3), edgecut.inc_greedy_growth),
    "edge": (lambda g: onepass.stream_edge(g, 4), onepass.inc_stream_edge),
    "vertex": (lambda g: onepass.stream_vertex(g, 4), onepass.inc_stream_vertex),
    "light": (lambda g: edgecut.greedy_growth(g, 4, select_frac=0.3), repartition.light_repartition),
}


@pytest.mark.parametrize("name", PAIRS)
def test_pairs(small, name):
    base, delta = small
    batch, inc = PAIRS[name]
    old = batch(base)
    check(old, base)
    new = inc(old, delta)
    after = updates.apply_updates(base, delta)
    check(new, after)
    if name != "light":
        assert new.edges.exceptAll(after).count() == 0 and after.exceptAll(new.edges).count() == 0
        assert measures.apply_changes(old.assign, new.change, old.key).exceptAll(new.assign.select(*old.key, "part")).count() == 0
        same = inc(old, delta.limit(0))
        assert measures.diff_partitions(old.assign, same.assign, old.key).count() == 0


@pytest.mark.parametrize("mode", ["off", "all", "threshold", "fraction", "best_other"])
def test_modes_of_the_vertex_filter_keep_the_store_right(small, mode):
    base, delta = small
    old = edgecut.greedy_growth(base, 4, select_frac=0.3)
    new = Incrementalizer(edgecut.GreedyGrowth(2, 0.3), mode=mode).step(old, delta)
    after = updates.apply_updates(base, delta)
    check(new, after)
    want = edgecut.growth_scores(after, new.assign)
    assert new.store.read("scores").exceptAll(want).count() == 0 and want.exceptAll(new.store.read("scores")).count() == 0


@pytest.mark.parametrize("split", rebalance.SPLITS)
def test_splits_cancel_just_enough(small, split):
    base, delta = small
    old = vertexcut.neighbor_expansion(base, 4, 0, select_frac=0.3)
    less = delta.where("op = 'delete'")
    new = vertexcut.inc_neighbor_expansion(old, less, split=split)
    check(new, updates.apply_updates(base, less))


def test_hash_split_ignores_buckets(small):
    base, _ = small
    parts = vertexcut.hash_edges(base, 4)
    gone = rebalance.pick_by_hash(parts, "edges", 4, 100)
    sizes = {r["part"]: r["size"] for r in measures.sizes(parts, 4).collect()}
    assert {r["part"]: r["n"] for r in gone.groupBy("part").agg(F.count("*").alias("n")).collect()} == {p: n - 100 for p, n in sizes.items() if n > 100}


def test_store_compacts_reopens_and_branches(spark, small):
    base, delta = small
    old = at_rest(edgecut.greedy_growth(base, 4, select_frac=0.3), buckets=8)
    rows = [delta.where(F.col("seq") % 5 == i) for i in range(5)]
    state = old
    for batch in rows:
        state = edgecut.inc_greedy_growth(state, batch)
    tight = state.store.compact(2)
    assert tight.floors and tight.version == state.store.version + 1
    for a, b in ((tight.read("scores"), state.store.read("scores")), (tight.read("nodes"), state.assign), (tight.edges(), state.edges)):
        assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    assert {r["part"]: r["cnt"] for r in tight.stats().groupBy("part").agg(F.sum("cnt").alias("cnt")).collect()} == tight.size
    again = Store.open(spark, tight.root)
    assert again.version == tight.version and again.size == tight.size and again.floors == tight.floors
    # Two batches from one version do not meet.
    x, y = edgecut.inc_greedy_growth(old, rows[0]), edgecut.inc_greedy_growth(old, rows[1])
    check(x, updates.apply_updates(base, rows[0]))
    check(y, updates.apply_updates(base, rows[1]))
    assert Store.open(spark, tight.root, 0).edges().exceptAll(base).count() == 0


def test_reads_follow_the_change(small):
    """A batch of one update reads the buckets of its ends, not the graph."""
    base, delta = small
    for batch, inc in ((vertexcut.neighbor_expansion, vertexcut.inc_neighbor_expansion), (edgecut.greedy_growth, edgecut.inc_greedy_growth)):
        old = at_rest(batch(base, 4, select_frac=0.3), buckets=64)
        one = inc(old, delta.orderBy("seq").limit(1)).account
        all_ = inc(old, delta).account
        assert one["read"] * 3 < all_["read"] and one["written"] * 3 < all_["written"]


def test_batches_place_all_and_case_rules_too(small):
    base, _ = small
    check(onepass.stream_edge(base, 4, mode="batches", batches=4), base)
    check(onepass.stream_edge_cases(base, 4, mode="batches", batches=4), base)
    check(onepass.stream_vertex(base, 4, mode="batches", batches=4), base)
    check(onepass.stream_edge_cases(base, 4), base)
    check(onepass.hybrid_stream(base, 4, degree_cut=8), base)


def test_bisection_is_the_same_in_rounds(small):
    base, _ = small
    a, b = edgecut.greedy_bisect(base), edgecut.greedy_bisect(base, local_edges=0)
    assert a.assign.exceptAll(b.assign).count() == 0
    check(a, base)


def test_elimination_tree(spark, small):
    """The merged forest is that of all links at once; the partition is whole and balanced; the control places all."""
    import pandas as pd

    base, delta = small
    links = [(1, 5), (2, 5), (1, 3), (4, 6), (3, 6), (2, 4), (5, 7)]
    whole = next(outside.partial_forest(iter([pd.DataFrame(links, columns=["low", "high"])])))
    got = outside.elimination_forest(spark.createDataFrame(links, "low long, high long")).collect()
    assert {tuple(r) for r in got} == {tuple(r) for r in whole.itertuples(index=False)}
    assert {tuple(r) for r in whole.itertuples(index=False)} == {(1, 3), (3, 5), (2, 4), (4, 5), (5, 6), (6, 7)}
    check(outside.elimination_tree_edges(base, 4), base)
    old = vertexcut.neighbor_expansion(base, 4, select_frac=0.3)
    new = outside.inc_hash(old, delta)
    assert measures.migration(old.assign, new.assign, ["u", "v"]).first()["moved"] == 0 and new.assign.count() == updates.apply_updates(base, delta).count()


def test_random_pairs_are_new_edges(small):
    base, _ = small
    got = updates.random_pairs(base, 40)
    assert got.count() == 40 and got.join(base, ["u", "v"]).count() == 0 and got.where("u >= v").count() == 0


def test_conflicting_updates(spark):
    g = spark.createDataFrame([(1, 2), (2, 3)], "u long, v long")
    d = spark.createDataFrame([(1, "insert", 3, 1), (2, "delete", 1, 3), (3, "delete", 1, 2), (4, "insert", 2, 2), (5, "delete", 8, 9), (6, "insert", 2, 3)], "seq long, op string, u long, v long")
    assert {tuple(r) for r in updates.apply_updates(g, d).collect()} == {(2, 3)}
    assert {tuple(r) for r in updates.effective(g, d).collect()} == {(1, 2, "delete")}


def test_change_roundtrip(small):
    base, delta = small
    a, b = vertexcut.hash_edges(base, 4), vertexcut.hash_edges(updates.apply_updates(base, delta), 4, 7)
    got = measures.apply_changes(a, measures.diff_partitions(a, b, ["u", "v"]), ["u", "v"])
    assert got.exceptAll(b).count() == 0 and b.exceptAll(got).count() == 0


def test_rebalance_only(spark):
    v = spark.range(100).select(F.col("id").alias("v"), F.when(F.col("id") < 70, 1).otherwise((F.col("id") % 3 + 2)).cast("int").alias("part"))
    out = rebalance.rebalance_only(v, "vertices", 4, 0)
    assert measures.balance(out, 4, 0).first()["balanced"] and out.count() == 100


def test_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(100, 101), (7, 7), (200, 200)], "a long, b long")
    got = dict(connected_components(links).collect())
    assert all(got[i] == 0 for i in range(31)) and got[101] == 100 and got[200] == 200
    assert connected_components(links.limit(0)).count() == 0


def test_state_sizes_with_an_empty_part(spark):
    e = spark.createDataFrame([(1, 2)], "u long, v long")
    st = PartitionState("edges", e, e.withColumn("part", F.lit(2)), 3, 0)
    assert st.sizes() == {1: 0, 2: 1, 3: 0}
