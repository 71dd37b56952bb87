"""Regions of several million edges run their rounds in one task, and what is kept at hand or sliced there never shows in the result."""

from dataclasses import replace

import numpy as np
import pytest

from partflow.operators import edgecut, vertexcut
from partflow.plans import local
from partflow.plans.state import IterativePartitioner


def some_edges(n: int, m: int):
    rng = np.random.default_rng(3)
    x = rng.integers(0, n, (m, 2))
    x = np.unique(np.sort(x[x[:, 0] != x[:, 1]], axis=1), axis=0) * 16 + 3
    return rng.permutation(x).T


@pytest.fixture
def no_distributed_rounds(monkeypatch):
    def run(*args, **options):
        raise AssertionError("rounds as jobs")

    monkeypatch.setattr(IterativePartitioner, "run", run)


@pytest.mark.parametrize("one_part", [False, True])
def test_edge_growth_of_millions_is_one_task(spark, no_distributed_rounds, one_part):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)], "u long, v long")
    region = replace(vertexcut.whole_edges(edges, 2, 100_000), n=3_500_000)
    got, log = vertexcut.NeighborExpansion(1, 0.3, one_part=one_part).run(region)
    assert got.where("part > 0").distinct().count() == 40 == log.total("assigned")


def test_vertex_growth_of_millions_is_one_task(spark, no_distributed_rounds):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)], "u long, v long")
    region = replace(edgecut.whole_vertices(edges, 2, 100_000), n=7_000_000)
    got, log = edgecut.GreedyGrowth(1, 0.3).run(region)
    assert got.where("part > 0").count() == 41 == log.total("assigned")


def test_slices_do_not_show_in_edge_growth(monkeypatch):
    u, v = some_edges(200, 3000)
    empty = np.zeros(0, np.int64)
    run = lambda one: local.expansion_rounds(u, v, empty, empty, 4, len(u) // 3, dict.fromkeys(range(1, 5), 0), None, 2, 0.3, 42, True, one)
    for one in (False, True):
        want = run(one)
        with monkeypatch.context() as m:
            m.setattr(local, "CHUNK", 50)
            got = run(one)
        assert (want[0] == got[0]).all() and want[1] == got[1]


@pytest.mark.parametrize("k_select", [1, 2])
def test_requests_at_hand_do_not_show_in_vertex_growth(monkeypatch, k_select):
    u, v = some_edges(600, 3000)
    todo, empty = np.unique(np.concatenate([u, v])), np.zeros(0, np.int64)
    run = lambda: local.growth_rounds(todo, (empty,) * 3, np.concatenate([u, v]), np.concatenate([v, u]), 4, len(todo) // 3, dict.fromkeys(range(1, 5), 0), None, k_select, 0.0, 42)
    monkeypatch.setattr(local, "AT_HAND", len(todo))
    want = run()
    monkeypatch.setattr(local, "AT_HAND", k_select)
    got = run()
    assert all(np.array_equal(a, b) for a, b in zip(want, got, strict=True))
