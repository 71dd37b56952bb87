"""Sequential neighbour expansion takes one boundary vertex at a time, and its kernel for that gives the result of the rounds."""

from types import SimpleNamespace

import numpy as np
import pytest

from partflow.functions.hashing import capacity, mix_int
from partflow.operators import vertexcut
from partflow.plans import local
from partflow.queries import EPS, K, RUNS, SEED


def some_edges(n: int, m: int, seed: int):
    rng = np.random.default_rng(seed)
    x = rng.integers(0, n, (m, 2))
    return np.unique(np.sort(x[x[:, 0] != x[:, 1]], axis=1), axis=0) * 16 + 3


def one_vertex_at_a_time(edges: list, k: int, cap: int, seed: int) -> tuple[dict, int]:
    """The part of each edge, and the vertices taken, from the definition."""
    h = lambda x: int(mix_int(np.array([x]), seed)[0])
    turn = lambda x: int(local._turn(np.array([x]))[0])
    first = lambda some: sorted(some, key=lambda e: (turn(h(h(e[0]) + e[1])), e))
    free, part, taken = set(edges), {}, 0
    for p in range(1, k + 1):
        cover, size = set(), 0
        while free and size < cap:
            taken += 1
            degree = {}
            for e in free:
                for x in e:
                    degree[x] = degree.get(x, 0) + 1
            rim = cover & set(degree)
            drawn = min(degree, key=lambda x: (int(mix_int(np.array([x]), seed + taken)[0]), x))
            at = min(rim, key=lambda x: (degree[x], turn(h(x)), x)) if rim else drawn
            one = first([e for e in free if at in e])[: cap - size]
            fresh = {x for e in one for x in e} - cover
            cover |= fresh
            near = [e for e in free - set(one) if set(e) <= cover and set(e) & fresh]
            got = [*one, *first(near)[: cap - size - len(one)]]
            part |= dict.fromkeys(got, p)
            size += len(got)
            free -= set(got)
    return part, taken


def test_the_query_s_run_takes_one_vertex_at_a_time(spark):
    edges = [tuple(map(int, e)) for e in some_edges(60, 300, 1)]
    got = RUNS["nx_seq"][1](SimpleNamespace(base=spark.createDataFrame(edges, "u long, v long")))
    want, taken = one_vertex_at_a_time(edges, K, capacity(len(edges), K, EPS), SEED)
    assert {(r["u"], r["v"]): r["part"] for r in got.assign.collect()} == want and len(got.log) == taken


def test_one_task_is_the_rounds_as_jobs(spark):
    edges = spark.createDataFrame([tuple(map(int, e)) for e in some_edges(9, 16, 2)], "u long, v long")
    one, many = (vertexcut.neighbor_expansion_seq(edges, 2, local_edges=n) for n in (local.LOCAL_EDGES, 0))
    assert sorted(one.assign.collect()) == sorted(many.assign.select(*one.assign.columns).collect()) and one.log == many.log


@pytest.mark.parametrize("seed", range(4))
def test_chunks_and_blocks_do_not_show(monkeypatch, seed):
    u, v = some_edges(300, 1500, seed).T
    near = (np.unique(u)[:9], np.arange(9) % 3 + 1) if seed % 2 else (np.zeros(0, np.int64),) * 2
    run = lambda: local.expansion_rounds(u, v, *near, 3, len(u) // 3 + 40, {1: 0, 2: 7, 3: 0}, None, 1, 0.0, 42, True, True)
    want = run()
    for name, value in (("CHUNK", 50), ("Least.LEAF", 3), ("Least.TWIG", 2)):
        monkeypatch.setattr(f"partflow.plans.local.{name}", value)
    got = run()
    assert (want[0] == got[0]).all() and want[1] == got[1]
