"""Rounds in one task read what is near their frontier, with the result of a look at all edges."""

import time

import numpy as np
import pytest

from partflow.plans import local

EMPTY = np.zeros(0, np.int64)
NO_PARTS = dict.fromkeys(range(1, 5), 0)


def grid(n: int):
    at = np.arange(n * n).reshape(n, n) * 16 + 3
    return np.concatenate([at[:, :-1].ravel(), at[:-1].ravel()]), np.concatenate([at[:, 1:].ravel(), at[1:].ravel()])


@pytest.mark.parametrize("seed", range(6))
def test_edge_growth_by_adjacency_is_that_by_all_edges(monkeypatch, seed):
    rng = np.random.default_rng(seed)
    x = rng.integers(0, 400, (1500, 2)) * 16
    u, v = np.unique(np.sort(x[x[:, 0] != x[:, 1]], axis=1), axis=0).T
    kept = (np.unique(u)[:30], np.arange(30) % 4 + 1) if seed % 2 else (EMPTY, EMPTY)
    run = lambda: local.expansion_rounds(u, v, *kept, 4, len(u) // 3, NO_PARTS, None, 1 + seed % 3, 0.3 * (seed % 2), 42, True, False)
    got = run()
    monkeypatch.setattr(local, "NEAR_EDGES", 0)
    want = run()
    assert (want[0] == got[0]).all() and want[1] == got[1]


def test_a_long_diameter_is_no_scan_a_round():
    """On a grid a round is a frontier: some thousand rounds over all edges took 25 s and more, both methods together."""
    u, v = grid(500)
    cap = int(len(u) * 0.275) + 1
    since = time.process_time()
    part, log = local.expansion_rounds(u, v, EMPTY, EMPTY, 4, cap, NO_PARTS, None, 2, 0.3, 42, True, False)
    todo = np.unique(np.concatenate([u, v]))
    parts, _, rounds = local.growth_rounds(todo, (EMPTY,) * 3, np.concatenate([u, v]), np.concatenate([v, u]), 4, int(len(todo) * 0.275) + 1, NO_PARTS, None, 2, 0.3, 42)
    assert (part > 0).all() and (parts > 0).all() and sum(r[1] for r in log) == len(u)
    assert time.process_time() - since < 12
