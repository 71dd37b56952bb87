"""No loop of rounds returns before its work is done."""

import inspect

import numpy as np
import pytest

from partflow.operators import apps, edgecut, vertexcut
from partflow.plans import local
from partflow.plans.state import IterativePartitioner


def test_no_bound_by_default():
    for run in (IterativePartitioner.run, edgecut.GreedyGrowth.run, vertexcut.NeighborExpansion.run, edgecut.bfs_levels, apps.sssp, apps.wcc, local.expansion_rounds, local.growth_rounds):
        assert inspect.signature(run).parameters["max_rounds"].default is None


def test_a_bound_that_leaves_work_raises(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(12)], "u long, v long")
    one = spark.createDataFrame([(0,)], "v long")
    u, v = np.arange(12), np.arange(1, 13)
    empty = np.zeros(0, np.int64)
    runs = [
        lambda: edgecut.GreedyGrowth(1, local_edges=0).run(edgecut.whole_vertices(path, 2, 0), max_rounds=1),
        lambda: edgecut.GreedyGrowth(1).run(edgecut.whole_vertices(path, 2, 0), max_rounds=1),
        lambda: vertexcut.NeighborExpansion(1, local_edges=0).run(vertexcut.whole_edges(path, 2, 0), max_rounds=1),
        lambda: vertexcut.NeighborExpansion(1).run(vertexcut.whole_edges(path, 2, 0), max_rounds=1),
        lambda: edgecut.bfs_levels(path, one, max_rounds=1),
        lambda: apps.sssp(path, 0, max_rounds=1),
        lambda: apps.wcc(path, max_rounds=1),
        lambda: local.expansion_rounds(u, v, empty, empty, 2, 7, {1: 0, 2: 0}, None, 1, 0.0, 42, True, False, max_rounds=1),
        lambda: local.growth_rounds(np.arange(13), (empty, empty, empty), np.concatenate([u, v]), np.concatenate([v, u]), 2, 7, {1: 0, 2: 0}, None, 1, 0.0, 42, max_rounds=1),
    ]
    for run in runs:
        with pytest.raises(Exception, match="work is left"):
            run()
