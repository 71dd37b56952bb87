"""Refinement of repartitioners in one task against its steps as jobs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from partflow.operators.repartition import Refiner, multilevel, multilevel_repartition
from partflow.plans.state import PartitionState


def graph(spark, weighted: bool):
    """Links both ways, vertices in parts of which the first is too heavy, and homes of most."""
    rng = np.random.default_rng(5)
    ends = np.unique(np.sort(rng.integers(0, 90, (400, 2)), axis=1), axis=0)
    loads = rng.integers(1, 5, len(ends)) if weighted else np.ones(len(ends), np.int64)
    once = [(int(a), int(b), int(w)) for (a, b), w in zip(ends, loads, strict=True) if a != b]
    links = spark.createDataFrame(once + [(b, a, w) for a, b, w in once], "src long, dst long, w long")
    part = np.where(rng.random(90) < 0.4, 1, rng.integers(1, 5, 90))
    nodes = spark.createDataFrame([(i, int(part[i]), int(rng.integers(1, 4)) if weighted else 1) for i in range(90)], "v long, part int, weight long")
    return links, nodes, spark.createDataFrame([(i, int(rng.integers(1, 5))) for i in range(70)], "v long, home int")


@pytest.mark.parametrize("weighted", [False, True])
def test_one_task_refines_as_jobs_do(spark, weighted):
    links, nodes, homes = graph(spark, weighted)
    total = nodes.agg(F.sum("weight")).first()[0]
    options = (links, nodes, 4, total * 110 // 400, total * 90 // 400, homes if weighted else None, int(weighted))
    one, many = (Refiner(*options, local_edges=n).run(1) for n in (10_000, 0))
    got = sorted(map(tuple, one.collect()))
    assert got == sorted(map(tuple, many.collect()))
    assert got != sorted(map(tuple, nodes.collect()))


def test_refining_millions_is_one_task(spark, monkeypatch):
    links, nodes, _ = graph(spark, False)
    refiner = Refiner(links, nodes, 4, 25, 20)
    refiner.n = 7_000_000
    monkeypatch.setattr(Refiner, "half_step", lambda *_: pytest.fail("half-steps as jobs"))
    sizes = {r["part"]: r["count"] for r in refiner.run(4).groupBy("part").count().collect()}
    assert sum(sizes.values()) == 90 and max(sizes.values()) <= 25


def path_state(spark):
    """A ring with chords, and halves of it."""
    edges = spark.createDataFrame([(i, (i + d) % 120) if i + d < 120 else ((i + d) % 120, i) for i in range(120) for d in (1, 7)], "u long, v long")
    return edges, spark.createDataFrame([(i, 1 + i // 60, False) for i in range(120)], "v long, part int, is_start boolean")


def test_multilevel_repartition_refines_in_one_task(spark, monkeypatch):
    monkeypatch.setattr(Refiner, "half_step", lambda *_: pytest.fail("half-steps as jobs"))
    edges, halves = path_state(spark)
    delta = spark.createDataFrame([(1, "delete", 0, 1), (2, "insert", 3, 200)], "seq long, op string, u long, v long")
    got = multilevel_repartition(PartitionState("vertices", edges, halves, 2, 100_000), delta)
    sizes = got.sizes()
    assert sum(sizes.values()) == 121 and max(sizes.values()) <= got.cap()


def test_multilevel_refines_in_one_task(spark, monkeypatch):
    monkeypatch.setattr(Refiner, "half_step", lambda *_: pytest.fail("half-steps as jobs"))
    got = multilevel(path_state(spark)[0], 2)
    sizes = got.sizes()
    assert sum(sizes.values()) == 120 and max(sizes.values()) <= got.cap()
