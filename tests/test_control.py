"""The control experiment goes through all ten batches, and says of every one whether it left the parts balanced."""

from partflow import experiments
from partflow.operators import outside, vertexcut
from partflow.plans.state import PartitionState

FOLDER = "/root/testdata/sf0.001"


def test_ten_batches_are_absorbed_and_judged(spark, monkeypatch):
    steps, judged = [], []

    def run(edges, k):
        return PartitionState("edges", edges, vertexcut.hash_edges(edges, k), k, experiments.EPS)

    def inc(state, delta):
        steps.append(delta.groupBy("op").count().collect())
        return outside.inc_hash(state, delta)

    def balanced(state):
        judged.append(state)
        # The fourth judgement is of the control after the second batch.
        return len(judged) != 4

    monkeypatch.setitem(experiments.METHODS, "neighbor_expansion", (run, inc))
    monkeypatch.setattr(experiments, "balanced", balanced)
    got = {r["run"]: r["balanced"] for r in experiments.control(spark, FOLDER).collect()}
    assert len(steps) == 10 and all({r["op"] for r in x} == {"insert", "delete"} for x in steps) and len(judged) == 20
    assert got == {"incremental": True, "hash": False}
