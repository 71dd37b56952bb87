"""Independent runs share the cores; a batch is made once; the first of a hash order need no task that holds them all."""

import threading

import pytest
from pyspark.sql import functions as F

from partflow import storage
from partflow.experiments import Setting
from partflow.functions.hashing import edge_mix
from partflow.plans.ordering import least
from partflow.queries import QUERIES, Start
from partflow.storage import side_by_side


def test_runs_wait_for_each_other_side_by_side(spark):
    met = threading.Barrier(2, timeout=20)

    def run(i):
        met.wait()
        return spark.range(i).count()

    assert side_by_side(spark, [lambda: run(3), lambda: run(2)], storage.SIDE_EDGES) == [3, 2]


def test_larger_graphs_run_one_after_another(spark):
    here = []
    side_by_side(spark, [lambda: here.append(threading.get_ident())] * 2, storage.SIDE_EDGES + 1)
    assert here == [threading.get_ident()] * 2


@pytest.mark.parametrize("n", [0, 1, 700, 1999, 2000, 5000])
def test_least_by_slices_is_the_order(spark, n):
    rows = spark.range(2000).select((F.col("id") % 700).alias("u"), (F.col("id") + 700).alias("v"))
    h = edge_mix(seed=5)
    want = rows.orderBy(h, "u", "v").limit(n).collect()
    got = least(rows, n, h, ["u", "v"], few=-1)
    assert sorted(got.collect()) == sorted(want)


def test_no_order_of_all_rows(spark):
    rows = spark.range(40_000).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))
    plan = least(rows, 20_000, edge_mix(), ["u", "v"])._jdf.queryExecution().optimizedPlan().toString()
    assert "GlobalLimit 20000" not in plan


def test_a_batch_is_made_once(spark):
    s = Setting(spark, "path", spark.range(100).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v")))
    assert s.batch(10) is s.batch(10)
    assert s.batch(10)[1].count() == 10


@pytest.mark.parametrize("name", ["bounded_growth", "inc_nx_stable", "inc_gg_stable"])
def test_queries_put_their_runs_side_by_side(spark, monkeypatch, name):
    from partflow import queries

    seen = []

    def noted(spark, makes, edges):
        seen.append(edges)
        return storage.side_by_side(spark, makes, edges)

    monkeypatch.setattr(queries, "side_by_side", noted)
    folder = "/root/testdata/sf0.001"
    rows = QUERIES[name](spark, folder).collect()
    assert rows and seen == [Start.of(spark, folder).n]
