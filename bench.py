"""Headline runs at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Loading, the old partition and its store are made before the clock starts, and measuring comes after it stops: what is timed is
the partitioner alone, a batch run on the updated graph against the increment that takes in a tenth of the edges. Each
pair is run $BENCH_REPEATS times (3 unless set) and averaged; every output is held to its balance. ``speedup`` has the ratios.
``--sweep`` prints, for update shares, kinds of updates, numbers of parts and sizes of graphs, time, cut and migration.
"""

from __future__ import annotations

import json
import os
import sys
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

FOLDER = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "3"))
QUERIES = ["hash_vertices_cut", "replica_count", "migration_ratio_e", "rebalance_pick", "pagerank_top", "wcc_stars"]
PAIRS = {"nx": "neighbor_expansion", "gg": "greedy_growth", "stream_edge": "stream_edge", "stream_vertex": "stream_vertex"}


def session() -> SparkSession:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "16g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(make: Callable, repeats: int = 1) -> tuple:
    """The last result, and the mean seconds of a run. A run ends when the assignment has been read through."""
    spent = 0.0
    for _ in range(repeats):
        began = time.time()
        state = make()
        (state if isinstance(state, DataFrame) else state.assign).write.format("noop").mode("overwrite").save()
        spent += time.time() - began
    return state, round(spent / repeats, 2)


def assert_balanced(state) -> None:
    worst, cap = max(state.sizes().values()), state.cap()
    if worst > cap:
        raise AssertionError(f"a part of {worst} elements, and room for {cap}")


def main() -> None:
    from partflow import experiments, queries
    from partflow.operators import repartition
    from partflow.plans.store import at_rest

    spark, took, speedup = session(), {}, {}
    start = queries.Start.of(spark, FOLDER)
    start.after.count()
    for name in QUERIES:
        _, took[name] = timed(lambda n=name: queries.QUERIES[n](spark, FOLDER))
    for name, method in PAIRS.items():
        run, inc = experiments.METHODS[method]
        old = at_rest(run(start.base, queries.K))
        new, took[f"inc_{name}"] = timed(lambda: inc(old, start.delta), REPEATS)  # noqa: B023
        again, took[f"{name}_batch"] = timed(lambda: run(start.after, queries.K), REPEATS)  # noqa: B023
        speedup[name] = round(took[f"{name}_batch"] / took[f"inc_{name}"], 2)
        assert_balanced(new)
        assert_balanced(again)
        if name == "gg":
            light, took["light"] = timed(lambda: repartition.light_repartition(old, start.delta))  # noqa: B023
            assert_balanced(light)
            speedup["inc_gg_over_light"] = round(took["light"] / took["inc_gg"], 2)
    # A batch that stays small while the graph does not: what an increment is for.
    few = start.ws.keep(start.delta.orderBy("seq").limit(100), "bench-few", free=False)
    for name in ("nx", "gg"):
        run, inc = experiments.METHODS[PAIRS[name]]
        old = at_rest(run(start.base, queries.K))
        _, took[f"inc_{name}_100"] = timed(lambda: inc(old, few), REPEATS)  # noqa: B023
        speedup[f"{name}_100_updates"] = round(took[f"{name}_batch"] / took[f"inc_{name}_100"], 2)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": FOLDER.rsplit("sf", 1)[-1], "speedup": speedup, "repeats": REPEATS}))


def sweep() -> None:
    """The settings of the experiments, each with the seconds of the increment and of the batch run."""
    from partflow import experiments
    from partflow.plans.store import at_rest
    from partflow.sources.graphs import graph, synthetic

    spark = session()
    grid = [("trade", 8, p, "both") for p in (10, 20, 30, 40, 50)] + [("trade", k, 10, "both") for k in (2, 4, 16, 32)] + [("basket", 8, 50, kind) for kind in ("insert", "delete")] + [("road", 8, p, "both") for p in (10, 50)]
    grid += [(f"synthetic-{x}", 8, 10, "both") for x in (1.0, 1.8, 2.6, 3.4, 4.1)]
    made: dict = {}
    for name, k, share, kind in grid:
        if name not in made:
            scale = float(name.split("-")[1]) if name.startswith("synthetic") else 0
            edges = synthetic(spark, int(50_000 * scale), int(5_000 * scale), 0.5) if scale else graph(spark, FOLDER, name)
            made[name] = experiments.Setting(spark, name, edges)
        base, delta = made[name].batch(share, kind)
        for method in experiments.PAIR:
            run, inc = experiments.METHODS[method]
            old = at_rest(run(base, k))
            new, t_inc = timed(lambda: inc(old, delta), REPEATS)  # noqa: B023
            again, t_batch = timed(lambda: run(new.edges, k), REPEATS)  # noqa: B023
            moved = lambda s: experiments.measures.migration(old.assign, s.assign, old.key).first()["moved_ppm"]  # noqa: B023, E731
            print(json.dumps({"graph": name, "edges": made[name].n, "method": method, "k": k, "share": share, "kind": kind, "inc_s": t_inc, "batch_s": t_batch, "inc_cut_ppm": experiments.cut_ppm(new), "batch_cut_ppm": experiments.cut_ppm(again), "inc_moved_ppm": moved(new), "batch_moved_ppm": moved(again), **new.account}), flush=True)


if __name__ == "__main__":
    sweep() if "--sweep" in sys.argv else main()
