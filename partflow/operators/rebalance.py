"""Cancelling assignments of overweight parts: how many each bucket gives up, and which.

The number of (bucket, part) statistics is buckets times parts whatever the size of the graph, so they are collected;
elements never are. Inside a bucket and part the first ones in hash order are cancelled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, edge_mix, mix


def bucket(kind: str, buckets: int) -> Column:
    return (mix("u" if kind == "edges" else "v", 0) % buckets).cast("int")


def local_stats(assign: DataFrame, kind: str, buckets: int) -> DataFrame:
    """(bkt, part, cnt): what each bucket holds of each part."""
    return assign.where("part IS NOT NULL").groupBy(bucket(kind, buckets).alias("bkt"), F.col("part").cast("int").alias("part")).agg(F.count("*").alias("cnt"))


#: How a part's surplus may be dealt to the buckets that hold some of it. Any split that adds up is a right one.
SPLITS = ("proportional", "largest", "touched")


def plan_cancellations(stats: DataFrame, k: int, cap: int, split: str = "proportional", touched: list[int] | None = None) -> DataFrame:
    """(bkt, part, r): a split of each part's surplus over its buckets. ``stats`` has buckets times parts rows at most.

    ``proportional``: by what each bucket holds, the missing units to the largest remainders. ``largest``: from as few
    buckets as possible. ``touched``: from the buckets ``touched`` first, which an increment reads anyhow, then the largest.
    """
    if split not in SPLITS:
        raise ValueError(f"split is one of {SPLITS}")
    by_part = Window.partitionBy("part")
    rows = stats.withColumn("size", F.sum("cnt").over(by_part)).withColumn("need", F.greatest(F.lit(0), F.col("size") - cap)).where("need > 0")
    if split == "proportional":
        rows = rows.withColumn("base", F.expr("need * cnt div size")).withColumn("rest", F.expr("need * cnt % size"))
        turn = F.row_number().over(by_part.orderBy(F.desc("rest"), "bkt"))
        missing = F.col("need") - F.sum("base").over(by_part)
        r = F.col("base") + F.when(turn <= missing, 1).otherwise(0)
    else:
        near = F.col("bkt").isin(touched) if split == "touched" and touched else F.lit(False)
        order = by_part.orderBy(F.desc("near"), F.desc("cnt"), "bkt").rowsBetween(Window.unboundedPreceding, -1)
        rows = rows.withColumn("near", near).withColumn("before", F.coalesce(F.sum("cnt").over(order), F.lit(0)))
        r = F.greatest(F.lit(0), F.least(F.col("cnt"), F.col("need") - F.col("before")))
    return rows.withColumn("r", r).where("r > 0").select("bkt", "part", F.col("r").cast("long").alias("r"))


def pick_by_hash(assign: DataFrame, kind: str, k: int, cap: int, seed: int = 42) -> DataFrame:
    """The elements (key, part) to reset if cancellations go by a global hash order, whatever bucket they lie in."""
    from partflow.operators.measures import sizes
    from partflow.operators.vertexcut import admit

    key = ["u", "v"] if kind == "edges" else ["v"]
    room = sizes(assign, k).select("part", (F.col("size") - cap).alias("room")).where("room > 0")
    return admit(assign.where("part IS NOT NULL").select(*key, F.col("part").cast("int").alias("part"), F.lit(0).cast("long").alias("score")), room, key, seed)


def pick_cancelled(assign: DataFrame, kind: str, plan: DataFrame, buckets: int, seed: int = 42) -> DataFrame:
    """The elements (key, part) to reset. ``plan`` has at most buckets times parts rows."""
    key = ["u", "v"] if kind == "edges" else ["v"]
    order = edge_mix(seed=seed) if kind == "edges" else mix("v", seed)
    rows = assign.select(*key, F.col("part").cast("int").alias("part"), bucket(kind, buckets).alias("bkt"), order.alias("h")).join(F.broadcast(plan), ["bkt", "part"])
    turn = F.row_number().over(Window.partitionBy("bkt", "part").orderBy("h", *key))
    return rows.withColumn("turn", turn).where("turn <= r").select(*key, "part")


def rebalance_moves(assign: DataFrame, k: int, eps_ppm: int, budget: int | None = None) -> DataFrame:
    """Moves by part that end the loop "one element from the fullest to the emptiest until balanced", and the verdict.

    Closed form: what is above the capacity leaves; receiving parts are filled from the smallest up to a water level.
    """
    rows = [(r["part"], r["size"]) for r in _sizes(assign, k)]
    cap = capacity(sum(s for _, s in rows), k, eps_ppm)
    leave = {p: max(0, s - cap) for p, s in rows}
    left, gain = sum(leave.values()), dict.fromkeys(leave, 0)
    moves = left
    room = sorted((s, p) for p, s in rows if s < cap)
    level, at = (room[0][0] if room else 0), 0
    while left and room:
        while at < len(room) and room[at][0] <= level:
            at += 1
        nxt = min(room[at][0] if at < len(room) else cap, cap)
        step = min(left // at, nxt - level)
        if step == 0:
            for s, p in sorted(room[:at], key=lambda x: x[1])[:left]:
                gain[p] += 1
            break
        for _, p in room[:at]:
            gain[p] += step
        left, level = left - step * at, level + step
    verdict = budget is None or moves <= budget
    return assign.sparkSession.createDataFrame([(p, s, leave[p], gain[p], cap, verdict) for p, s in rows], "part int, size long, leaves long, takes long, cap long, within boolean")


def _sizes(assign: DataFrame, k: int) -> list:
    from partflow.operators.measures import sizes

    return sizes(assign, k).orderBy("part").collect()  # one row a part


def rebalance_only(assign: DataFrame, kind: str, k: int, eps_ppm: int, seed: int = 42) -> DataFrame:
    """The assignment after those moves: leaving elements in hash order, matched to receiving slots by place."""
    key = ["u", "v"] if kind == "edges" else ["v"]
    plan = rebalance_moves(assign, k, eps_ppm)
    order = edge_mix(seed=seed) if kind == "edges" else mix("v", seed)
    upto = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a part
    slots = plan.withColumn("from_place", F.coalesce(F.sum("leaves").over(upto), F.lit(0))).withColumn("lo", F.coalesce(F.sum("takes").over(upto), F.lit(0)))
    turn = F.row_number().over(Window.partitionBy("part").orderBy("h", *key))
    out = assign.withColumn("h", order).join(F.broadcast(slots.select("part", "leaves", "from_place")), "part").withColumn("turn", turn).where("turn <= leaves")
    out = out.withColumn("place", F.col("from_place") + F.col("turn") - 1).select(*key, "place")
    into = slots.where("takes > 0").select(F.col("part").alias("new_part"), "lo", (F.col("lo") + F.col("takes")).alias("hi"))
    moved = out.join(F.broadcast(into), (F.col("place") >= F.col("lo")) & (F.col("place") < F.col("hi"))).select(*key, "new_part")
    return assign.join(moved, key, "left").select(*key, F.coalesce("new_part", "part").alias("part"))
