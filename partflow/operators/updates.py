"""Batches of unit updates: applying them, generating them, dating them, routing them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import edge_mix, mix
from partflow.plans.ordering import least, ranked
from partflow.storage import Workspace


def net(delta: DataFrame) -> DataFrame:
    """(u, v, op): what a batch leaves of each edge, the last update deciding. Loops and null ends go."""
    ends = delta.where("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "op", "seq")
    return ends.groupBy("u", "v").agg(F.max_by("op", "seq").alias("op"))


def effective(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """(u, v, op) of the updates that change the graph: deletions of present edges, insertions of absent ones."""
    last = net(delta)
    present = edges.select("u", "v")
    return last.where("op = 'delete'").join(present, ["u", "v"], "left_semi").unionByName(last.where("op = 'insert'").join(present, ["u", "v"], "left_anti"))


def apply_updates(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """The edges after a batch; a vertex exists while it has an edge."""
    last = net(delta)
    kept = edges.select("u", "v").join(last.where("op = 'delete'"), ["u", "v"], "left_anti")
    return kept.unionByName(last.where("op = 'insert'").select("u", "v")).distinct()


def update_summary(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """One row: edges and vertices before and after, updates that count, and those that do not."""
    after = apply_updates(edges, delta)
    count = lambda df, name: df.agg(F.count("*").alias(name))
    eff = effective(edges, delta).agg(F.count_if(F.col("op") == "insert").alias("inserted"), F.count_if(F.col("op") == "delete").alias("deleted"))
    out = count(edges, "edges_before").crossJoin(count(after, "edges_after")).crossJoin(count(vertices(edges), "vertices_before")).crossJoin(count(vertices(after), "vertices_after")).crossJoin(eff).crossJoin(count(delta, "updates"))  # single rows
    return out.withColumn("no_ops", F.col("updates") - F.col("inserted") - F.col("deleted"))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("v")).distinct()


def arcs(edges: DataFrame) -> DataFrame:
    """(src, dst) both ways."""
    return edges.select(F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))).alias("x")).select("x.src", "x.dst")


def touched(delta: DataFrame) -> DataFrame:
    return vertices(delta)


def arcs_of(edges: DataFrame, some: DataFrame) -> DataFrame:
    """(src, dst) of the given vertices (v) only."""
    return arcs(edges).join(some.select(F.col("v").alias("src")), "src", "left_semi")


def random_updates(edges: DataFrame, percent: int, mix_of: str = "both", seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """(base graph, delta) for an update share of ``percent`` of the edges.

    Deletions are the edges of least hash; insertions are held out of the base graph by another seed, so that the
    degree law stays. ``mix_of``: both (half and half), insert or delete.
    """
    total = edges.count() * percent // 100
    n_delete = {"both": total // 2, "insert": 0, "delete": total}[mix_of]
    n_insert = {"both": total // 2, "insert": total, "delete": 0}[mix_of]
    ws = Workspace(edges.sparkSession, "updates")
    first = lambda df, n, number: least(df.select("u", "v"), n, edge_mix(seed=number), ["u", "v"])
    deletes = ws.keep(first(edges, n_delete, seed), "deletes", free=False)
    inserts = first(edges.join(deletes, ["u", "v"], "left_anti"), n_insert, seed + 1)
    rows = ws.keep(deletes.withColumn("op", F.lit("delete")).unionByName(inserts.withColumn("op", F.lit("insert"))), "rows", free=False)
    placed = ranked(ws, rows.withColumn("h", edge_mix(seed=seed + 2)), [F.col("h"), F.col("u"), F.col("v")], "seq", "placed")
    base = edges.select("u", "v").join(rows.where("op = 'insert'"), ["u", "v"], "left_anti")
    return base, placed.select((F.col("seq") + 1).alias("seq"), "op", "u", "v")


def random_pairs(edges: DataFrame, n: int, seed: int = 42) -> DataFrame:
    """Insertions between hash-drawn vertices that have no edge yet."""
    ws = Workspace(edges.sparkSession, "pairs")
    names = ranked(ws, vertices(edges), [F.col("v")], "place", "names")
    total = names.count()
    draw = edges.sparkSession.range(2 * n).select((mix("id", seed) % total).alias("x"), (mix("id", seed + 1) % total).alias("y"))
    pairs = draw.join(names.select(F.col("place").alias("x"), F.col("v").alias("a")), "x").join(names.select(F.col("place").alias("y"), F.col("v").alias("b")), "y")
    fresh = pairs.where("a <> b").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct().join(edges, ["u", "v"], "left_anti")
    fresh = ws.keep(fresh, "fresh", free=False)
    return least(fresh, n, edge_mix(seed=seed), ["u", "v"]).select(edge_mix(seed=seed + 2).alias("seq"), F.lit("insert").alias("op"), "u", "v")


def session_windows(dated: DataFrame, start: str, days: int = 3, windows: int = 10, idle_days: int = 10) -> DataFrame:
    """(window, op, u, v): first meetings insert an edge, ``idle_days`` without another delete it."""
    at = lambda c: F.floor((F.unix_seconds(F.col(c).cast("timestamp")) - F.unix_seconds(F.to_timestamp(F.lit(start)))) / (86_400 * days)).cast("int")
    idle = F.col("last_ts") + F.make_dt_interval(F.lit(idle_days))
    born = dated.select(at("first_ts").alias("window"), F.lit("insert").alias("op"), "u", "v")
    gone = dated.withColumn("end", idle).select(at("end").alias("window"), F.lit("delete").alias("op"), "u", "v")
    return born.unionByName(gone).where(F.col("window").between(0, windows - 1))


def route(delta: DataFrame, cover: DataFrame, buckets: int) -> DataFrame:
    """(u, v, op, bkt): an update goes to one bucket that knows an old end of it, the lower if both are known."""
    known = cover.select("v").distinct()
    ends = net(delta)
    old = known.select(F.col("v").alias("u"), F.lit(True).alias("u_old"))
    both = ends.join(old, "u", "left").join(known.withColumn("v_old", F.lit(True)), "v", "left")
    bucket = lambda c: mix(c, 0) % buckets
    return both.select("u", "v", "op", F.when(F.col("u_old") & F.col("v_old"), F.least(bucket("u"), bucket("v"))).when(F.col("u_old"), bucket("u")).when(F.col("v_old"), bucket("v")).otherwise(F.least(bucket("u"), bucket("v"))).alias("bkt"))
