"""Costs and qualities of partitions, as one-row or one-row-a-part DataFrames of whole numbers (ratios in ppm)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import PPM, capacity
from partflow.operators.updates import arcs, vertices


def ppm(part: Column, of: Column) -> Column:
    return F.when(of > 0, F.floor(part * PPM / of)).otherwise(0).cast("long")


def _exact(part: str, of: str) -> Column:
    """part * 1,000,000 div of, in whole numbers."""
    return F.expr(f"CASE WHEN {of} > 0 THEN ({part} * {PPM}) div {of} ELSE 0 END")


def ends(edges: DataFrame, vpart: DataFrame) -> DataFrame:
    """u, v, pu, pv of each edge."""
    p = vpart.select("v", "part")
    return edges.select("u", "v").join(p.withColumnRenamed("v", "u").withColumnRenamed("part", "pu"), "u").join(p.withColumnRenamed("part", "pv"), "v").select("u", "v", "pu", "pv")


def edge_cut(edges: DataFrame, vpart: DataFrame) -> DataFrame:
    """edges, cut, cut_ppm."""
    return ends(edges, vpart).agg(F.count("*").alias("edges"), F.count_if(F.col("pu") != F.col("pv")).alias("cut")).withColumn("cut_ppm", _exact("cut", "edges"))


def cover(epart: DataFrame) -> DataFrame:
    """(v, part, cnt): parts that hold edges of a vertex, and how many."""
    return epart.where("part IS NOT NULL").select(F.explode(F.array("u", "v")).alias("v"), "part").groupBy("v", "part").agg(F.count("*").alias("cnt"))


def replicas(epart: DataFrame) -> DataFrame:
    """vertices, replicas (copies beyond the first) and their ratio."""
    by = cover(epart).groupBy("v").agg(F.count("*").alias("n"))
    return by.agg(F.count("*").alias("vertices"), F.sum(F.col("n") - 1).alias("replicas")).withColumn("replicas", F.coalesce("replicas", F.lit(0))).withColumn("replica_ppm", _exact("replicas", "vertices"))


def replica_histogram(epart: DataFrame) -> DataFrame:
    return cover(epart).groupBy("v").agg(F.count("*").alias("parts")).groupBy("parts").agg(F.count("*").alias("vertices"))


def sizes(assign: DataFrame, k: int) -> DataFrame:
    """(part, size) of every part, empty ones too."""
    every = assign.sparkSession.range(1, k + 1).select(F.col("id").cast("int").alias("part"))
    held = assign.where("part IS NOT NULL").groupBy(F.col("part").cast("int").alias("part")).agg(F.count("*").alias("size"))
    return every.join(held, "part", "left").select("part", F.coalesce("size", F.lit(0)).alias("size"))


def balance(assign: DataFrame, k: int, eps_ppm: int) -> DataFrame:
    """One row: elements, capacity, largest and smallest part, the verdict, and the least slack that holds (ppm)."""
    total = F.sum("size")
    out = sizes(assign, k).agg(total.alias("elements"), F.max("size").alias("largest"), F.min("size").alias("smallest"))
    cap = F.expr(f"(elements * {PPM + eps_ppm} + {k * PPM - 1}) div {k * PPM}")
    slack = F.expr(f"CASE WHEN elements > 0 THEN greatest(0, (largest * {k} * {PPM} + elements - 1) div elements - {PPM}) ELSE 0 END")
    return out.select("elements", cap.alias("cap"), "largest", "smallest", (F.col("largest") <= cap).alias("balanced"), slack.alias("least_slack_ppm"))


def part_sizes(assign: DataFrame, k: int, eps_ppm: int) -> DataFrame:
    """(part, size, cap, over) by part."""
    n = assign.where("part IS NOT NULL").count()
    cap = capacity(n, k, eps_ppm)
    return sizes(assign, k).select("part", "size", F.lit(cap).cast("long").alias("cap"), (F.col("size") > cap).alias("over"))


def migration(old: DataFrame, new: DataFrame, key: list[str]) -> DataFrame:
    """Elements in both partitions, those whose part changed, and their share."""
    both = old.select(*key, F.col("part").alias("p")).join(new.select(*key, F.col("part").alias("q")), key)
    return both.agg(F.count("*").alias("common"), F.count_if(F.col("p") != F.col("q")).alias("moved")).withColumn("moved_ppm", _exact("moved", "common"))


def diff_partitions(old: DataFrame, new: DataFrame, key: list[str]) -> DataFrame:
    """(key, old_part, new_part) of what is reassigned; a null old part is a new element, a null new part a deleted one."""
    both = old.select(*key, F.col("part").alias("old_part")).join(new.select(*key, F.col("part").alias("new_part")), key, "full")
    return both.where(~F.col("old_part").eqNullSafe(F.col("new_part")))


def apply_changes(assign: DataFrame, change: DataFrame, key: list[str]) -> DataFrame:
    kept = assign.select(*key, "part").join(change, key, "left_anti")
    return kept.unionByName(change.where("new_part IS NOT NULL").select(*key, F.col("new_part").alias("part")))


def changed(delta: DataFrame, change: DataFrame) -> DataFrame:
    """Unit updates, changes of assignment, and their sum."""
    return delta.agg(F.count("*").alias("updates")).crossJoin(change.agg(F.count("*").alias("changes"))).withColumn("changed", F.col("updates") + F.col("changes"))


def reuse(old: DataFrame, new: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices that keep their part, and edges both ends of which do."""
    kept = old.select("v", F.col("part").alias("p")).join(new.select("v", F.col("part").alias("q")), "v").where("p = q").select("v")
    covered = edges.join(kept.withColumnRenamed("v", "u"), "u", "left_semi").join(kept, "v", "left_semi")
    n = new.agg(F.count("*").alias("vertices")).crossJoin(kept.agg(F.count("*").alias("kept"))).crossJoin(edges.agg(F.count("*").alias("edges"))).crossJoin(covered.agg(F.count("*").alias("covered")))
    return n.select("vertices", "kept", _exact("kept", "vertices").alias("kept_ppm"), "edges", "covered", _exact("covered", "edges").alias("covered_ppm"))


def certificate(edges: DataFrame, vpart: DataFrame, change: DataFrame, k: int, eps_ppm: int, cut_bound: int, move_bound: int) -> DataFrame:
    """The three tests of a claimed solution."""
    return balance(vpart, k, eps_ppm).select("balanced").crossJoin(edge_cut(edges, vpart).select((F.col("cut") <= cut_bound).alias("cut_within"))).crossJoin(change.agg((F.count("*") <= move_bound).alias("moves_within")))


def work_skew(edges: DataFrame, vpart: DataFrame, k: int) -> DataFrame:
    """Largest and total work (arcs to follow) of a part: what the slowest processor does against the mean."""
    work = arcs(edges).join(vpart.select(F.col("v").alias("src"), "part"), "src").groupBy("part").agg(F.count("*").alias("work"))
    return work.agg(F.max("work").alias("most"), F.sum("work").alias("total")).select("most", "total", F.expr(f"(most * {k} * {PPM}) div total").alias("skew_ppm"))


def degree_histogram(edges: DataFrame) -> DataFrame:
    return arcs(edges).groupBy("src").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("vertices"))


def profile(edges: DataFrame) -> DataFrame:
    by = arcs(edges).groupBy("src").agg(F.count("*").alias("d"))
    return by.agg(F.count("*").alias("vertices"), F.expr("sum(d) div 2").alias("edges"), F.max("d").alias("max_degree"), F.count_if(F.col("d") == 1).alias("leaves"))


def components(edges: DataFrame) -> DataFrame:
    """components, and the vertices of the largest."""
    from partflow.operators.components import connected_components

    by = connected_components(edges.select(F.col("u").alias("a"), F.col("v").alias("b"))).groupBy("component").agg(F.count("*").alias("n"))
    return by.agg(F.count("*").alias("components"), F.max("n").alias("largest"))


def diameter(edges: DataFrame, start: int) -> int:
    """A lower bound by two sweeps: the depth seen from the vertex that a breadth-first search from ``start`` reaches last."""
    from partflow.operators.edgecut import bfs_levels

    far = bfs_levels(edges, edges.sparkSession.createDataFrame([(start,)], "v long")).orderBy(F.desc("level"), "v").limit(1)
    return bfs_levels(edges, far.select("v")).agg(F.max("level")).first()[0]


def superstep_skew(edges: DataFrame, vpart: DataFrame, levels: DataFrame, k: int) -> DataFrame:
    """(level, most, total, skew_ppm): work of a breadth-first search by superstep, arcs followed in the busiest part and in all."""
    at = arcs(edges).join(levels.select(F.col("v").alias("src"), "level"), "src").join(vpart.select(F.col("v").alias("src"), "part"), "src")
    work = at.groupBy("level", "part").agg(F.count("*").alias("work")).groupBy("level").agg(F.max("work").alias("most"), F.sum("work").alias("total"))
    return work.select(F.col("level").cast("long").alias("level"), "most", "total", F.expr(f"(most * {k} * {PPM}) div total").alias("skew_ppm"))


def expansion_bound(log: tuple, n_vertices: int, k: int) -> tuple[bool, bool]:
    """Whether in every round the potential (free edges and covers) rises by no more than the vertices drawn at random, and
    whether those are at most the vertices and the parts in all."""
    steps = all(r["fresh"] - r["assigned"] <= r["restarts"] for r in log)
    return steps, sum(r["restarts"] for r in log) <= n_vertices + k


def cut_bound_vertices(edges: DataFrame, vpart: DataFrame) -> DataFrame:
    """Edge-cut bound from the search starts: every other vertex keeps an edge inside its part. ``vpart`` has is_start."""
    inner = ends(edges, vpart).where("pu = pv")
    supported = vertices(inner)
    odd = vpart.where("NOT is_start").join(supported, "v", "left_anti")
    cut = edge_cut(edges, vpart)
    n = vpart.agg(F.count("*").alias("n"), F.count_if("is_start").alias("starts"))
    return cut.crossJoin(n).crossJoin(odd.agg(F.count("*").alias("unsupported"))).select("edges", "cut", "starts", "unsupported", (F.col("cut") <= F.col("edges") - (F.col("n") - F.col("starts") - F.col("unsupported")) / 2).alias("within"))


def comm_edgecut(edges: DataFrame, vpart: DataFrame, active: DataFrame | None = None) -> DataFrame:
    """Messages of one superstep under an edge-cut partition: distinct (source, remote part), and cut arcs without combining."""
    links = arcs(edges)
    if active is not None:
        links = links.join(active.select(F.col("v").alias("src")), "src", "left_semi")
    p = vpart.select("v", "part")
    ended = links.join(p.select(F.col("v").alias("src"), F.col("part").alias("ps")), "src").join(p.select(F.col("v").alias("dst"), F.col("part").alias("pd")), "dst").where("ps <> pd")
    return ended.agg(F.countDistinct("src", "pd").alias("messages"), F.count("*").alias("uncombined")).withColumn("bytes", F.col("messages") * 16)


def comm_vertexcut(epart: DataFrame, active: DataFrame | None = None) -> DataFrame:
    """Messages of one superstep under a vertex-cut partition: gather and scatter between a vertex's copies."""
    by = cover(epart).groupBy("v").agg(F.count("*").alias("n"))
    if active is not None:
        by = by.join(active.select("v"), "v", "left_semi")
    return by.agg(F.coalesce(F.sum(2 * (F.col("n") - 1)), F.lit(0)).alias("messages")).withColumn("bytes", F.col("messages") * 16)
