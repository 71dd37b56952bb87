"""Graph applications in supersteps, with the messages that a partition costs them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.operators.components import connected_components
from partflow.operators.measures import comm_edgecut, comm_vertexcut
from partflow.operators.updates import arcs, vertices
from partflow.plans.state import PartitionState, turns
from partflow.storage import Workspace

NANO = 1_000_000_000


def _messages(state: PartitionState | None, edges: DataFrame, active: DataFrame | None) -> int:
    if state is None:
        return 0
    got = comm_vertexcut(state.assign, active) if state.kind == "edges" else comm_edgecut(edges, state.assign, active)
    return int(got.first()["messages"] or 0)


def sssp(edges: DataFrame, source: int, state: PartitionState | None = None, max_rounds: int | None = None) -> tuple[DataFrame, int]:
    """(v, dist) from ``source``, and the messages; a superstep follows the vertices improved in the last one.

    An edge counts its column ``w`` (a whole number of at least 0), or 1 if there is none.
    """
    ws = Workspace(edges.sparkSession, "sssp")
    w = F.col("w").cast("long") if "w" in edges.columns else F.lit(1).cast("long")
    both = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    links = ws.keep(edges.select(w.alias("w"), F.explode(both).alias("x")).select("x.src", "x.dst", "w"), "links", free=False)
    dist = ws.keep(edges.sparkSession.createDataFrame([(source, 0)], "v long, dist long"), "dist0", free=False)
    last, sent = dist, 0
    for number in turns(max_rounds):
        sent += _messages(state, edges, last)
        offer = links.join(last.select(F.col("v").alias("src"), "dist"), "src").groupBy(F.col("dst").alias("v")).agg(F.min(F.col("dist") + F.col("w")).alias("offer"))
        last, n = ws.counted(offer.join(dist, "v", "left").where("dist IS NULL OR offer < dist").select("v", F.col("offer").alias("dist")), f"new{number}")
        if not n:
            break
        dist = ws.keep(dist.join(last.select("v"), "v", "left_anti").unionByName(last), f"dist{number}", free=False)
    return dist, sent


def wcc(edges: DataFrame, state: PartitionState | None = None, max_rounds: int | None = None) -> tuple[DataFrame, int]:
    """(v, component) by least labels in supersteps, and the messages."""
    ws = Workspace(edges.sparkSession, "wcc")
    links = ws.keep(arcs(edges), "links", free=False)
    label = ws.keep(vertices(edges).select("v", F.col("v").alias("component")), "label0", free=False)
    active, sent = label, 0
    for number in turns(max_rounds):
        sent += _messages(state, edges, active)
        offer = links.join(active.select(F.col("v").alias("src"), "component"), "src").groupBy(F.col("dst").alias("v")).agg(F.min("component").alias("offer"))
        active, n = ws.counted(label.join(offer, "v").where("offer < component").select("v", F.col("offer").alias("component")), f"new{number}")
        if not n:
            break
        label = ws.keep(label.join(active.withColumnRenamed("component", "c"), "v", "left").select("v", F.coalesce("c", "component").alias("component")), f"label{number}", free=False)
    return label, sent


def wcc_stars(edges: DataFrame) -> DataFrame:
    """(v, component) by star contraction: few rounds whatever the diameter."""
    return connected_components(edges.select(F.col("u").alias("a"), F.col("v").alias("b"))).select(F.col("node").alias("v"), "component")


def pagerank(edges: DataFrame, iterations: int = 10, state: PartitionState | None = None) -> tuple[DataFrame, int]:
    """(v, rank) in whole billionths, so that sums do not depend on their order; damping 0.85. And the messages."""
    ws = Workspace(edges.sparkSession, "pagerank")
    links = ws.keep(arcs(edges), "links", free=False)
    degree = ws.keep(links.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d")), "degree", free=False)
    n = degree.count()
    rank = degree.select("v", "d", F.lit(NANO // max(1, n)).cast("long").alias("rank"))
    for i in range(iterations):
        share = rank.select(F.col("v").alias("src"), F.expr("rank div d").alias("share"))
        got = links.join(share, "src").groupBy(F.col("dst").alias("v")).agg(F.sum("share").alias("got"))
        rank = ws.keep(degree.join(got, "v").select("v", "d", F.expr(f"{15 * NANO // (100 * max(1, n))} + (85 * got) div 100").alias("rank")), f"rank{i}", free=False)
    return rank.select("v", "rank"), iterations * _messages(state, edges, None)


def app_report(state: PartitionState, source: int, iterations: int = 10) -> DataFrame:
    """(app, messages, bytes) of the three applications on one partition."""
    rows = [("sssp", sssp(state.edges, source, state)[1]), ("wcc", wcc(state.edges, state)[1]), ("pagerank", iterations * _messages(state, state.edges, None))]
    return state.edges.sparkSession.createDataFrame([(a, m, 16 * m) for a, m in rows], "app string, messages long, bytes long")
