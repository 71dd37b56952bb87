"""Streams run to their end on the given tables, as queries that SQL checks."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.operators import edgecut, measures, updates
from partflow.operators.edgecut import GreedyGrowth
from partflow.operators.incremental import Incrementalizer
from partflow.plans.store import Store
from partflow.sources.graphs import Tables, graph, vertex
from partflow.storage import Workspace
from partflow.streaming import feeds

DAYS = "SELECT event_id, user_id, event_type, ts, CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS day FROM events"


def _events(spark: SparkSession, folder: str) -> DataFrame:
    """The events with their day, 0 to 29, and the time as one without a zone would be read."""
    ts = F.col("ts").cast("timestamp").alias("ts")
    return Tables(spark, folder).events.select(ts, "event_id", "user_id", "event_type").withColumn("day", F.datediff("ts", F.lit("2024-01-01").cast("date")))


def _clicks(spark: SparkSession, folder: str, ws: Workspace, batches: int = 3) -> DataFrame:
    """A feed of bipartite edges (user, hour slot): one file for each ten days, insertions and deletions by event type."""
    rows = _events(spark, folder).select("ts", F.col("event_id").alias("seq"), F.when(F.col("event_type") == "error", "delete").otherwise("insert").alias("op"), vertex("user_id", "user").alias("u"), (F.col("event_id") % 97 * 16 + 7).alias("v"), F.least(F.lit(batches - 1), F.floor(F.col("day") / 10)).cast("int").alias("batch"))
    feeds.write_feed(rows, ws.path("feed"), batches)
    return feeds.feed(spark, ws.path("feed"))


def continuous(spark: SparkSession, folder: str) -> DataFrame:
    """A partition kept by a stream of micro-batches against the same batches taken one after another, and played again."""
    ws = Workspace(spark, "stream")
    base, delta = updates.random_updates(graph(spark, folder, "session"), 30)
    base = ws.keep(base, "base", free=False)
    rows = ws.keep(delta.withColumn("ts", F.timestamp_seconds("seq")).withColumn("batch", (F.col("seq") % 3).cast("int")), "rows", free=False)
    feeds.write_feed(rows.select("ts", "seq", "op", "u", "v", "batch"), ws.path("feed"), 3)
    method = Incrementalizer(GreedyGrowth(2, 0.5))
    old = edgecut.greedy_growth(base, 4, select_frac=0.5)
    offline = old
    for i in range(3):
        offline = method.step(offline, rows.where(F.col("batch") == i))
    store = Store.of(old, root=ws.path("state"))
    for turn in range(2):
        # The second run has a new checkpoint, so it hands over every batch once more.
        feeds.partition_stream(feeds.feed(spark, ws.path("feed")), store, method, ws.path(f"checkpoint{turn}")).awaitTermination()
    state = Store.open(spark, ws.path("state")).state()
    differ = measures.diff_partitions(offline.assign, state.assign, ["v"]).count()
    return spark.createDataFrame([(differ, state.store.n_edges, max(state.sizes().values()) <= state.cap())], "differ long, edges long, balanced boolean")


def dedup(spark: SparkSession, folder: str) -> DataFrame:
    """Updates of an edge that repeat an earlier one within the watermark go; a watermark of 60 days keeps one of each."""
    ws = Workspace(spark, "stream")
    return feeds.run_to_end(feeds.deduplicated(_clicks(spark, folder, ws), "60 days"), ws, "out").groupBy("op").agg(F.count("*").alias("n"))


def static_join(spark: SparkSession, folder: str) -> DataFrame:
    """Streamed updates with the part of their user, counted by part."""
    ws = Workspace(spark, "stream")
    users = _events(spark, folder).select(vertex("user_id", "user").alias("v")).distinct().where("v % 32 = 4").withColumn("part", (F.col("v") % 3 + 1).cast("int"))
    got = feeds.with_parts(_clicks(spark, folder, ws), users)
    return feeds.run_to_end(got.select("u_part", "op"), ws, "out").groupBy("u_part", "op").agg(F.count("*").alias("n"))


def interval_join(spark: SparkSession, folder: str) -> DataFrame:
    """Insertions met by the deletions of their edge within two days, counted by user."""
    ws = Workspace(spark, "stream")
    _clicks(spark, folder, ws)
    side = lambda op: feeds.feed(spark, ws.path("feed")).where(F.col("op") == op)
    got = feeds.lived(side("insert"), side("delete"), "INTERVAL 2 DAYS", "30 days")
    return feeds.run_to_end(got, ws, "out").groupBy("u").agg(F.count("*").alias("n"))


def counted_windows(spark: SparkSession, folder: str) -> DataFrame:
    """Updates by day in the complete output mode."""
    ws = Workspace(spark, "stream")
    return feeds.run_to_end(feeds.by_window(_clicks(spark, folder, ws), delay="60 days"), ws, "out", "complete")


def late(spark: SparkSession, folder: str) -> DataFrame:
    """A feed whose second file is older than its first: rows a day and more behind are counted."""
    ws = Workspace(spark, "stream")
    rows = _events(spark, folder).select("ts", F.col("event_id").alias("seq"), F.lit("insert").alias("op"), vertex("user_id", "user").alias("u"), F.col("event_id").alias("v"), F.when(F.col("day") >= 20, 0).otherwise(1).alias("batch"))
    feeds.write_feed(rows, ws.path("feed"), 2)
    return feeds.late_rows(feeds.feed(spark, ws.path("feed")), ws, "late", 86_400).agg(F.sum("late").alias("late"), F.sum("seen").alias("seen"))


def alive(spark: SparkSession, folder: str) -> DataFrame:
    """Lives of users that a day without an event ends; the timer of a life ends it once the watermark passes.

    A last file of one far later event moves the watermark, so that every earlier life has ended.
    """
    ws = Workspace(spark, "stream")
    rows = _events(spark, folder).select("ts", F.col("user_id").alias("u"), F.lit(0).cast("long").alias("v"), F.floor(F.col("day") / 15).cast("int").alias("batch"))
    feeds.write_feed(rows, ws.path("feed"), 2)
    end = spark.sql("SELECT TIMESTAMP '2024-06-01 00:00:00' AS ts, CAST(-1 AS BIGINT) AS u, CAST(0 AS BIGINT) AS v, 0 AS batch")
    feeds.write_feed(end, ws.path("feed"), 1)
    feeds.write_feed(end.withColumn("ts", F.expr("ts + INTERVAL 1 DAY")), ws.path("feed"), 1)
    got = feeds.run_to_end(feeds.lifetimes(feeds.feed(spark, ws.path("feed"), schema="ts timestamp, u long, v long")), ws, "out")
    return got.where("u >= 0").groupBy("u").agg(F.count("*").alias("lives"))


_EDGES = f"WITH e AS ({DAYS}), f AS (SELECT ts, event_id, CASE WHEN event_type = 'error' THEN 'delete' ELSE 'insert' END AS op, user_id * 16 + 4 AS u, event_id % 97 * 16 + 7 AS v FROM e)"
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "stream_final_balance": continuous,
    "stream_dedup": dedup,
    "stream_static_join": static_join,
    "stream_interval_join": interval_join,
    "stream_windows": counted_windows,
    "stream_late_rows": late,
    "stream_lifetimes": alive,
}
SQL: dict[str, str] = {
    "stream_dedup": _EDGES + " SELECT op, count(DISTINCT (u, v)) AS n FROM f GROUP BY 1",
    "stream_static_join": _EDGES + " SELECT CASE WHEN u % 32 = 4 THEN CAST(u % 3 + 1 AS INTEGER) END AS u_part, op, count(*) AS n FROM f GROUP BY 1, 2",
    "stream_interval_join": _EDGES + " SELECT a.u, count(*) AS n FROM f a JOIN f b ON a.u = b.u AND a.v = b.v AND a.op = 'insert' AND b.op = 'delete' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 DAY GROUP BY 1",
    "stream_windows": _EDGES + " SELECT date_trunc('day', ts) AS start, op, count(*) AS n FROM f GROUP BY 1, 2",
    "stream_late_rows": f"WITH e AS ({DAYS}) SELECT count(*) FILTER (day < 20 AND epoch(date_trunc('second', ts)) < (SELECT max(epoch(date_trunc('second', ts))) FROM e WHERE day >= 20) - 86400) AS late, count(*) AS seen FROM e",
    "stream_lifetimes": f"WITH e AS ({DAYS}), n AS (SELECT user_id AS u, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 DAY THEN 1 ELSE 0 END AS again FROM e) SELECT u, 1 + CAST(sum(again) AS BIGINT) AS lives FROM n GROUP BY 1",
}


def _session_after() -> str:
    from partflow.queries import edges_sql

    return edges_sql("session")


SQL["stream_final_balance"] = f"WITH e AS ({_session_after()}), t AS (SELECT count(*) * 30 // 100 // 2 AS n FROM e) SELECT CAST(0 AS BIGINT) AS differ, count(*) - (SELECT n FROM t) AS edges, true AS balanced FROM e"
