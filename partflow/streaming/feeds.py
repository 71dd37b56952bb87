"""Feeds of updates as streams: continuous partitioning, lifetimes of edges, deduplication, joins, and late rows.

A feed is a folder of Parquet files (ts, op, u, v). Continuous partitioning hands every micro-batch to an incremental
step on a store; the store's version is the number of the batch, so a batch that is played again after a failure finds
its version written and does nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from partflow.operators.incremental import Incrementalizer
from partflow.plans.store import Store
from partflow.storage import Workspace, listed

FEED = "ts timestamp, seq long, op string, u long, v long"
TRIGGERS = {"now": {"availableNow": True}, "steady": {"processingTime": "10 seconds"}}


def feed(spark: SparkSession, folder: str, files: int = 1, schema: str = FEED) -> DataFrame:
    """The updates in a folder as a stream, ``files`` files a micro-batch, oldest first."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("latestFirst", False).parquet(folder)


def load_test(spark: SparkSession, rows: int) -> DataFrame:
    """A feed of made-up insertions at ``rows`` a second, from the rate source."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows).load().select(F.col("timestamp").alias("ts"), F.col("value").alias("seq"), F.lit("insert").alias("op"), (F.col("value") * 16).alias("u"), (F.col("value") * 16 + 16).alias("v"))


def write_feed(rows: DataFrame, folder: str, batches: int, column: str = "batch") -> None:
    """Writes ``rows`` (FEED and ``column``, the number of a batch from 0) as one file a batch, in order."""
    for i in range(batches):
        rows.where(F.col(column) == i).drop(column).coalesce(1).write.mode("append").parquet(folder)


def partition_stream(updates: DataFrame, store: Store, method: Incrementalizer, checkpoint: str, trigger: str = "now"):
    """Keeps the partition in ``store`` up to date with a stream of updates; returns the running query."""
    root, spark, first = store.root, store.spark, store.version

    def step(batch: DataFrame, number: int) -> None:
        # Compaction takes version numbers too, so the batches done are counted by files of their own.
        done = f"{root}/batches"
        if f"b{number}" in listed(spark, done):
            return
        now = method.step(Store.open(spark, root).state(), batch.select("seq", "op", "u", "v")).store
        spark.createDataFrame([(number, first, now.version)], "batch long, first long, version long").coalesce(1).write.mode("overwrite").parquet(f"{done}/b{number}")

    return updates.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(**TRIGGERS[trigger]).start()


def run_to_end(rows: DataFrame, ws: Workspace, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream until its source is read, and gives what it wrote: append to Parquet, update and complete to memory."""
    writer = rows.writeStream.option("checkpointLocation", ws.path(f"{name}-checkpoint")).trigger(availableNow=True).outputMode(mode)
    if mode == "append":
        writer.format("parquet").option("path", ws.path(name)).start().awaitTermination()
        return ws.spark.read.schema(rows.schema).parquet(ws.path(name))
    table = f"{name}_{ws.root.rsplit('-', 1)[-1]}"
    writer.format("memory").queryName(table).start().awaitTermination()
    return ws.spark.table(table)


def deduplicated(updates: DataFrame, delay: str = "1 day") -> DataFrame:
    """The first of repeated updates of an edge within the watermark."""
    return updates.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["op", "u", "v"])


def with_parts(updates: DataFrame, assign: DataFrame) -> DataFrame:
    """A stream–static join: updates with the parts of their ends as of now (v, part); null for new vertices."""
    part = assign.select("v", "part")
    left = updates.join(part.select(F.col("v").alias("u"), F.col("part").alias("u_part")), "u", "left")
    return left.join(part.select("v", F.col("part").alias("v_part")), "v", "left")


def lived(inserts: DataFrame, deletes: DataFrame, most: str = "INTERVAL 10 DAYS", delay: str = "1 day") -> DataFrame:
    """A stream–stream join: every insertion with the deletions of its edge that follow within ``most``."""
    a = inserts.withWatermark("ts", delay).select(F.col("u").alias("iu"), F.col("v").alias("iv"), F.col("ts").alias("born"))
    b = deletes.withWatermark("ts", delay).select(F.col("u").alias("du"), F.col("v").alias("dv"), F.col("ts").alias("died"))
    return a.join(b, F.expr(f"iu = du AND iv = dv AND died >= born AND died <= born + {most}")).select(F.col("iu").alias("u"), F.col("iv").alias("v"), "born", "died")


def by_window(updates: DataFrame, width: str = "1 day", delay: str = "1 day") -> DataFrame:
    """Updates a tumbling window, counted with a watermark."""
    return updates.withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w"), "op").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "op", "n")


def late_rows(updates: DataFrame, ws: Workspace, name: str, delay_seconds: int) -> DataFrame:
    """(batch, late, seen): rows of each micro-batch that come more than the delay after the latest one of the batches before.

    It is what a watermark of that delay would drop; here they are counted in a table of their own.
    """
    side = ws.path(name)

    def step(batch: DataFrame, number: int) -> None:
        before = ws.spark.read.parquet(side).agg(F.max("top")).first()[0] if listed(ws.spark, side) else None
        behind = F.lit(False) if before is None else F.unix_seconds("ts") < F.lit(before - delay_seconds)
        got = batch.agg(F.count_if(behind).alias("late"), F.count("*").alias("seen"), F.max(F.unix_seconds("ts")).alias("top"))
        got.withColumn("top", F.greatest("top", F.lit(before).cast("long"))).withColumn("batch", F.lit(number).cast("long")).write.mode("append").parquet(side)

    updates.writeStream.foreachBatch(step).option("checkpointLocation", f"{side}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    return ws.spark.read.parquet(side)


LIFE = "u long, v long, born timestamp, died timestamp"
_STATE = "born timestamp, last timestamp"


def lifetimes(meetings: DataFrame, idle_days: int = 1, delay: str = "2 days") -> DataFrame:
    """(u, v, born, died) of edges that meetings (ts, u, v) keep alive: ``idle_days`` without one end an edge's life.

    State is a pair of times an edge, ended by an event-time timer, so edges that nothing renews leave the store.
    """
    idle = pd.Timedelta(days=idle_days)

    def renew(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        out = []
        if state.hasTimedOut:
            born, last = state.get
            out.append((*key, born, last + idle))
            state.remove()
        else:
            born, last = state.get if state.exists else (None, None)
            times = pd.concat([f["ts"] for f in frames]).sort_values()
            for ts in times:
                if last is not None and ts >= last + idle:
                    out.append((*key, born, last + idle))
                    born = None
                born = ts if born is None else born
                last = ts
            state.update((born, last))
            end = int((last + idle).timestamp() * 1000)
            state.setTimeoutTimestamp(max(end, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["u", "v", "born", "died"]).astype({"u": "int64", "v": "int64", "born": "datetime64[ns]", "died": "datetime64[ns]"})

    return meetings.withWatermark("ts", delay).groupBy("u", "v").applyInPandasWithState(renew, LIFE, _STATE, "append", GroupStateTimeout.EventTimeTimeout)
