"""Tables in the folder that driver and executors share."""

from __future__ import annotations

import gc
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from pathlib import Path

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where it is unset, a local master (tests) gets a temporary one; a cluster has none that all its machines see, so it fails.
    """
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        place = f"file://{tempfile.mkdtemp(prefix='partflow-')}"
        spark.conf.set("spark.checkpoint.dir", place)
        spark.sparkContext.setCheckpointDir(place)
    return place.rstrip("/")


def ship(spark: SparkSession) -> None:
    """Sends this package to the Python workers, once for each context; they may not have it on their path."""
    context = spark.sparkContext
    if getattr(context, "_partflow_sent", False):
        return
    here = Path(__file__).parent
    archive = Path(tempfile.mkdtemp(prefix="partflow-")) / "partflow.zip"
    with zipfile.ZipFile(archive, "w") as out:
        for file in sorted(here.rglob("*.py")):
            out.write(file, file.relative_to(here.parent))
    context.addPyFile(str(archive))
    context._partflow_sent = True


#: Graphs of at most so many edges are run side by side: a task that holds one takes some 250 MB at 3.5 million edges.
SIDE_EDGES = 5_000_000
#: Runs side by side.
AT_ONCE = 4


def side_by_side(spark: SparkSession, makes: list[Callable], edges: int) -> list:
    """What each of ``makes`` gives, in their order. On graphs of at most ``SIDE_EDGES`` edges, some run at the same time.

    Runs that each wait for one task, or for the driver, then share the cores. They must not depend on each other.
    """
    if edges > SIDE_EDGES or len(makes) < 2:
        return [make() for make in makes]
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return [x.result() for x in [pool.submit(inheritable_thread_target(spark)(make)) for make in makes]]


class Workspace:
    """Tables written to the shared folder. They cut lineage and survive lost executors, unlike a local checkpoint."""

    def __init__(self, spark: SparkSession, name: str) -> None:
        ship(spark)
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str, partition_by: list[str] | None = None, free: bool = True, compact: bool = False, merge: bool = False) -> DataFrame:
        """``df``, written once and read back. With ``free``, shuffle files of what made it can go at once.

        ``compact`` is for tables of short rows: they are dealt to as many files as the cluster has cores. ``merge`` is for
        those that come out of a shuffle: its tasks are merged to one a core, without another shuffle.
        """
        schema = df.schema
        if compact:
            df = df.repartition(self.spark.sparkContext.defaultParallelism)
        elif merge:
            df = df.coalesce(self.spark.sparkContext.defaultParallelism)
        df.write.parquet(self.path(name), mode="overwrite", compression="zstd", partitionBy=partition_by)
        del df
        if free:
            gc.collect()
            self.spark._jvm.System.gc()
        return self.spark.read.schema(schema).parquet(self.path(name))

    def counted(self, df: DataFrame, name: str) -> tuple[DataFrame, int]:
        """``df`` written and read back, and its rows, counted as they are written."""
        seen = Observation()
        out = self.keep(df.observe(seen, F.count(F.lit(1)).alias("n")), name, free=False)
        n = observed(seen)
        return out, out.count() if n is None else n

    def tallied(self, df: DataFrame, name: str, column: str, values: list) -> tuple[DataFrame, int, dict]:
        """``df`` written and read back, its rows, and how many have each of ``values`` (a row a part) in a column, counted as they are written."""
        seen = Observation()
        each = [F.count_if(F.col(column) == v).alias(f"v{i}") for i, v in enumerate(values)]
        out = self.keep(df.observe(seen, F.count(F.lit(1)).alias("n"), *each), name, free=False)
        n = observed(seen)
        got = seen.get if n is not None else out.agg(F.count(F.lit(1)).alias("n"), *each).first().asDict()
        return out, int(got["n"]), {v: int(got[f"v{i}"]) for i, v in enumerate(values)}

    def drop(self, *names: str) -> None:
        """Deletes tables that nothing reads any more."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names:
            at = jvm.org.apache.hadoop.fs.Path(self.path(name))
            at.getFileSystem(conf).delete(at, True)

    def close(self) -> None:
        """Deletes the folder."""
        self.drop("")


def observed(seen: Observation) -> int | None:
    """The count ``n`` that an observation saw; None if the optimiser found its rows empty and left it out."""
    try:
        return int(seen.get["n"])
    except (Py4JError, KeyError):
        return None


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file, written by the driver through Hadoop's file systems; it replaces one that is there."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    out = at.getFileSystem(spark._jsc.hadoopConfiguration()).create(at, True)
    out.write(bytearray(text.encode()))
    out.close()


def listed(spark: SparkSession, folder: str) -> list[str]:
    """Names in a folder of any file system that Hadoop reads; none if it is not there."""
    at = spark._jvm.org.apache.hadoop.fs.Path(folder)
    system = at.getFileSystem(spark._jsc.hadoopConfiguration())
    return sorted(s.getPath().getName() for s in system.listStatus(at)) if system.exists(at) else []
