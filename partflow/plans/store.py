"""Partitions at rest: tables by bucket of the vertex, as a base and one segment for each batch of updates.

Rows of a bucket lie in folders of their own, so an increment reads the buckets of the vertices that it touches and no
others, and appends what it changed as a segment. For each table a folder ``seq=s/bkt=b`` holds what segment s wrote to
bucket b; a version names its segments, and reads those from each bucket's floor on. Compaction rewrites the buckets
that have many segments and lifts their floor. A version's manifest is written last, so a batch that failed half way
leaves nothing that a reader sees, and two batches may start from one version without meeting.

Vertex-cut: ``arcs`` (src, dst, part), every edge both ways, so the arcs of a vertex tell which parts cover it. Edge-cut:
``arcs`` (src, dst), ``nodes`` (v, part, is_start) and ``scores`` (v, part, nbr_w), the weight of a vertex's neighbours in
each part, kept by signed rows. ``stats`` (bkt, part, cnt) holds, by signed rows, what each bucket has of each part.
"""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.functions.hashing import mix
from partflow.operators.updates import arcs
from partflow.plans.state import PartitionState
from partflow.storage import Workspace, listed, write_text

BUCKETS = 32
#: Segments that a bucket may have before it is compacted.
MOST_SEGMENTS = 8
#: Rows of a file of a base table; a larger bucket has several.
FILE_ROWS = 4_000_000

COLUMNS = {
    ("edges", "arcs"): "src long, dst long, part int, alive boolean",
    ("vertices", "arcs"): "src long, dst long, alive boolean",
    ("vertices", "nodes"): "v long, part int, is_start boolean, alive boolean",
    ("vertices", "scores"): "v long, part int, nbr_w long",
}
KEYS = {"arcs": ["src", "dst"], "nodes": ["v"]}
STATS = "bkt int, part int, cnt long, seq long"


def bucket(v: Column | str, buckets: int) -> Column:
    return (mix(v, 0) % buckets).cast("int")


@dataclass(frozen=True)
class Store:
    spark: SparkSession
    root: str
    kind: str
    k: int
    ppm: int
    buckets: int
    version: int
    n_edges: int
    n_vertices: int
    size: dict
    lineage: tuple = (0,)
    floors: dict = field(default_factory=dict)
    segments: dict = field(default_factory=dict)

    # ------------------------------------------------------------ making and opening

    @classmethod
    def of(cls, state: PartitionState, buckets: int = BUCKETS, root: str | None = None) -> Store:
        """The store of a state that has none yet: one pass over its edges."""
        spark = state.edges.sparkSession
        ws = Workspace(spark, "store")
        size = state.sizes()
        new = cls(spark, root or ws.path("state"), state.kind, state.k, state.ppm, buckets, 0, state.edges.count(), 0, size)
        if state.kind == "edges":
            both = state.assign.select(F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst"), "part"), F.struct(F.col("v").alias("src"), F.col("u").alias("dst"), "part"))).alias("x")).select("x.*")
            new._write("arcs", both.withColumn("alive", F.lit(True)), 0, 2 * new.n_edges)
            counts = state.assign.groupBy(bucket("u", buckets).alias("bkt"), F.col("part").cast("int").alias("part")).agg(F.count("*").alias("cnt"))
        else:
            from partflow.operators.edgecut import growth_scores

            new = replace(new, n_vertices=sum(size.values()))
            nodes = state.assign.select("v", F.col("part").cast("int").alias("part"), "is_start")
            new._write("arcs", arcs(state.edges).withColumn("alive", F.lit(True)), 0, 2 * new.n_edges)
            new._write("nodes", nodes.withColumn("alive", F.lit(True)), 0, new.n_vertices)
            new._write("scores", growth_scores(state.edges, nodes), 0, 2 * new.n_edges)
            counts = nodes.groupBy(bucket("v", buckets).alias("bkt"), "part").agg(F.count("*").alias("cnt"))
        new._write_stats(counts, 0)
        return new.commit()

    @classmethod
    def open(cls, spark: SparkSession, root: str, version: int | None = None) -> Store:
        """The last committed version at ``root``, or an earlier one."""
        found = [int(name[1:]) for name in listed(spark, f"{root}/manifest") if name[:1] == "v"]
        if not found:
            raise ValueError(f"no store at {root}")
        text = spark.read.text(f"{root}/manifest/v{max(found) if version is None else version}", wholetext=True).first()[0]
        m = json.loads(text)
        whole = {name: {int(x): y for x, y in m[name].items()} for name in ("size", "floors", "segments")}
        return cls(spark, root, m["kind"], m["k"], m["ppm"], m["buckets"], m["version"], m["n_edges"], m["n_vertices"], lineage=tuple(m["lineage"]), **whole)

    def commit(self) -> Store:
        m = {name: getattr(self, name) for name in ("kind", "k", "ppm", "buckets", "version", "n_edges", "n_vertices", "size", "lineage", "floors", "segments")}
        write_text(self.spark, f"{self.root}/manifest/v{self.version}", json.dumps(m))
        return self

    # ------------------------------------------------------------ writing

    def _write(self, name: str, rows: DataFrame, seq: int, n: int) -> None:
        at = "v" if "v" in rows.columns else "src"
        files = max(1, -(-n // (self.buckets * FILE_ROWS)))
        placed = rows.withColumn("bkt", bucket(at, self.buckets))
        spread = placed.repartition("bkt") if files == 1 else placed.withColumn("_file", mix("dst" if "dst" in rows.columns else at, 1) % files).repartition("bkt", "_file").drop("_file")
        spread.write.mode("overwrite").partitionBy("bkt").parquet(f"{self.root}/{name}/seq={seq}", compression="zstd")

    def _write_stats(self, counts: DataFrame, seq: int) -> None:
        counts.coalesce(1).write.mode("overwrite").parquet(f"{self.root}/stats/seq={seq}")

    def append(self, tables: dict[str, tuple[DataFrame, int]], counts: DataFrame, touched: list[int], **numbers) -> Store:
        """The next version: ``tables`` (rows and their number) as segments, ``counts`` as signed statistics."""
        seq = time.time_ns()
        new = replace(self, version=self.version + 1, lineage=(*self.lineage, seq), segments={**self.segments, **{b: self.segments.get(b, 0) + 1 for b in touched}}, **numbers)
        for name, (rows, n) in tables.items():
            new._write(name, rows, seq, n)
        new._write_stats(counts, seq)
        return new.commit()

    def compact(self, most: int = MOST_SEGMENTS) -> Store:
        """Rewrites the buckets that have more than ``most`` segments."""
        many = sorted(b for b, n in self.segments.items() if n > most)
        if not many:
            return self
        seq = time.time_ns()
        new = replace(self, version=self.version + 1, lineage=(*self.lineage, seq), floors={**self.floors, **dict.fromkeys(many, seq)}, segments={**self.segments, **dict.fromkeys(many, 0)})
        n = 2 * self.n_edges * len(many) // self.buckets
        for kind, name in COLUMNS:
            if kind == self.kind:
                rows = self.read(name, many)
                self._write(name, rows if name == "scores" else rows.withColumn("alive", F.lit(True)), seq, n)
        self._write_stats(self.spark.createDataFrame([], "bkt int, part int, cnt long"), seq)
        return new.commit()

    # ------------------------------------------------------------ reading

    def rows(self, name: str, some: list[int] | None = None) -> DataFrame:
        """Base rows and segments of ``some`` buckets (all, if None), from each bucket's floor on: partition filters only."""
        every = range(self.buckets) if some is None else some
        groups: dict[int, list[int]] = {}
        for b in every:
            groups.setdefault(self.floors.get(b, 0), []).append(b)
        got = self.spark.read.schema(f"{COLUMNS[self.kind, name]}, seq long, bkt int").parquet(f"{self.root}/{name}")
        keep = F.lit(False)
        for floor, own in groups.items():
            own = [F.col("seq").isin([x for x in self.lineage if x >= floor])] + ([] if some is None and len(groups) == 1 else [F.col("bkt").isin(own)])
            keep = keep | (own[0] if len(own) == 1 else own[0] & own[1])
        return got.where(keep)

    def read(self, name: str, some: list[int] | None = None) -> DataFrame:
        """The table as of this version, in ``some`` buckets: the last row of each key, or the sum of signed rows."""
        if some is not None and not some:
            return self.spark.createDataFrame([], ", ".join(c for c in COLUMNS[self.kind, name].split(", ") if c != "alive boolean"))
        got = self.rows(name, some)
        if name == "scores":
            return got.groupBy("v", "part").agg(F.sum("nbr_w").alias("nbr_w")).where("nbr_w <> 0")
        columns = [c.split()[0] for c in COLUMNS[self.kind, name].split(", ") if c != "alive boolean"]
        late = [b for b in (range(self.buckets) if some is None else some) if self.segments.get(b, 0)]
        if not late:
            return got.select(*columns)
        key = KEYS[name]
        base = F.lit(False)
        for floor in {self.floors.get(b, 0) for b in (range(self.buckets) if some is None else some)}:
            own = [b for b in (range(self.buckets) if some is None else some) if self.floors.get(b, 0) == floor]
            base = base | ((F.col("seq") == floor) & F.col("bkt").isin(own))
        values = [c for c in [*columns, "alive"] if c not in key]
        last = got.where(~base).groupBy(*key).agg(F.max_by(F.struct(*values), "seq").alias("x")).select(*key, "x.*")
        return got.where(base).select(*columns).join(last.select(*key), key, "left_anti").select(*columns).unionByName(last.where("alive").select(*columns))

    def vacuum(self) -> list[str]:
        """Deletes segments that no committed version names, which failed batches or abandoned branches left; their folders."""
        named = {str(x) for v in listed(self.spark, f"{self.root}/manifest") for x in Store.open(self.spark, self.root, int(v[1:])).lineage}
        gone = [f"{t}/{x}" for t in listed(self.spark, self.root) if t != "manifest" for x in listed(self.spark, f"{self.root}/{t}") if x.startswith("seq=") and x[4:] not in named]
        for folder in gone:
            at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{folder}")
            at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)
        return gone

    def stats(self) -> DataFrame:
        """(bkt, part, cnt): buckets times parts, whatever the size of the graph."""
        got = self.spark.read.schema(STATS).parquet(f"{self.root}/stats").where(F.col("seq").isin(list(self.lineage)))
        return got.groupBy("bkt", "part").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0")

    def buckets_of(self, some: DataFrame, column: str = "v", n: int = 0) -> list[int]:
        """Numbers of the buckets of the vertices ``column``: at most as many as there are buckets.

        ``n``, if known, is the number of rows: so many that hardly a bucket is left out are not looked at.
        """
        if n > 8 * self.buckets:
            return list(range(self.buckets))
        return sorted(r["bkt"] for r in some.select(bucket(column, self.buckets).alias("bkt")).distinct().collect())

    def edges(self) -> DataFrame:
        return self.read("arcs").where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"))

    def assign(self) -> DataFrame:
        if self.kind == "edges":
            return self.read("arcs").where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "part")
        return self.read("nodes")

    def state(self, log: tuple = (), change: DataFrame | None = None, account: dict | None = None) -> PartitionState:
        return PartitionState(self.kind, self.edges(), self.assign(), self.k, self.ppm, log, self, change, account or {})


def at_rest(state: PartitionState, buckets: int = BUCKETS) -> PartitionState:
    """The state with a store, written if it has none."""
    return state if state.store is not None else replace(state, store=Store.of(state, buckets))
