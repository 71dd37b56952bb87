"""Graphs derived from relational tables: canonical edges (u < v), no loops, no duplicates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.functions.hashing import PRIME, edge_mix, mix
from partflow.plans.ordering import FEW_ROWS, least, ranked
from partflow.storage import Workspace

KINDS = {"customer": 0, "supplier": 1, "part": 2, "order": 3, "user": 4, "page": 5, "link": 6, "vector": 7, "document": 8, "turn": 9, "nation": 10, "region": 11, "synthetic": 12}


def vertex(key: Column | str, kind: str) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return key.cast("long") * 16 + KINDS[kind]


def canonical(pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Distinct undirected edges of ordered or unordered pairs; loops and null ends go."""
    return pairs.where(F.col(a) != F.col(b)).select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).distinct()


class Tables:
    """The tables of one folder, read on demand."""

    def __init__(self, spark: SparkSession, folder: str) -> None:
        self.spark, self.folder = spark, folder

    def __getattr__(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/{name}.parquet")


def trade(t: Tables) -> DataFrame:
    joined = t.lineitem.join(t.orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical(joined.select(vertex("o_custkey", "customer").alias("a"), vertex("l_suppkey", "supplier").alias("b")))


def trade_dated(t: Tables) -> DataFrame:
    """Trade edges with the first and last shipment between the two."""
    joined = t.lineitem.join(t.orders, F.col("l_orderkey") == F.col("o_orderkey")).select(vertex("o_custkey", "customer").alias("a"), vertex("l_suppkey", "supplier").alias("b"), "l_shipdate")
    return joined.groupBy(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).agg(F.min("l_shipdate").alias("first_ts"), F.max("l_shipdate").alias("last_ts"))


def supply(t: Tables) -> DataFrame:
    return canonical(t.lineitem.select(vertex("l_partkey", "part").alias("a"), vertex("l_suppkey", "supplier").alias("b")))


def taste(t: Tables) -> DataFrame:
    joined = t.lineitem.join(t.orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical(joined.select(vertex("o_custkey", "customer").alias("a"), vertex("l_partkey", "part").alias("b")))


def basket(t: Tables) -> DataFrame:
    return canonical(t.lineitem.select(vertex("l_orderkey", "order").alias("a"), vertex("l_partkey", "part").alias("b")))


def _within_order(t: Tables, key: str, kind: str) -> DataFrame:
    x, y = t.lineitem.select("l_orderkey", F.col(key).alias("a")), t.lineitem.select("l_orderkey", F.col(key).alias("b"))
    return canonical(x.join(y, "l_orderkey").where("a < b").select(vertex("a", kind).alias("a"), vertex("b", kind).alias("b")))


def co_supply(t: Tables) -> DataFrame:
    return _within_order(t, "l_suppkey", "supplier")


def co_part(t: Tables) -> DataFrame:
    return _within_order(t, "l_partkey", "part")


def successors(rows: DataFrame, order: list[Column], value: str, tag: str) -> DataFrame:
    """(a, b): each row's ``value`` and that of the row after it in a global order, joined by place."""
    placed = ranked(Workspace(rows.sparkSession, "sequence"), rows, order, "place", tag)
    # As many rows as the table: never a broadcast, however small its compressed files look.
    after = placed.select((F.col("place") - 1).alias("place"), F.col(value).alias("b")).hint("merge")
    return placed.select("*", F.col(value).alias("a")).join(after, "place")


def customer_sequence(t: Tables) -> DataFrame:
    pairs = successors(t.orders.select("o_orderkey", "o_orderdate", "o_custkey"), [F.col("o_orderdate"), F.col("o_orderkey")], "o_custkey", "orders")
    return canonical(pairs.select(vertex("a", "customer").alias("a"), vertex("b", "customer").alias("b")))


def road(t: Tables) -> DataFrame:
    """Orders by date laid row by row on a square grid; all links along rows, four in ten across."""
    orders = t.orders.select(F.col("o_orderkey").alias("key"), "o_orderdate")
    width = F.ceil(F.sqrt(F.lit(orders.count()).cast("double")))
    placed = ranked(Workspace(t.spark, "road"), orders, [F.col("o_orderdate"), F.col("key")], "n", "orders")
    grid = placed.select("key", F.floor(F.col("n") / width).alias("row"), (F.col("n") % width).alias("col"), (mix("key", 7) % 10).alias("h"))
    p, q = grid.alias("p"), grid.alias("q")
    along = p.join(q, (F.col("p.row") == F.col("q.row")) & (F.col("q.col") == F.col("p.col") + 1))
    across = p.join(q, (F.col("q.row") == F.col("p.row") + 1) & (F.col("p.col") == F.col("q.col"))).where("p.h < 4")
    ends = [vertex("p.key", "order").alias("a"), vertex("q.key", "order").alias("b")]
    return canonical(along.select(*ends).unionByName(across.select(*ends)))


def calendar(t: Tables) -> DataFrame:
    from pyspark.sql import Window

    orders = t.orders.select("o_orderkey", "o_orderdate", "o_custkey")
    by_date = successors(orders, [F.col("o_orderdate"), F.col("o_orderkey")], "o_orderkey", "orders").select("a", "b")
    own = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    by_customer = orders.select(F.col("o_orderkey").alias("a"), F.lead("o_orderkey").over(own).alias("b"))
    return canonical(by_date.unionByName(by_customer).select(vertex("a", "order").alias("a"), vertex("b", "order").alias("b")))


def session_dated(t: Tables) -> DataFrame:
    """Users of consecutive events, with the first and last time and the number of meetings."""
    pairs = successors(t.events.select("event_id", "ts", "user_id"), [F.col("ts"), F.col("event_id")], "user_id", "events").where("a <> b")
    return pairs.groupBy(vertex(F.least("a", "b"), "user").alias("u"), vertex(F.greatest("a", "b"), "user").alias("v")).agg(F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"), F.count("*").alias("w"))


def session(t: Tables) -> DataFrame:
    return session_dated(t).select("u", "v")


def web(t: Tables) -> DataFrame:
    """Pages and the targets of their links, the targets numbered in their order."""
    links = t.pages.select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("link")).distinct()
    names = ranked(Workspace(t.spark, "web"), links.select("link").distinct(), [F.col("link")], "place", "links")
    return canonical(links.join(names, "link").select(vertex("page_id", "page").alias("a"), vertex(F.col("place") + 1, "link").alias("b")))


def tree(t: Tables) -> DataFrame:
    nation = vertex("n_nationkey", "nation")
    parts = [t.nation.select(nation.alias("a"), vertex("n_regionkey", "region").alias("b")), t.customer.select(vertex("c_custkey", "customer").alias("a"), vertex("c_nationkey", "nation").alias("b")), t.supplier.select(vertex("s_suppkey", "supplier").alias("a"), vertex("s_nationkey", "nation").alias("b"))]
    return canonical(parts[0].unionByName(parts[1]).unionByName(parts[2]))


def threads(t: Tables) -> DataFrame:
    """Consecutive turns of a conversation."""
    x = t.conversations.select("conv_id", "turn")
    y = x.select("conv_id", (F.col("turn") - 1).alias("turn"))
    place = F.col("conv_id") * 64 + F.col("turn")
    return canonical(x.join(y, ["conv_id", "turn"]).select(vertex(place, "turn").alias("a"), vertex(place + 1, "turn").alias("b")))


GRAPHS = {"trade": trade, "supply": supply, "taste": taste, "basket": basket, "co_supply": co_supply, "co_part": co_part, "customer_sequence": customer_sequence, "road": road, "calendar": calendar, "session": session, "web": web, "tree": tree, "threads": threads}


def graph(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return GRAPHS[name](Tables(spark, folder))


# ---------------------------------------------------------------- generated graphs


def synthetic(spark: SparkSession, edges: int, vertices: int, power: float = 0.0, seed: int = 42) -> DataFrame:
    """About ``edges`` distinct edges between hash-drawn ends; ``power`` > 0 skews degrees by an inverse-distribution draw.

    A third more pairs are drawn than asked for, as loops and repeated pairs go; the first by hash stay.
    """
    x, y = mix("id", seed) / float(PRIME), mix("id", seed + 1) / float(PRIME)
    draw = lambda r: F.floor(F.pow(r, 1.0 + power) * vertices).cast("long") * 16 + KINDS["synthetic"]
    drawn = canonical(spark.range(edges + edges // 3 + 16).select(draw(x).alias("a"), draw(y).alias("b")))
    if edges > FEW_ROWS:
        drawn = Workspace(spark, "synthetic").keep(drawn, "drawn", free=False)
    return least(drawn, edges, edge_mix(seed=seed), ["u", "v"])


def worked_graph(spark: SparkSession) -> tuple[DataFrame, dict[str, int]]:
    """The 80-vertex example: four chains of 19, their skip links and anchors; edges and the number of each name."""
    edges, names = [], {}
    number = lambda name: names.setdefault(name, len(names))
    for x, y, z in (("v", "w0", "w0'"), ("v'", "w1'", "w1"), ("u", "w0", "w1'"), ("u'", "w0'", "w1")):
        at = lambda j, x=x: number(f"{x}{j}")
        edges += [(at(j), at(j + 1)) for j in range(1, 19)]
        edges += [(at(2 * j), at(2 * j + 2)) for j in range(1, 9)]
        edges += [(number(y), at(1)), (number(y), at(2)), (number(z), at(18)), (number(z), at(19))]
    rows = [(min(a, b), max(a, b)) for a, b in edges]
    return spark.createDataFrame(rows, "u long, v long"), names


def chains(spark: SparkSession, number: int, n: int) -> DataFrame:
    """``number`` paths of ``n`` vertices each, one after another."""
    steps = spark.range(number * n).where(F.col("id") % n != n - 1)
    return steps.select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))


def insert_instance(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A graph and a batch of one edge between two new vertices: the batch from which hardness follows."""
    top = edges.agg(F.max("v").alias("top"))
    return edges, top.select(F.lit(1).cast("long").alias("seq"), F.lit("insert").alias("op"), (F.col("top") + 1).alias("u"), (F.col("top") + 2).alias("v"))


def clique_instance(spark: SparkSession, n: int, clique: int) -> DataFrame:
    """Two paths of n vertices, and a clique tied to both by an edge, whose place decides the cut."""
    members = spark.range(clique).select((F.col("id") + 2 * n).alias("u"))
    inner = members.join(members.select(F.col("u").alias("v")), F.col("u") < F.col("v"))  # a few vertices
    ties = spark.createDataFrame([(0, 2 * n), (n, 2 * n)], "u long, v long")
    return chains(spark, 2, n).unionByName(inner).unionByName(ties)


def unbounded_instance(spark: SparkSession, n: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(edges, delta, old): four paths a, b, c, d of n vertices, halves a + b and c + d, cut 0 without slack.

    One inserted edge joins a and c, so the only halves of cut 0 are then a + c and b + d: 2 n vertices move for one update.
    """
    edges = chains(spark, 4, n)
    old = spark.range(4 * n).select(F.col("id").alias("v"), F.when(F.col("id") < 2 * n, 1).otherwise(2).alias("part"), (F.col("id") % n == 0).alias("is_start"))
    return edges, spark.createDataFrame([(1, "insert", 0, 2 * n)], "seq long, op string, u long, v long"), old
