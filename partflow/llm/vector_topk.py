r"""Exact top-k by inner product: block-at-a-time pruning over document-range blocks.

Components are whole numbers, floor(1024 x). A dimension is a pair of terms, its positive and its negative side. Rows
are cut into blocks of at most BLOCK_ROWS along ranges of vec_id; a block keeps the extremes of each term and a forward
index, its rows as one matrix. A query bounds a block by the sum of its largest term products. Blocks are taken in order
of falling bound: the first ones set a query's k-th score, then every block whose bound is not below that score is
scored too; the others cannot hold a better row, nor an equal one.

Queries grow with the rows, so they come in tiles, and tiles meet groups of block summaries by equality of a group
number: neither side is ever gathered whole. Bounds are compared where they are made: a group gives a query its best
FIRST_BLOCKS blocks, and later the blocks that reach the query's k-th score, never a row for every query and block.

Defined results. Vectors that are null or hold a null or a non-finite component take no part, as query or candidate.
A query's own row is every row with its vec_id; rows with a null vec_id take no part. Shorter vectors count as padded
with zeros. Repeated rows of another vec_id are candidates each; repeated queries give one list, by their least vector. Ties go to the smaller
vec_id. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, table

SCALE = 1024
BLOCK_ROWS = 512
TILE_QUERIES = 512
#: Blocks scored first, to set the k-th score.
FIRST_BLOCKS = 2
#: Block summaries that meet a tile at once.
GROUP_BLOCKS = 256
SHIFT = 33
SCORES_SCHEMA = "query_id long, vec_id long, score long"


def whole(rows: DataFrame, scale: int = SCALE) -> DataFrame:
    """vec_id and the whole-number vector of every row that takes part."""
    x = F.transform("embedding", lambda v: v.cast("double"))
    fine = F.col("embedding").isNotNull() & F.col("vec_id").isNotNull() & F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf")))
    return rows.where(fine).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(x, lambda v: F.floor(v * scale).cast("long")).alias("vec"))


def _matrix(vectors):
    import numpy as np

    wide = max((len(v) for v in vectors), default=0)
    out = np.zeros((len(vectors), wide), np.int64)
    for i, v in enumerate(vectors):
        out[i, : len(v)] = v
    return out


def _wide(a, n: int):
    import numpy as np

    return np.pad(a, ((0, 0), (0, n - a.shape[1]))) if a.shape[1] < n else a


def _products(a, b):
    """a @ b.T in whole numbers; through floating point where no sum can pass 2^53."""
    import numpy as np

    n = max(a.shape[1], b.shape[1])
    a, b = _wide(a, n), _wide(b, n)
    most = float(np.abs(a).max(initial=0)) * float(np.abs(b).max(initial=0)) * max(1, n)
    return (a.astype(float) @ b.T.astype(float)).astype(np.int64) if most < 2.0**53 else a @ b.T


def cut(vectors: DataFrame, rows: int) -> DataFrame:
    """Blocks (block, ids, dims, matrix, high, low) of at most ``rows`` rows, along ranges of vec_id."""
    schema = "block long, ids binary, dims int, matrix binary, high array<long>, low array<long>"

    def blocks(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd
        from pyspark import TaskContext

        part, made, ids, vecs = TaskContext.get().partitionId(), 0, [], []

        def out() -> pd.DataFrame:
            m = _matrix(vecs)
            return pd.DataFrame({"block": [(part << SHIFT) + made], "ids": [np.array(ids, "<i8").tobytes()], "dims": [m.shape[1]], "matrix": [m.astype("<i8").tobytes()], "high": [m.max(0).clip(0).tolist()], "low": [m.min(0).clip(max=0).tolist()]})

        for frame in frames:
            for i, v in zip(frame["vec_id"], frame["vec"], strict=True):
                ids.append(i)
                vecs.append(v)
                if len(ids) == rows:
                    yield out()
                    made, ids, vecs = made + 1, [], []
        if ids:
            yield out()

    return vectors.repartitionByRange("vec_id").sortWithinPartitions("vec_id").mapInPandas(blocks, schema)


def top_k(rows: DataFrame, is_query: Column, k: int = 10, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` best candidates of each query."""
    ws = Workspace(rows.sparkSession, "topk")
    vectors = whole(rows)
    blocks = ws.keep(cut(vectors, block_rows), "blocks")
    tiles = ws.keep(cut(vectors.where(is_query).groupBy("vec_id").agg(F.min("vec").alias("vec")), TILE_QUERIES).select(F.col("block").alias("tile"), F.col("ids").alias("q_ids"), F.col("dims").alias("q_dims"), F.col("matrix").alias("q_matrix")), "tiles")

    # Bounds: every tile meets every group of summaries.
    n = max(1, -(-blocks.count() // GROUP_BLOCKS))
    groups = blocks.select(F.pmod(F.xxhash64("block"), F.lit(n)).alias("group"), "block", "high", "low").groupBy("group").agg(F.collect_list(F.struct("block", "high", "low")).alias("blocks"))
    met = tiles.withColumn("group", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))).join(groups, "group").select("tile", "q_ids", "q_dims", "q_matrix", "blocks")

    # The first blocks of each query, by falling bound: the best of the best of every group.
    order = Window.partitionBy("tile", "slot").orderBy(F.desc("bound"), "block")
    flat = met.mapInPandas(_first, "tile long, block long, slot int, bound long")
    first = ws.keep(flat.withColumn("turn", F.row_number().over(order)).where(F.col("turn") <= FIRST_BLOCKS).select("tile", "block", "slot"), "first", merge=True)
    scored = ws.keep(_scored(first, tiles, blocks, k), "scored", merge=True)

    # Every other block whose bound reaches the k-th score so far; all blocks while there are fewer than k rows.
    kth = best(scored, k).groupBy("tile", "slot").agg(F.min("score").alias("kth"), F.count("*").alias("n")).where(F.col("n") >= k)
    limits = kth.groupBy("tile").agg(F.collect_list(F.struct("slot", "kth")).alias("limits"))  # a tile's queries
    rest = met.join(limits, "tile", "left").mapInPandas(_rest, "tile long, block long, slot int, kth long")
    more = _scored(rest.join(first, ["tile", "block", "slot"], "left_anti"), tiles, blocks, k)
    ranked = best(scored.unionByName(more), k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def best(scores: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return scores.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def _bounds(dims: int, data: bytes, blocks):
    """Numbers of the blocks, rising, and the bound of each query (row) in each of them (column)."""
    import numpy as np

    blocks = sorted(blocks, key=lambda b: b["block"])
    q = np.frombuffer(data, "<i8").reshape(-1, dims)
    high, low = _matrix([b["high"] for b in blocks]), _matrix([b["low"] for b in blocks])
    return np.array([b["block"] for b in blocks]), _products(q.clip(0), high) + _products(q.clip(max=0), low)


def _first(frames: Iterator) -> Iterator:
    import numpy as np
    import pandas as pd

    for frame in frames:
        for tile, dims, data, blocks in zip(frame["tile"], frame["q_dims"], frame["q_matrix"], frame["blocks"], strict=True):
            names, top = _bounds(dims, data, blocks)
            at = np.argsort(-top, axis=1, kind="stable")[:, :FIRST_BLOCKS]
            slots = np.repeat(np.arange(len(top), dtype="<i4"), at.shape[1])
            yield pd.DataFrame({"tile": tile, "block": names[at.ravel()], "slot": slots, "bound": np.take_along_axis(top, at, axis=1).ravel()})


def _rest(frames: Iterator) -> Iterator:
    import numpy as np
    import pandas as pd

    for frame in frames:
        for tile, dims, data, blocks, limits in zip(frame["tile"], frame["q_dims"], frame["q_matrix"], frame["blocks"], frame["limits"], strict=True):
            names, top = _bounds(dims, data, blocks)
            kth = np.full(len(top), np.iinfo(np.int64).min)
            for limit in [] if limits is None else limits:
                kth[limit["slot"]] = limit["kth"]
            slot, block = np.nonzero(top >= kth[:, None])
            yield pd.DataFrame({"tile": tile, "block": names[block], "slot": slot.astype("<i4"), "kth": kth[slot]})


def _scored(pairs: DataFrame, tiles: DataFrame, blocks: DataFrame, k: int) -> DataFrame:
    """The k best rows of each block for the queries (tile, slot) that are to look into it; of at least their ``kth``, if it is there."""
    if "kth" not in pairs.columns:
        pairs = pairs.withColumn("kth", F.expr("cast(-9223372036854775808 as bigint)"))
    work = pairs.groupBy("tile", "block").agg(F.collect_list(F.struct("slot", "kth")).alias("slots"))
    met = work.join(tiles, "tile").join(blocks.select("block", "ids", "dims", "matrix"), "block")

    def score(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        for frame in frames:
            for tile, slots, q_ids, q_dims, q_data, ids, dims, data in zip(*[frame[c] for c in ("tile", "slots", "q_ids", "q_dims", "q_matrix", "ids", "dims", "matrix")], strict=True):
                at = np.array([s["slot"] for s in slots])
                least = np.array([s["kth"] for s in slots])
                queries = np.frombuffer(q_ids, "<i8")[at]
                names = np.frombuffer(ids, "<i8")
                got = _products(np.frombuffer(q_data, "<i8").reshape(-1, q_dims)[at], np.frombuffer(data, "<i8").reshape(-1, dims))
                out = []
                for i, query in enumerate(queries):
                    fit = np.flatnonzero((names != query) & (got[i] >= least[i]))
                    order = fit[np.lexsort((names[fit], -got[i][fit]))][:k]
                    out.append(pd.DataFrame({"tile": tile, "slot": at[i], "query_id": query, "vec_id": names[order], "score": got[i][order]}))
                yield pd.concat(out)

    return met.select("tile", "slots", "q_ids", "q_dims", "q_matrix", "ids", "dims", "matrix").mapInPandas(score, "tile long, slot int, " + SCORES_SCHEMA)


def op6_block_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


OP6_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS vec FROM embeddings
           WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.vec, c.vec), lambda z: z[1] * z[2])) AS BIGINT) AS score
      FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 100 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM p)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""
