r"""Quality classifier: an interpolated modified Kneser-Ney byte n-gram model of trusted text.

One model for each language, trained on the rows that the labels call good and not toxic. Counts of the highest order
are taken over whole texts; lower orders count the distinct bytes before an n-gram. Discounts (three an order, from the
counts of counts), context totals and interpolated probabilities are joins of count tables sharded by n-gram.

Scoring reads the model as shards: an n-gram of three bytes or more lies in the shard of the last two bytes of its
context, so one shard holds everything that scores a position; the shorter ones, at most 65,792 a language, lie in all.
The number of shards follows the model's size, so each has about SHARD_ROWS rows; every block of documents meets each
shard in turn, so shards are read once for each BLOCK characters. Neither documents nor their n-grams are shuffled.

A document's score is its mean negative log probability, drawn towards its language's mean by PULL bytes (a short text
says little). A language's threshold is a quantile of the scores of trusted rows that were held out of training (a
fifth, by hash of doc_id). Rows above it are dropped.

Defined results. A null or empty text has no perplexity and is kept (nothing speaks against it); so is a row whose language is null or
has no trusted text or no held-out row. Labels without a document and repeated labels add nothing. Repeated rows get a row each, and
count as often as they occur. An empty table gives no rows. Other columns are ignored. Texts are scored whole.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, maybe_in, table

ORDER = 5
HELD_OUT = 5
QUANTILE = 0.995
PULL = 100.0
SHARD_ROWS = 4_000_000
CHUNK = 1 << 23
#: Characters of documents that meet the shards of a model together.
BLOCK = 1 << 25


def prepared(text: str | None) -> bytes:
    """Bytes to score: digits are one symbol, blanks another."""
    return (text or "").encode("utf-8", "surrogatepass").translate(_FOLD)


_FOLD = bytes(48 if 48 <= b < 58 else 32 if 9 <= b <= 13 else b for b in range(256))


def codes(data: bytes, order: int):
    """The n-gram that ends at each byte, as a number; zero bytes stand before the start."""
    import numpy as np

    b = np.frombuffer(bytes(order - 1) + data, np.uint8).astype(np.int64)
    out = np.zeros(len(data), np.int64)
    for i in range(order):
        out = (out << 8) | b[i : i + len(data)]
    return out


def ngram_counts(rows: DataFrame, order: int = ORDER) -> DataFrame:
    """lang, g, c: how often each n-gram of the highest order occurs in rows (lang, text)."""

    def count(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        held: dict = {}

        def out(lang):
            g, c = np.unique(np.concatenate(held.pop(lang)[0]), return_counts=True)
            return pd.DataFrame({"lang": lang, "g": g, "c": c})

        for frame in frames:
            for lang, text in zip(frame["lang"], frame["text"], strict=True):
                data = prepared(text)
                for at in range(0, len(data), CHUNK):
                    part = codes(data[max(0, at - order + 1) : at + CHUNK], order)
                    own = held.setdefault(lang, [[], 0])
                    own[0].append(part[min(at, order - 1) :])
                    own[1] += len(own[0][-1])
                    if own[1] >= CHUNK:
                        yield out(lang)
        for lang in list(held):
            yield out(lang)

    return rows.select("lang", "text").mapInPandas(count, "lang string, g long, c long").groupBy("lang", "g").agg(F.sum("c").alias("c"))


def estimate(ws: Workspace, top: DataFrame, order: int = ORDER) -> DataFrame:
    """k, kind ('p' or 'w'), lang, g, value: log probabilities of n-grams and log weights that contexts leave to lower orders."""
    counts = {order: top}
    for k in range(order - 1, 0, -1):
        below = counts[k + 1].groupBy("lang", F.col("g").bitwiseAND(F.lit((1 << 8 * k) - 1)).alias("g")).agg(F.count("*").alias("c"))
        counts[k] = ws.keep(below, f"counts{k}")
    lower, parts = None, []
    for k in range(1, order + 1):
        many = [F.count_if(F.col("c") == i).cast("double").alias(f"n{i}") for i in (1, 2, 3, 4)]
        spread = counts[k].groupBy("lang").agg(*many)
        y = F.when(F.col("n1") > 0, F.col("n1") / (F.col("n1") + 2 * F.col("n2"))).otherwise(0.5)
        off = lambda i: F.greatest(F.lit(0.05), F.least(F.lit(i - 0.05), F.when(F.col(f"n{i}") > 0, i - (i + 1) * y * F.col(f"n{i + 1}") / F.col(f"n{i}")).otherwise(i / 2.0)))
        spread = spread.select("lang", *[off(i).alias(f"d{i}") for i in (1, 2, 3)])
        # ``spread`` has a row for each language.
        rows = counts[k].join(F.broadcast(spread), "lang").withColumn("h", F.shiftright("g", 8)).withColumn("d", F.when(F.col("c") == 1, F.col("d1")).when(F.col("c") == 2, F.col("d2")).otherwise(F.col("d3")))
        contexts = rows.groupBy("lang", "h").agg(F.sum("c").cast("double").alias("total"), F.sum("d").alias("left"))
        rows = rows.join(contexts, ["lang", "h"]).withColumn("own", (F.col("c") - F.col("d")) / F.col("total")).withColumn("w", F.col("left") / F.col("total"))
        if lower is None:
            rows = rows.withColumn("p", F.col("own") + F.col("w") / 256.0)
        else:
            suffix = F.col("g").bitwiseAND(F.lit((1 << 8 * (k - 1)) - 1))
            rows = rows.withColumn("s", suffix).join(lower.select("lang", F.col("g").alias("s"), F.col("p").alias("q")), ["lang", "s"]).withColumn("p", F.col("own") + F.col("w") * F.col("q"))
        lower = ws.keep(rows.select("lang", "g", "p"), f"p{k}")
        weights = contexts.select("lang", F.col("h").alias("g"), F.log(F.col("left") / F.col("total")).alias("value"))
        parts += [lower.select(F.lit(k).alias("k"), F.lit("p").alias("kind"), "lang", "g", F.log("p").alias("value")), weights.select(F.lit(k).alias("k"), F.lit("w").alias("kind"), "lang", "g", "value")]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def write_shards(ws: Workspace, model: DataFrame, name: str = "shards") -> int:
    """Writes the model by shard, and returns how many there are."""
    model = ws.keep(model, "model")
    shards = max(1, -(-model.count() // SHARD_ROWS))
    pair = F.when(F.col("kind") == "p", F.shiftright("g", 8)).otherwise(F.col("g")).bitwiseAND(F.lit(0xFFFF))
    spot = F.when(F.col("k") >= 3, F.array((pair % shards).cast("int"))).otherwise(F.sequence(F.lit(0), F.lit(shards - 1)))
    placed = model.withColumn("shard", F.explode(spot))
    placed.repartition("shard", F.pmod(F.xxhash64("g"), F.lit(8))).write.partitionBy("shard").parquet(ws.path(name), compression="zstd")
    return shards


class Shard:
    """One shard of the model: for each language and order, sorted n-grams with log probabilities, and contexts with log weights."""

    def __init__(self, folder: str, shard: int) -> None:
        import pyarrow.parquet as pq
        from pyarrow import fs

        files, at = fs.FileSystem.from_uri(folder)
        # Names as codes: a row takes some 20 bytes here.
        frame = pq.read_table(f"{at}/shard={shard}", filesystem=files, columns=["k", "kind", "lang", "g", "value"], partitioning=None, read_dictionary=["kind", "lang"]).to_pandas()
        self.tables = {}
        for key, own in frame.sort_values("g").groupby(["lang", "k", "kind"], observed=True):
            self.tables[key] = own["g"].to_numpy(), own["value"].to_numpy()

    def find(self, key: tuple, g):
        """Values of the sorted table ``key`` at ``g``, and which are there."""
        import numpy as np

        if key not in self.tables:
            return np.zeros(len(g)), np.zeros(len(g), bool)
        names, values = self.tables[key]
        at = np.searchsorted(names, g).clip(max=len(names) - 1)
        return values[at], names[at] == g

    def score(self, lang: str, g, order: int):
        """Log probability of the last byte of each n-gram."""
        import numpy as np

        out, todo = np.zeros(len(g)), np.arange(len(g))
        for k in range(order, 0, -1):
            own = g[todo] & ((1 << 8 * k) - 1)
            p, there = self.find((lang, k, "p"), own)
            out[todo[there]] += p[there]
            todo, own = todo[~there], own[~there]
            if not len(todo):
                return out
            w, there = self.find((lang, k, "w"), own >> 8)
            out[todo] += np.where(there, w, 0.0)
        out[todo] -= np.log(256.0)
        return out


def scores(docs: DataFrame, folder: str, shards: int, order: int = ORDER) -> DataFrame:
    """doc_id, lang, n, cost of every row (doc_id, lang, text): bytes scored and their negative log probability."""

    def blocks(frames: Iterator) -> Iterator:
        """Frames, put together to BLOCK bytes where each of them has to meet several shards."""
        import pandas as pd

        some, size = [], 0
        for frame in frames:
            some.append(frame)
            size += int(frame["text"].str.len().sum())
            if shards == 1 or size >= BLOCK:
                yield pd.concat(some, ignore_index=True)
                some, size = [], 0
        if some:
            yield pd.concat(some, ignore_index=True)

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        one = Shard(folder, 0) if shards == 1 else None
        for frame in blocks(frames):
            data, langs = [prepared(t) for t in frame["text"]], frame["lang"].tolist()
            cost = np.zeros(len(data))
            for s in range(shards):
                shard = one or Shard(folder, s)
                for i, (lang, d) in enumerate(zip(langs, data, strict=True)):
                    for start in range(0, len(d) if lang is not None else 0, CHUNK):
                        g = codes(d[max(0, start - order + 1) : start + CHUNK], order)[min(start, order - 1) :]
                        if shards > 1:
                            g = g[((g >> 8) & 0xFFFF) % shards == s]
                        cost[i] -= shard.score(lang, g, order).sum()
            n = [0 if lang is None else len(d) for lang, d in zip(langs, data, strict=True)]
            yield pd.DataFrame({"doc_id": frame["doc_id"], "lang": frame["lang"], "n": n, "cost": cost})

    return docs.select(F.col("doc_id").cast("string").alias("doc_id"), "lang", "text").mapInPandas(run, "doc_id string, lang string, n long, cost double").withColumn("doc_id", F.col("doc_id").cast("long"))


def trusted(labels: DataFrame) -> DataFrame:
    """doc_id and whether it is held out of training, of rows with good labels only."""
    good = labels.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("toxic").alias("toxic")).where("quality = 1 AND toxic = 0")
    return good.select("doc_id", (F.pmod(F.xxhash64("doc_id"), F.lit(HELD_OUT)) == 0).alias("held_out"))


def classify(docs: DataFrame, labels: DataFrame, order: int = ORDER, quantile: float = QUANTILE) -> DataFrame:
    """doc_id, lang, n_bytes, perplexity (of a byte), score, threshold and kept of every row of ``docs``."""
    ws = Workspace(docs.sparkSession, "kneser-ney")
    docs = docs.select("doc_id", "lang", "text")
    good = ws.keep(trusted(labels), "trusted")
    train = good.where(~F.col("held_out")).select("doc_id")
    rows = maybe_in(docs.where(F.col("lang").isNotNull()), train, "doc_id").join(train, "doc_id", "left_semi")
    top = ws.keep(ngram_counts(rows, order), "top")
    shards = write_shards(ws, estimate(ws, top, order))
    trained = top.select("lang").distinct()
    got = ws.keep(scores(docs, ws.path("shards"), shards, order), "scores")
    held = got.join(good.where("held_out").select("doc_id"), "doc_id", "left_semi").where("n > 0").join(F.broadcast(trained), "lang", "left_semi")
    means = held.groupBy("lang").agg((F.sum("cost") / F.sum("n")).alias("mean"))
    score = (F.col("cost") + PULL * F.col("mean")) / (F.col("n") + PULL)
    cuts = held.join(F.broadcast(means), "lang").withColumn("score", score).groupBy("lang").agg(F.first("mean").alias("mean"), F.percentile_approx("score", quantile, 10_000).alias("threshold"))
    judged = got.join(F.broadcast(cuts), "lang", "left").withColumn("score", F.when(F.col("n") > 0, score))
    mean = F.when((F.col("n") > 0) & F.col("mean").isNotNull(), F.exp(F.col("cost") / F.col("n")))
    return judged.select("doc_id", "lang", F.col("n").alias("n_bytes"), mean.alias("perplexity"), "score", "threshold", F.coalesce(F.col("score") <= F.col("threshold"), F.lit(True)).alias("kept"))


def op2_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
