r"""Removal of long repeated byte strings by a prefix-free parse.

Every place x where a string of ``depth`` bytes fits belongs to the phrase of its trigger: the byte offset with the least
rolling hash among the SPAN offsets from x on. The trigger depends on bytes of the string alone, so equal strings have
their trigger at the same distance, wherever they stand. A phrase is the run of places with one trigger; it lies in its
text from its first place to the end of the string at its last place.

The dictionary holds the distinct phrases with their counts, keyed by the bytes after the trigger that all strings of a phrase
share (``near``) and by the whole phrase (``full``). Of two phrases that hold an equal string the ``near`` bytes are
equal, so a phrase with a ``near`` of its own has no repeated string. A phrase that occurs twice is repeated from end to
end. Only where phrases share ``near`` and differ as a whole, at the ends of repeated passages, are suffixes of
phrases compared one by one, one phrase of the dictionary standing for all its occurrences, to the depth of ``depth``
bytes: that is the order of the corpus' suffixes at this depth, as far as repeats need it (ordered by 128-bit hash, as
equality is all that is asked, and not by byte value).

Nothing is capped: a phrase that a third of all texts hold is a count, aggregated before the shuffle. Places carry the
hash of their text and no document number, as equal texts have equal repeats.

Defined results. A null text is empty. A text shorter than ``depth`` keeps all bytes. Rows of equal texts, repeated
rows among them, repeat each other. An empty table gives no rows. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, maybe_in, table, text_or_empty

DEPTH = 200
SPAN = 128
ROLL = 16
#: Places of a phrase that are looked into together.
CELL = 8
COLUMNS = "k1 long, k2 long, lo long, places int, lead int, alone boolean, near long, full long"
#: Places of a text that are parsed at once.
CHUNK = 1 << 19
KEY = ["k1", "k2"]


def rolling_hashes(b):
    """A hash of the ROLL bytes from each offset on."""
    import numpy as np

    h = (b.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    width = 1
    for factor in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3):
        h = (h[:-width] * np.uint64(factor)) + (h[width:] ^ (h[width:] >> np.uint64(29)))
        width *= 2
    h ^= h >> np.uint64(32)
    return h * np.uint64(0xD6E8FEB86659FD93)


def phrases(data: bytes, depth: int = DEPTH) -> Iterator[tuple]:
    """(first places, last places, triggers) of the phrases of a text, a chunk of places at a time."""
    import numpy as np

    b, places = np.frombuffer(data, np.uint8), len(data) - depth + 1
    low = np.uint64((1 << 20) - 1)
    for at in range(0, max(0, places), CHUNK):
        n = min(CHUNK, places - at)
        h = rolling_hashes(b[at : at + n + SPAN + ROLL - 2])
        # The least hash, then the last offset of those that share it.
        key = (h & ~low) | (low - np.arange(len(h), dtype=np.uint64))
        rows = -(-len(key) // SPAN)
        block = np.full(rows * SPAN, np.iinfo(np.uint64).max, np.uint64)
        block[: len(key)] = key
        block = block.reshape(rows, SPAN)
        ahead = np.minimum.accumulate(block, axis=1).ravel()
        behind = np.minimum.accumulate(block[:, ::-1], axis=1)[:, ::-1].ravel()
        least = np.minimum(behind[:n], ahead[SPAN - 1 : SPAN - 1 + n])
        trigger = (low - (least & low)).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], trigger[1:] != trigger[:-1]]))
        last = np.concatenate([first[1:], [n]]) - 1
        yield first + at, last + at, trigger[first] + at


def _bytes(text: str) -> bytes:
    return text.encode("utf-8", "surrogatepass")


def parse(texts: DataFrame, depth: int = DEPTH) -> DataFrame:
    """COLUMNS of each phrase of each row (k1, k2, body); ``lead`` is the trigger's distance from the first place."""
    shared = depth - SPAN + 1

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd
        from xxhash import xxh3_64_intdigest as mark

        for frame in frames:
            out = []
            for k1, k2, text in zip(frame["k1"], frame["k2"], frame["body"], strict=True):
                data = _bytes(text)
                view = memoryview(data)
                for lo, hi, at in phrases(data, depth):
                    near = np.fromiter((mark(view[i : i + shared]) for i in at.tolist()), np.uint64, len(at))
                    full = np.fromiter((mark(view[i : j + depth]) for i, j in zip(lo.tolist(), hi.tolist(), strict=True)), np.uint64, len(lo))
                    out.append((np.full(len(lo), k1), np.full(len(lo), k2), lo, (hi - lo + 1).astype(np.int32), (at - lo).astype(np.int32), np.ones(len(lo), bool), near.view(np.int64), full.view(np.int64)))
                if sum(len(o[0]) for o in out) > 200_000:
                    yield _frame(out)
                    out = []
            if out:
                yield _frame(out)

    return texts.select(*KEY, "body").mapInPandas(run, COLUMNS)


def _frame(parts):
    import numpy as np
    import pandas as pd

    return pd.DataFrame({c.split()[0]: np.concatenate([p[i] for p in parts]) for i, c in enumerate(COLUMNS.split(", "))})


def cells(work: DataFrame, depth: int = DEPTH) -> DataFrame:
    """COLUMNS of the cells of the listed phrases: CELL places each, counted back from the trigger.

    All strings of a cell share the ``near`` bytes, which are taken as if no text or phrase had cut the cell short, so
    that equal strings find equal ones; ``full`` covers the places that the phrase does have.
    """

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        from xxhash import xxh3_64_intdigest as mark

        for frame in frames:
            out = []
            for k1, k2, text, listed in zip(frame["k1"], frame["k2"], frame["body"], frame["listed"], strict=True):
                view, rows = memoryview(_bytes(text)), []
                for p in listed:
                    first, last, at = p["lo"], p["lo"] + p["places"] - 1, p["lo"] + p["lead"]
                    for q in range((at - last) // CELL, (at - first) // CELL + 1):
                        end = at - CELL * q
                        start = end - CELL + 1
                        lo, hi = max(first, start), min(last, end)
                        rows.append((lo, hi - lo + 1, p["alone"], mark(view[end : start + depth]), mark(view[lo : hi + depth])))
                kinds = (np.int64, np.int32, bool, np.uint64, np.uint64)
                lo, places, alone, near, full = (np.array(c, kind) for c, kind in zip(zip(*rows, strict=True), kinds, strict=True))
                n = len(lo)
                out.append((np.full(n, k1), np.full(n, k2), lo, places, np.zeros(n, np.int32), alone, near.view(np.int64), full.view(np.int64)))
                if sum(len(o[0]) for o in out) > 200_000:
                    yield _frame(out)
                    out = []
            if out:
                yield _frame(out)

    return work.select(*KEY, "body", "listed").mapInPandas(run, COLUMNS)


def narrow(ws: Workspace, rows: DataFrame, tag: str) -> tuple[DataFrame, DataFrame]:
    """From rows of COLUMNS: places repeated as a whole, and by text the phrases (or cells) that are to be looked into.

    Only rows whose ``near`` is not their own go on. One row stands for all with the same ``near`` and ``full``.
    """
    twice = ws.keep(rows.groupBy("near").agg(F.count("*").alias("n")).where("n > 1").select("near"), f"{tag}-near", compact=True)
    close = ws.keep(maybe_in(rows, twice, "near").join(twice, "near"), f"{tag}-close", compact=True)
    first = F.min(F.struct(*KEY, "lo", "places", "lead"))
    dictionary = ws.keep(close.groupBy("near", "full").agg(F.count("*").alias("n"), F.min("alone").alias("alone"), first.alias("one")), f"{tag}-dictionary", compact=True)
    whole = close.where("alone").join(dictionary.where("n > 1").select("near", "full"), ["near", "full"]).select(*KEY, "lo", "places").distinct()
    mixed = dictionary.groupBy("near").agg(F.count("*").alias("m"), F.max((F.col("n") == 1) & F.col("alone")).alias("open")).where("m > 1 AND open").select("near")
    todo = dictionary.join(mixed, "near").select("one.*", ((F.col("n") == 1) & F.col("alone")).alias("alone"))
    listed = todo.groupBy(*KEY).agg(F.collect_list(F.struct("lo", "places", "lead", "alone")).alias("listed"))
    return ws.keep(whole, f"{tag}-whole", compact=True), ws.keep(listed, f"{tag}-todo", compact=True)


def _with_bodies(texts: DataFrame, todo: DataFrame) -> DataFrame:
    bodies = maybe_in(texts.select(*KEY, "body"), todo, "k1").join(todo.select(*KEY), KEY, "left_semi").groupBy(*KEY).agg(F.first("body").alias("body"))
    return bodies.join(todo, KEY)


def suffixes(work: DataFrame, depth: int = DEPTH) -> DataFrame:
    """h1, h2, k1, k2, lo, alone of each string of each listed phrase: rows (k1, k2, body, listed)."""

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd
        from xxhash import xxh3_128_digest as mark

        for frame in frames:
            for k1, k2, text, listed in zip(frame["k1"], frame["k2"], frame["body"], frame["listed"], strict=True):
                view = memoryview(_bytes(text))
                size = max(1, 100_000 // SPAN)
                for at in range(0, len(listed), size):
                    some = listed[at : at + size]
                    lo = np.concatenate([np.arange(p["lo"], p["lo"] + p["places"]) for p in some])
                    alone = np.repeat([p["alone"] for p in some], [p["places"] for p in some])
                    h = np.frombuffer(b"".join(mark(view[i : i + depth]) for i in lo.tolist()), "<i8").reshape(-1, 2)
                    yield pd.DataFrame({"h1": h[:, 0], "h2": h[:, 1], "k1": k1, "k2": k2, "lo": lo, "alone": alone})

    return work.select(*KEY, "body", "listed").mapInPandas(run, "h1 long, h2 long, k1 long, k2 long, lo long, alone boolean")


def spans(places: DataFrame, depth: int = DEPTH) -> DataFrame:
    """k1, k2, starts, ends, n_removed of each text: maximal runs covered by strings from ``listed`` places on."""

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        for frame in frames:
            rows = []
            for k1, k2, listed in zip(frame["k1"], frame["k2"], frame["listed"], strict=True):
                at = np.array([(p["lo"], p["lo"] + p["places"] - 1 + depth) for p in listed])
                at = at[np.argsort(at[:, 0], kind="stable")]
                reach = np.maximum.accumulate(at[:, 1])
                new = np.concatenate([[True], at[1:, 0] > reach[:-1]])
                starts, ends = at[new, 0], reach[np.concatenate([new[1:], [True]])]
                rows.append((k1, k2, starts.tolist(), ends.tolist(), int((ends - starts).sum())))
            yield pd.DataFrame(rows, columns=["k1", "k2", "starts", "ends", "n_removed"])

    return places.select(*KEY, "listed").mapInPandas(run, "k1 long, k2 long, starts array<long>, ends array<long>, n_removed long")


def keyed(docs: DataFrame) -> DataFrame:
    body = text_or_empty()
    return docs.select("doc_id", body.alias("body"), F.xxhash64(body).alias("k1"), F.xxhash64(F.lit(7), body).alias("k2"))


def repeated_spans(docs: DataFrame, depth: int = DEPTH) -> DataFrame:
    """k1, k2, starts, ends, n_removed of every text with repeated strings."""
    ws = Workspace(docs.sparkSession, "substrings")
    texts = keyed(docs)
    parsed = ws.keep(parse(texts.where(F.octet_length("body") >= depth), depth), "phrases")
    phrases_whole, todo = narrow(ws, parsed, "phrases")
    ws.drop("phrases")
    small = ws.keep(cells(_with_bodies(texts, todo), depth), "cells", compact=True)
    cells_whole, todo = narrow(ws, small, "cells")
    ws.drop("cells")
    strings = ws.keep(suffixes(_with_bodies(texts, todo), depth), "strings", compact=True)
    again = strings.groupBy("h1", "h2").agg(F.count("*").alias("n")).where("n > 1").select("h1", "h2")
    parts = strings.where("alone").join(again, ["h1", "h2"]).select(*KEY, "lo", F.lit(1).alias("places"))
    whole = phrases_whole.unionByName(cells_whole)
    listed = whole.unionByName(parts).groupBy(*KEY).agg(F.collect_list(F.struct("lo", "places")).alias("listed"))
    return ws.keep(spans(listed, depth), "spans", compact=True)


def removals(docs: DataFrame, depth: int = DEPTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, starts, ends of every row. Only texts that keep a part are moved."""
    found = repeated_spans(docs, depth)
    texts = keyed(docs)
    sized = texts.select("doc_id", *KEY, F.octet_length("body").cast("long").alias("n_bytes"), F.sha2("body", 256).alias("whole"))
    joined = sized.join(found, KEY, "left")
    gone = joined.where(F.col("n_removed").isNull() | (F.col("n_removed") == F.col("n_bytes")))
    none = F.array().cast("array<long>")
    plain = gone.select("doc_id", "n_bytes", F.coalesce("n_removed", F.lit(0)).alias("n_removed"), F.coalesce(F.size("starts"), F.lit(0)).cast("long").alias("n_spans"), F.when(F.col("n_removed").isNull(), F.col("whole")).otherwise(F.sha2(F.lit(""), 256)).alias("kept_sha256"), F.coalesce("starts", none).alias("starts"), F.coalesce("ends", none).alias("ends"))
    partly = maybe_in(texts, found, "k1").join(found, KEY).where(F.col("n_removed") < F.octet_length("body"))

    def run(frames: Iterator) -> Iterator:
        import hashlib

        import pandas as pd

        for frame in frames:
            sizes, marks = [], []
            for text, starts, ends in zip(frame["body"], frame["starts"], frame["ends"], strict=True):
                data, at, h = memoryview(_bytes(text)), 0, hashlib.sha256()
                for s, e in zip(starts.tolist(), ends.tolist(), strict=True):
                    h.update(data[at:s])
                    at = e
                h.update(data[at:])
                sizes.append(len(data))
                marks.append(h.hexdigest())
            out = frame.drop(columns="body").assign(n_bytes=sizes, kept_sha256=marks)
            yield out

    cut = partly.select(F.col("doc_id").cast("string").alias("doc_id"), "body", "starts", "ends", "n_removed").mapInPandas(run, "doc_id string, starts array<long>, ends array<long>, n_removed long, n_bytes long, kept_sha256 string")
    cut = cut.select(F.col("doc_id").cast("long").alias("doc_id"), "n_bytes", "n_removed", F.size("starts").cast("long").alias("n_spans"), "kept_sha256", "starts", "ends")
    return plain.unionByName(cut)


def op4_prefix_free_parse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return removals(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
