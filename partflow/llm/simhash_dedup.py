r"""SimHash near-duplicates by deletion-variant signatures.

A fingerprint is the majority of the 64 bits of the XXH64 of a text's word shingles. To find all pairs at most
``bits`` = 2 s - 1 or fewer bits apart, it is cut into s segments (3 for up to 5 bits), so that in one of them a
pair differs in at most one bit. Every segment is indexed under each of its variants with one bit deleted: segments at
most one bit apart share the variant at that bit. Fingerprints that share a key are verified in full.

Skew. Equal fingerprints collapse before the index. Each key gives a spanning forest of its links, not the links, so no
group is emitted as pairs. A key held by more than 2 BLOCK fingerprints is cut into blocks, and every pair of blocks is
a unit of its own, so no group is gathered in one task. Components come from star contraction. No candidate is dropped.

:func:`similar_classes` is for similarities below what 64 bits tell apart: each text has a second fingerprint, both are
indexed, and candidates are verified on the 128 bits together.

Defined results. A null or blank text has the fingerprint zero and links like any other. A text of fewer words than a
shingle is one shingle. Repeated rows get a row each. Rows with a null doc_id are linked, but name no component while
another row can; a component of such rows alone is null. An empty table gives no rows. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.operators.components import connected_components
from partflow.llm.common import Workspace, table

WORDS = 4
BITS = 4
SEED = 42
BLOCK = 2048
#: Shingles and bits of 128 that stand for a similarity of 0.8, and the bits of 64 that each index is cut for.
SIMILAR_WORDS = 5
SIMILAR_BITS = 24
INDEX_BITS = 5
#: Odd multiplier of the second fingerprint.
SECOND = 0x9E3779B97F4A7C15


def shingle_hashes(text: str | None, words: int = WORDS):
    """XXH64 of each word shingle. Letters A-Z are lowered; words are runs without ASCII blanks."""
    import numpy as np
    from xxhash import xxh64_intdigest

    split = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not split:
        return np.zeros(0, "<u8")
    joined = b" ".join(split)
    if len(split) <= words:
        return np.array([xxh64_intdigest(joined, SEED)], "<u8")
    ends = np.cumsum(np.fromiter(map(len, split), np.int64, len(split)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    pairs = zip(starts[: len(split) - words + 1].tolist(), ends[words - 1 :].tolist(), strict=True)
    return np.fromiter((xxh64_intdigest(joined[s:e], SEED) for s, e in pairs), "<u8", len(split) - words + 1)


def majority(hashes) -> int:
    """The bits set in over half of ``hashes``."""
    import numpy as np

    votes = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        votes += np.unpackbits(hashes[at : at + (1 << 15)].view("u1").reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * votes > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, words: int = WORDS) -> int:
    """Unsigned 64-bit fingerprint."""
    return majority(shingle_hashes(text, words))


def second_fingerprint(hashes) -> int:
    """The majority of other 64 bits of each shingle: those of its hash, multiplied and folded."""
    import numpy as np

    mixed = (hashes ^ (hashes >> np.uint64(32))) * np.uint64(SECOND)
    return majority((mixed ^ (mixed >> np.uint64(29))) * np.uint64(SECOND))


def fingerprints(docs: DataFrame, words: int = WORDS, second: bool = False) -> DataFrame:
    """doc_id and fp (the fingerprint as a signed long) of every row, and fp2 with ``second``.

    With ``second``, a repeated shingle counts once: similarity is of sets.
    """

    def run(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        for frame in frames:
            marks = []
            for text in frame["text"]:
                hashes = shingle_hashes(text, words)
                hashes = np.unique(hashes) if second else hashes
                marks.append([majority(hashes), second_fingerprint(hashes)] if second else [majority(hashes)])
            columns = np.array(marks, "<u8").reshape(len(frame), len(names)).view("<i8")
            yield pd.DataFrame({"doc_id": frame["doc_id"]} | {name: columns[:, i] for i, name in enumerate(names)})

    names = ["fp", "fp2"] if second else ["fp"]
    schema = "doc_id string, " + ", ".join(f"{name} long" for name in names)
    return docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text").mapInPandas(run, schema).select(F.col("doc_id").cast("long").alias("doc_id"), *names)


def segments(bits: int) -> list[tuple[int, int]]:
    """(offset, width) of the segments, the fewest of which one differs by at most one bit."""
    count = max(2, bits // 2 + 1)
    widths = [64 // count + (i < 64 % count) for i in range(count)]
    return [(sum(widths[:i]), w) for i, w in enumerate(widths)]


def variants(fp: Column, bits: int, slot: int = 0) -> Column:
    """The keys of a fingerprint: for each bit of each segment, the segment without it, under a number of its own from ``slot``."""
    keys = []
    for offset, width in segments(bits):
        value = F.shiftrightunsigned(fp, offset).bitwiseAND(F.lit((1 << width) - 1))
        for bit in range(width):
            keys.append(F.lit(slot << 40).bitwiseOR(value.bitwiseAND(F.lit(((1 << width) - 1) ^ (1 << bit)))))
            slot += 1
    return F.array(*[k.cast("long") for k in keys])


def _near(one, others, bits: int):
    """Which ``others`` are near ``one``; rows of one or two fingerprints.

    Two fingerprints are compared as 128 bits. Sparse ones (few shingles, of an even number) are nearer by chance, so
    fewer bits may differ there, in proportion to the fewer bits set.
    """
    import numpy as np

    apart = np.bitwise_count(one ^ others).sum(axis=-1, dtype=np.int64)
    if others.shape[-1] == 1:
        return apart <= bits
    held = np.minimum(np.bitwise_count(one).sum(axis=-1, dtype=np.int64), np.bitwise_count(others).sum(axis=-1, dtype=np.int64))
    return 64 * apart <= bits * np.minimum(held, 64)


def _trees(values, bits: int) -> list[tuple[int, int]]:
    """A spanning forest of the links among a key's fingerprints."""
    import numpy as np

    links, left = [], np.ones(len(values), bool)
    marks = values.view(np.uint64)
    for start in range(len(values)):
        if not left[start]:
            continue
        left[start], queue = False, [start]
        while queue:
            at = queue.pop()
            near = np.flatnonzero(left & _near(marks[at], marks, bits))
            left[near] = False
            queue.extend(near.tolist())
            links.extend((int(values[at, 0]), int(values[i, 0])) for i in near)
    return links


def near_links(marks: DataFrame, bits: int = BITS, index_bits: int | None = None) -> DataFrame:
    """Links (a, b) that connect the same fingerprints ``fp`` (distinct) as all pairs at most ``bits`` apart do.

    With a column ``fp2``, both fingerprints are indexed for ``index_bits`` and ``bits`` counts in both together.
    """
    names = [name for name in ("fp", "fp2") if name in marks.columns]
    keys = F.concat(*[variants(F.col(name), index_bits or bits, 64 * i) for i, name in enumerate(names)])
    index = marks.select(*names, F.explode(keys).alias("key"))
    hot = index.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > 2 * BLOCK).select("key", F.expr(f"cast(ceil(n / {BLOCK}) as int)").alias("blocks"))
    hot = Workspace(marks.sparkSession, "simhash").keep(hot, "hot")
    held = index.join(hot, "key", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    own = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("y")
    units = held.withColumn("x", own).select("key", *names, "x", other).select("key", F.least("x", "y").alias("i"), F.greatest("x", "y").alias("j"), *names)

    def search(frames: Iterator) -> Iterator:
        import pandas as pd

        rest = None
        for frame in frames:
            rest = frame if rest is None else pd.concat([rest, frame], ignore_index=True)
            cuts = _cuts(rest)
            if len(cuts):
                yield _links(rest.iloc[: cuts[-1]], cuts[:-1], bits, names)
                rest = rest.iloc[cuts[-1] :]
        if rest is not None and len(rest):
            yield _links(rest, [], bits, names)

    return units.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j").mapInPandas(search, "a long, b long").distinct()


def _cuts(rows):
    """Where a unit (key, i, j) of sorted rows ends and the next begins."""
    import numpy as np

    unit = rows[["key", "i", "j"]].to_numpy()
    return np.flatnonzero((unit[1:] != unit[:-1]).any(axis=1)) + 1


def _links(rows, cuts, bits: int, names: list[str]):
    """Links of whole units: those of two fingerprints at once, the others by their spanning forests."""
    import numpy as np
    import pandas as pd

    fps = np.ascontiguousarray(rows[names].to_numpy())
    bounds = np.concatenate([[0], cuts, [len(fps)]]).astype(np.int64)
    n = np.diff(bounds)
    a, b = fps[bounds[:-1][n == 2]], fps[bounds[:-1][n == 2] + 1]
    near = _near(a.view(np.uint64), b.view(np.uint64), bits)
    links = [link for s, e in zip(bounds[:-1][n > 2].tolist(), bounds[1:][n > 2].tolist(), strict=True) for link in _trees(fps[s:e], bits)]
    both = np.concatenate([np.stack([a[near, 0], b[near, 0]], 1), np.array(links, np.int64).reshape(-1, 2)])
    return pd.DataFrame({"a": both.min(1), "b": both.max(1)})


def classes(docs: DataFrame, words: int = WORDS, bits: int = BITS) -> DataFrame:
    """doc_id, fp and component_id of every row of ``docs``."""
    return _classes(docs, words, bits, False)


def similar_classes(docs: DataFrame, words: int = SIMILAR_WORDS, bits: int = SIMILAR_BITS) -> DataFrame:
    """doc_id, fp and component_id, texts being linked at about ``bits`` of 128 bits: a similarity of 0.8 or more.

    A pair at a shingle similarity of 0.8 is about 19 of 128 bits apart, unrelated texts about 64. Candidates share a
    variant of one of six segments of 21 or 22 bits: pairs up to 5 bits apart in either fingerprint do always, pairs
    further apart mostly do. Texts with equal first fingerprints are one class.
    """
    return _classes(docs, words, bits, True)


def _classes(docs: DataFrame, words: int, bits: int, second: bool) -> DataFrame:
    ws = Workspace(docs.sparkSession, "simhash")
    marks = ws.keep(fingerprints(docs, words, second), "fingerprints")
    more = [F.min("fp2").alias("fp2")] if second else []
    least = ws.keep(marks.groupBy("fp").agg(F.min("doc_id").alias("first"), *more), "distinct")
    links = near_links(least.drop("first"), bits, INDEX_BITS if second else None)
    parts = ws.keep(connected_components(links), "parts")
    rooted = least.join(parts.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("component", "fp"))
    names = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    return marks.select("doc_id", "fp").join(rooted.select("fp", "root").join(names, "root").select("fp", "component_id"), "fp")


def op3_deletion_variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
