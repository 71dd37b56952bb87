r"""Near-duplicates by the exact Jaccard similarity of word-shingle sets.

Candidates come from SimHash: a text has the fingerprint of its shingle set, and the deletion-variant index of
:mod:`partflow.llm.simhash_dedup` finds every pair of fingerprints at most its BITS apart. A pair at the threshold is
often further apart than that, so min-hash bands add to them: a text has BANDS keys of ROWS minima of its shingle hashes
each, and texts that share a key are candidates too. A pair at a similarity of s shares one with chance
1 - (1 - s^ROWS)^BANDS: all but two in a million pairs at 0.8, and more of those above. Every candidate is then compared
on whole shingle sets, so no pair below the threshold is linked, and a pair at or above it is lost only where its
fingerprints are further apart than BITS and it shares no key.

Skew. Equal sets collapse before the index, equal fingerprints before theirs. A key gives links to its least member, not pairs; the components of those
links (star contraction) are the groups to compare, and a text travels to its group once. A group of more than
BLOCK_SHINGLES shingles is cut into blocks, and every pair of blocks is a unit of its own, so no group is gathered in one
task. A unit gives a spanning forest of its links. No candidate is dropped.

Defined results. Null and blank texts have the empty set and are one class. A text of fewer words than a shingle is one
shingle. Rows are told apart by doc_id, which may be null, and ``mark``, the hash of the text; rows that repeat both
share a result row each. A class is named by its least doc_id (nulls last), then least mark. An empty table gives no
rows. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, maybe_in
from partflow.llm.simhash_dedup import SEED, _cuts, majority, near_links, shingle_hashes
from partflow.operators.components import connected_components

WORDS = 5
#: The threshold, as a ratio of whole numbers.
NUMERATOR, DENOMINATOR = 4, 5
ROWS, BANDS = 7, 56
#: Shingles of a block of a group (8 bytes each).
BLOCK_SHINGLES = 1 << 20
#: Shingles hashed at once (each takes 8 ROWS BANDS bytes).
CHUNK = 1 << 11
#: Rows whose shingle sets are held at once.
ROWS_AT_ONCE = 512


def shingle_set(text: str | None, words: int = WORDS):
    """Sorted distinct hashes of the word shingles."""
    import numpy as np

    return np.unique(shingle_hashes(text, words))


def multipliers(rows: int = ROWS, bands: int = BANDS):
    """An odd multiplier for each minimum."""
    import numpy as np

    return np.random.default_rng(SEED).integers(0, 1 << 64, rows * bands, np.uint64) | np.uint64(1)


def band_keys(hashes, factors, rows: int = ROWS):
    """A 64-bit key of each band of a shingle set; none of the empty set."""
    import numpy as np
    from xxhash import xxh64_intdigest

    if not len(hashes):
        return np.zeros(0, "<i8")
    least = np.full(len(factors), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), CHUNK):
        np.minimum(least, (hashes[at : at + CHUNK, None] * factors).min(axis=0), out=least)
    bands = least.reshape(-1, rows)
    return np.array([xxh64_intdigest(band.tobytes(), i) for i, band in enumerate(bands)], "<u8").view("<i8")


def sketches(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, mark, fp (the hash of the shingle set), n (shingles in it), sim (its SimHash) and keys (of its bands) of every row."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa
        from xxhash import xxh64_intdigest

        factors, names = multipliers(), ["doc_id", "mark", "fp", "n", "sim", "keys"]
        for batch in batches:
            # Texts stay in the Arrow batch; a few hundred are strings at a time.
            for at in range(0, batch.num_rows, ROWS_AT_ONCE):
                part = batch.slice(at, ROWS_AT_ONCE)
                sets = [shingle_set(text, words) for text in part.column("text").to_pylist()]
                fps = np.array([xxh64_intdigest(s.tobytes(), SEED) for s in sets], "<u8").view("<i8")
                sims = np.array([majority(s) for s in sets], "<u8").view("<i8")
                keys = pa.array([band_keys(s, factors) for s in sets], pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("mark"), pa.array(fps, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(sims, pa.int64()), keys], names=names)

    rows = docs.select("doc_id", F.xxhash64("text").alias("mark"), "text")
    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), "mark", "text").mapInArrow(run, "doc_id long, mark long, fp long, n long, sim long, keys array<long>")


def simhash_links(ws: Workspace, sets: DataFrame) -> DataFrame:
    """Links (a, b) that connect the same sets (fp, n, sim) as all pairs of fingerprints within BITS do. The empty set has none."""
    full = sets.where("n > 0").select("fp", "sim")
    sims = ws.keep(full.groupBy("sim").agg(F.min("fp").alias("lead"), F.max("fp").alias("last")), "sims", merge=True)
    lead = lambda end, name: sims.select(F.col("sim").alias(end), F.col("lead").alias(name))
    near = near_links(sims.select(F.col("sim").alias("fp"))).join(lead("a", "x"), "a").join(lead("b", "y"), "b")
    equal = full.join(sims.where("lead <> last").select("sim", "lead"), "sim").where("fp <> lead")
    return near.select(F.col("x").alias("a"), F.col("y").alias("b")).unionByName(equal.select(F.col("lead").alias("a"), F.col("fp").alias("b")))


def candidate_groups(ws: Workspace, sets: DataFrame) -> DataFrame:
    """fp and grp of every set (fp, n, sim, keys) that has a candidate: those near by SimHash and those that share a key are in one group."""
    near = ws.keep(simhash_links(ws, sets), "near", merge=True)
    index = ws.keep(sets.select("fp", F.explode("keys").alias("key")), "index", merge=True)
    shared = ws.keep(index.groupBy("key").agg(F.min("fp").alias("lead"), F.max("fp").alias("last")).where("lead <> last").select("key", "lead"), "shared", merge=True)
    links = maybe_in(index, shared, "key").join(shared, "key").where("fp <> lead").select(F.col("lead").alias("a"), F.col("fp").alias("b")).unionByName(near).distinct()
    return connected_components(ws.keep(links, "candidates", merge=True)).select(F.col("node").alias("fp"), F.col("component").alias("grp"))


def similar(common, one, others):
    """Whether sets of sizes ``one`` and ``others`` with ``common`` members reach the threshold."""
    return DENOMINATOR * common >= NUMERATOR * (one + others - common)


def forest(sets: list) -> list[tuple[int, int]]:
    """A spanning forest of the links among sets (sorted arrays): pairs of places."""
    import numpy as np

    sizes = np.array([len(s) for s in sets], np.int64)
    left, links = np.ones(len(sets), bool), []
    held, values, owner = 0, None, None
    for start in range(len(sets)):
        if not left[start]:
            continue
        left[start], queue = False, [start]
        while queue:
            at = queue.pop()
            rest = np.flatnonzero(left)
            if not len(rest):
                return links
            if values is None or 2 * len(rest) <= held:
                held, values, owner = len(rest), np.concatenate([sets[i] for i in rest]), np.repeat(rest, sizes[rest])
                order = np.argsort(values, kind="stable")
                values, owner = values[order], owner[order]
            low, high = np.searchsorted(values, sets[at], "left"), np.searchsorted(values, sets[at], "right")
            n = high - low
            spots = np.repeat(low - (np.cumsum(n) - n), n) + np.arange(n.sum())
            common = np.bincount(owner[spots], minlength=len(sets))
            near = np.flatnonzero(left & similar(common, sizes[at], sizes))
            left[near] = False
            queue.extend(near.tolist())
            links.extend((at, i) for i in near.tolist())
    return links


def exact_links(members: DataFrame, words: int = WORDS) -> DataFrame:
    """Links (a, b) that connect the same sets as all pairs at the threshold or above within a group do.

    ``members``: grp, fp, n, text, a row for each set or more.
    """
    ws = Workspace(members.sparkSession, "jaccard")
    sums = members.groupBy("grp").agg(F.ceil(F.sum("n") / BLOCK_SHINGLES).cast("int").alias("blocks"))
    large = ws.keep(sums.where("blocks > 1"), "large", merge=True)
    placed = members.join(large, "grp", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    own = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("y")
    units = placed.withColumn("x", own).select(F.col("grp").alias("key"), "fp", "text", "x", other).select("key", F.least("x", "y").alias("i"), F.greatest("x", "y").alias("j"), "fp", "text")

    def links_of(rows, cuts) -> list:
        bounds = [0, *cuts, len(rows)]
        fps, texts, out = rows["fp"].tolist(), rows["text"].tolist(), []
        for s, e in zip(bounds[:-1], bounds[1:], strict=True):
            place = {fps[i]: i for i in range(s, e)}
            names = list(place)
            out += [(min(names[a], names[b]), max(names[a], names[b])) for a, b in forest([shingle_set(texts[place[f]], words) for f in names])]
        return out

    def search(frames: Iterator) -> Iterator:
        import pandas as pd

        rest = None
        for frame in frames:
            rest = frame if rest is None else pd.concat([rest, frame], ignore_index=True)
            cuts = _cuts(rest).tolist()
            if cuts:
                yield pd.DataFrame(links_of(rest.iloc[: cuts[-1]], cuts[:-1]), columns=["a", "b"], dtype="int64")
                rest = rest.iloc[cuts[-1] :]
        if rest is not None and len(rest):
            yield pd.DataFrame(links_of(rest, []), columns=["a", "b"], dtype="int64")

    return units.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j").mapInPandas(search, "a long, b long").distinct()


def classes(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, mark, component_id and component_mark of every row of ``docs``: the row that names its class."""
    ws = Workspace(docs.sparkSession, "jaccard")
    marks = ws.keep(sketches(docs, words), "sketches", compact=True)
    name = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark")
    sets = ws.keep(marks.groupBy("fp").agg(F.min(name).alias("first"), F.first("n").alias("n"), F.first("sim").alias("sim"), F.first("keys").alias("keys")), "sets", merge=True)
    groups = ws.keep(candidate_groups(ws, sets), "groups", merge=True)
    ws.drop("sims", "near", "index", "shared", "candidates")
    row = F.xxhash64("doc_id", "mark").alias("row")
    picked = ws.keep(sets.join(groups, "fp").select("fp", "n", "grp", "first.doc_id", "first.mark").select("fp", "n", "grp", "doc_id", "mark", row), "picked", merge=True)
    texts = docs.select(F.col("doc_id").alias("_doc"), F.xxhash64("text").alias("_mark"), "text").withColumn("_row", F.xxhash64("_doc", "_mark"))
    texts = maybe_in(texts, picked.select(F.col("row").alias("_row")), "_row")
    same = (F.col("row") == F.col("_row")) & F.col("doc_id").eqNullSafe(F.col("_doc")) & (F.col("mark") == F.col("_mark"))
    members = ws.keep(texts.join(picked, same).select("grp", "fp", "n", "text"), "members", merge=True)
    parts = ws.keep(connected_components(ws.keep(exact_links(members, words), "links", merge=True)), "parts", merge=True)
    ws.drop("members", "picked", "groups", "links")
    rooted = sets.select("fp", "first").join(parts.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("component", "fp"))
    names = rooted.groupBy("root").agg(F.min("first").alias("name"))
    named = rooted.select("fp", "root").join(names, "root").select("fp", "name")
    found = marks.select("doc_id", "mark", "fp").join(named, "fp").select("doc_id", "mark", F.col("name.doc_id").alias("component_id"), F.col("name.mark").alias("component_mark"))
    out = ws.keep(found, "classes", merge=True)
    ws.drop("sketches", "sets", "parts")
    return out
