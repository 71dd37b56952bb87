"""The near-copy stage against exact shingle sets of every pair."""

import random

import numpy as np

import corpus_pipeline
from partflow.llm import jaccard_dedup


def texts():
    rng = random.Random(11)
    vocab = [f"w{i}" for i in range(3000)]
    made = []
    for turn in range(30):
        base = rng.choices(vocab, k=rng.choice([6, 30, 60, 120, 400]))
        made.append(" ".join(base))
        for _ in range(4):
            copy = list(base)
            for _ in range(max(1, round(len(base) * rng.choice([0.008, 0.016, 0.02, 0.024, 0.03, 0.05])))):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            made.append(" ".join(copy))
        # About half of the shingles in common: no copy.
        made.append(" ".join(base[: len(base) * 2 // 3] + rng.choices(vocab, k=len(base) // 3)))
    return made + ["a b", "A  b", "c"]


def brute_force(made):
    """The least place of each text's group."""
    sets = []
    for t in made:
        w = (t or "").lower().split()
        sets.append({" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(made)))
    for i in range(len(made)):
        for j in range(i):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]) and root[i] != root[j]:
                keep, gone = sorted((root[i], root[j]))
                root = [keep if r == gone else r for r in root]
    return root


def test_near_stage_drops_near_copies_and_nothing_else(spark):
    made = texts()
    root = brute_force(made)
    assert 30 < sum(r != i for i, r in enumerate(root)) < 110
    frame = spark.createDataFrame(list(enumerate(made)), "doc_id long, text string").repartition(3)
    got = {r.doc_id for r in corpus_pipeline.near_stage(spark, frame, "").collect()}
    assert got == {i for i, r in enumerate(root) if i == r}


def test_classes_with_blocks(spark, monkeypatch):
    made = [None, "", " "] + texts()[:60]
    root = brute_force(made)
    frame = spark.createDataFrame(list(enumerate(made)), "doc_id long, text string")
    monkeypatch.setattr(jaccard_dedup, "BLOCK_SHINGLES", 200)
    assert {r.doc_id: r.component_id for r in jaccard_dedup.classes(frame).collect()} == dict(enumerate(root))
    assert jaccard_dedup.classes(frame.where("doc_id < 0")).count() == 0


def test_near_stage_goes_through_simhash(spark, monkeypatch):
    """With no min-hash key at all, pairs whose fingerprints are near are still found, and compared on their sets."""
    from pyspark.sql import functions as F

    made = [None, ""] + texts()
    sets = [jaccard_dedup.shingle_set(t) for t in made]
    sims = [jaccard_dedup.majority(s) for s in sets]
    near = [(i, j) for i in range(len(made)) for j in range(i) if len(sets[i]) and len(sets[j]) and (sims[i] ^ sims[j]).bit_count() <= 4]
    found = [(i, j) for i, j in near if 5 * len(np.intersect1d(sets[i], sets[j])) >= 4 * len(np.union1d(sets[i], sets[j]))]
    assert len(found) >= 5
    whole = jaccard_dedup.sketches
    monkeypatch.setattr(jaccard_dedup, "sketches", lambda *a: whole(*a).withColumn("keys", F.array().cast("array<long>")))
    frame = spark.createDataFrame(list(enumerate(made)), "doc_id long, text string").repartition(3)
    name = {r.doc_id: r.component_id for r in jaccard_dedup.classes(frame).collect()}
    # What fingerprints connect is one group, and inside it every pair counts.
    group = _roots(len(made), near)
    inside = [(i, j) for i in range(len(made)) for j in range(i) if group[i] == group[j] and len(sets[i]) and 5 * len(np.intersect1d(sets[i], sets[j])) >= 4 * len(np.union1d(sets[i], sets[j]))]
    assert name == dict(enumerate(_roots(len(made), inside + [(1, 0)])))
    kept = {r.doc_id for r in corpus_pipeline.near_stage(spark, frame, "").collect()}
    assert all(i not in kept for i, _ in found)


def test_forest_connects_what_all_pairs_connect():
    rng = np.random.default_rng(3)
    sets = [np.unique(rng.choice(60, 40, replace=False)).astype(np.uint64) for _ in range(30)] + [np.zeros(0, np.uint64)]
    sets += [s[rng.random(len(s)) < 0.9] for s in sets[:30] for _ in range(3)]
    join = lambda links: _roots(len(sets), links)
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if 5 * len(np.intersect1d(sets[i], sets[j])) >= 4 * len(np.union1d(sets[i], sets[j]))]
    links = jaccard_dedup.forest(sets)
    assert join(links) == join(pairs) and len(links) == len(sets) - len(set(join(pairs)))


def _roots(n, links):
    root = list(range(n))
    for a, b in links:
        keep, gone = sorted((root[a], root[b]))
        root = [keep if r == gone else r for r in root]
    return root
