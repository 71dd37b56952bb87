"""Every stage of the pipeline on null and repeated doc_ids."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from partflow.llm import mixture

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words(seed, n=40):
    rnd = random.Random(seed)
    return " ".join(rnd.choice(["the", "and", "of", "that", "with", "river", "house", "light", "seven", "green"]) + str(rnd.randrange(50)) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i % 25, words(i), "en", ["a", "b", None][i % 3]) for i in range(60)]
    rows += [(None, words(100 + i), "en", "a") for i in range(6)]
    rows += [(3, words(200), "en", "b"), (3, words(200), "en", None), rows[0], rows[60], (4, None, "en", "a"), (None, "", "en", "b")]
    return spark.createDataFrame([(i, t, g, s, None if t is None else len(t)) for i, t, g, s in rows], SCHEMA).repartition(3)


def bag(frame):
    return Counter(tuple(r) for r in frame.collect())


def test_language_stage(spark, docs):
    kept = corpus_pipeline.language_stage(spark, docs, "")
    assert bag(kept) == Counter({r: n for r, n in bag(docs).items() if (r[1] or "").strip()})


def test_exact_stage(spark, docs):
    got = bag(corpus_pipeline.exact_stage(spark, docs, ""))
    want = {}
    for i, t, *_ in docs.collect():
        want.setdefault(t or "", []).append(i)
    assert Counter((i, t or "") for i, t, *_ in got.elements()) == Counter((min((i for i in ids if i is not None), default=None), t) for t, ids in want.items())


def test_near_stage(spark, docs):
    # A near copy of doc 1, under an id whose other texts are no copies, and two near copies without an id.
    more = [(2, words(1) + " end", "en", "a", 0), (1, words(1, 40) + " fin", "en", "a", 0), (None, words(100) + " end", "en", "a", 0)]
    frame = docs.where("length(text) > 0").dropDuplicates(["doc_id", "text"])
    both = frame.unionByName(spark.createDataFrame(more, SCHEMA))
    got = Counter((r.doc_id, r.text) for r in corpus_pipeline.near_stage(spark, both, "").collect())
    ones = [(1, words(1)), (1, more[1][1])]
    twos = [(None, words(100)), (None, more[2][1])]
    assert sum(got[x] for x in ones) == 1 and sum(got[x] for x in twos) == 1 and (2, more[0][1]) not in got
    rest = Counter((r.doc_id, r.text) for r in frame.collect())
    assert {x: n for x, n in got.items() if x not in ones + twos} == {x: n for x, n in rest.items() if x not in ones + twos}


def test_mixture_stage(spark, docs):
    taken = mixture.plan(docs, mark=F.xxhash64(F.struct("*")))
    passes = Counter()
    for r in taken.collect():
        passes[r["passes"]] += 1
    got = bag(corpus_pipeline.mixture_stage(spark, docs, ""))
    have = bag(docs)
    assert set(got) <= set(have) and all(n <= 2 * have[r] for r, n in got.items())
    assert sum(got.values()) == sum(p * n for p, n in passes.items())
    # Sources a and null are taken whole, at least once: no text is lost, whatever its id.
    for source in {r[3] for r in have}:
        size = sum(n * len((r[1] or "").split()) for r, n in have.items() if r[3] == source)
        took = sum(n * len((r[1] or "").split()) for r, n in got.items() if r[3] == source)
        target = next(r["target"] for r in taken.collect() if r["source"] == source)
        assert abs(took - target) <= 40
        if target >= size:
            assert all(got[r] >= n for r, n in have.items() if r[3] == source)


def test_packing_stage(spark, docs):
    from tokenizers import Tokenizer

    from partflow.llm import packing

    t = Tokenizer.from_file(packing.vocabulary())
    tokens = Counter()
    for r in corpus_pipeline.packing_stage(spark, docs, "").collect():
        tokens[r["doc_id"]] += r["length"]
    want = Counter()
    for i, text, *_ in docs.collect():
        want[i] += len(t.encode(text or "", add_special_tokens=False).ids) + 1
    assert tokens == want
