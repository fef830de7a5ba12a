"""Stages of the pipeline against plain versions of what they promise."""

from __future__ import annotations

import itertools
import random
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

import corpus_pipeline
from tightgraph.llm import overlap, simhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")
COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text):
    words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text))
    return {" ".join(words[k : k + 5]) for k in range(len(words) - 4)} or ({" ".join(words)} if words else set())


def kept_of(texts):
    """Ids that stay: the smallest of each component of pairs with Jaccard similarity 0.8 or more."""
    sets = {k: shingles(t) for k, t in texts.items()}
    root = {k: k for k in sets}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a, b in itertools.combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        if 5 * min(len(x), len(y)) >= 4 * max(len(x), len(y)) and 5 * (both := len(x & y)) >= 4 * (len(x) + len(y) - both):
            p, q = sorted((find(a), find(b)))
            root[q] = p
    return {k for k in sets if find(k) == k}


def test_near_dedup_finds_all_similar_pairs(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    kept = {r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, docs, "").collect()}
    assert kept == kept_of({r.doc_id: r.text for r in docs.collect()})
    assert len(kept & {2, 56}) == 1


def test_near_dedup_at_the_bound(spark):
    """Sets of 90 shingles with one changed word in every place, near and beyond 0.8, beside crowds that share a passage."""
    rng = random.Random(7)
    texts = {}
    for family in range(12):
        words = [f"w{rng.randrange(10_000)}" for _ in range(94)]
        for copy in range(4):
            other = list(words)
            for at in rng.sample(range(94), copy % 3):
                other[at] = "changed"
            texts[len(texts)] = " ".join(other)
    passage = " ".join(f"p{k}" for k in range(40))
    for k in range(40):
        texts[len(texts)] = passage + " " + " ".join(f"q{rng.randrange(10_000)}" for _ in range(rng.randrange(1, 20)))
    frame = spark.createDataFrame([(k, t, "en", "a", len(t)) for k, t in texts.items()], COLUMNS)
    kept = {r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, frame, "").collect()}
    assert kept == kept_of(texts)


def crowd(rng, copies, length, most_changes):
    """Copies of one text with up to ``most_changes`` changed words each."""
    words = [f"w{rng.randrange(10_000)}" for _ in range(length)]
    for _ in range(copies):
        other = list(words)
        for at in rng.sample(range(length), rng.randrange(most_changes + 1)):
            other[at] = f"c{rng.randrange(10_000)}"
        yield " ".join(other)


def test_near_dedup_of_a_crowd(spark, monkeypatch):
    """Copies of one text, similar to some of the others only, in small blocks."""
    monkeypatch.setattr(overlap, "BLOCK", 64)
    monkeypatch.setattr(overlap, "GATHER", 200)
    texts = dict(enumerate(crowd(random.Random(3), 150, 120, 7)))
    frame = spark.createDataFrame([(k, t, "en", "a", len(t)) for k, t in texts.items()], COLUMNS)
    kept = {r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, frame, "").collect()}
    assert kept == kept_of(texts) and 1 < len(kept) < 100


def test_cross_pairs_are_those_of_different_components():
    rows = pa.table({"h": [1, 1, 1, 1, 2, 3, 3], "node": [1, 2, 3, 4, 5, 6, 7], "n": [10] * 7, "place": [0] * 7, "spare": [1] * 7, "rank": [1, 1, 2, 1, 1, 2, 2], "component": [1, 1, 3, 4, 5, 6, 7]})
    found = {p for b in overlap._cross_pairs(0.8)(iter(rows.to_batches())) for p in zip(*(c.to_pylist() for c in b.columns))}
    assert found == {(1, 3), (2, 3), (1, 4), (2, 4)}  # 3 and 4, 6 and 7: the smaller node's shingle is no first one


def test_sketches_leave_similar_sets_and_refute_the_others():
    """Sets of 300 with a share of other shingles: no pair of similarity 0.8 is lost, no row is made of one of 0.6."""
    rng = np.random.default_rng(5)
    base, sets = rng.integers(0, 1 << 63, 300).astype(np.uint64), []
    for changed in (0, 20, 33, 75, 90):
        sets += [np.concatenate((base[changed:], rng.integers(0, 1 << 63, changed).astype(np.uint64))) for _ in range(3)]
    rows = pa.table({"h": [1] * 15, "node": range(15), "n": [300] * 15, "place": [0] * 15, "spare": [1] * 15, "rank": [1] * 15, "component": range(15), "sketch": [overlap.sketch(s).tobytes() for s in sets]})
    pairs = lambda run, table: {p for b in run(iter(table.to_batches())) for p in zip(*(c.to_pylist() for c in b.columns))}
    made = pairs(overlap._cross_pairs(0.8, True), rows)
    both = lambda a, b: len(np.intersect1d(sets[a], sets[b]))
    similar = {(a, b): both(a, b) / (600 - both(a, b)) for a in range(15) for b in range(a + 1, 15)}
    assert {p for p, s in similar.items() if s >= 0.8} <= made and len(made) < len(similar) / 2
    assert not {p for p in made if similar[p] < 0.7}
    assert len(pairs(overlap._cross_pairs(0.8), rows.drop(["sketch"]))) == len(similar)


def test_near_dedup_of_repeated_and_missing_ids(spark):
    one, two, three = ("a b c d e f g", "h i j k l m n", "o p q r s t u")
    rows = [(1, one), (2, two), (2, three), (1, one), (None, one), (None, "v w x y z"), (None, "V w x y z"), (3, None), (4, "")]
    for stage in (corpus_pipeline.drop_near_duplicates, lambda s, d, _: simhash.keep_one(d)):
        # Names that clash with whatever the stage adds.
        frame = spark.createDataFrame([(*r, "en", "a", 1) for r in rows], COLUMNS).withColumns({c: F.lit(5) for c in ("class_id", "Class_Key", "key", "component", "n")})
        out = stage(spark, frame.select("doc_id", "text", "lang", "source", "n_chars"), "") if stage is corpus_pipeline.drop_near_duplicates else stage(spark, frame, "")
        kept = sorted((r.doc_id or 0, (r.text or "").lower()) for r in out.collect())
        assert kept == [(0, "v w x y z"), (1, one), (2, two), (2, three), (3, "")]


def test_language_stage_counts_all_rows(spark):
    """A language whose only documents are in the third that op5 holds out has a profile all the same."""
    english = "The river of the town and the road to the hill is that which it was for on are with be. " * 8
    odd = "zq xv kj wq zx vk qj xw zzq xxv kkj wwq jq vx " * 8
    rows = [(k, odd if zlib.crc32(str(k).encode()) % 3 == 1 else english) for k in range(30)]
    frame = spark.createDataFrame([(k, t, "en" if t is english else "zz", "a", len(t)) for k, t in rows], COLUMNS)
    kept = {r.doc_id for r in corpus_pipeline.identify_language(spark, frame, "").collect()}
    assert kept == set(range(30))
