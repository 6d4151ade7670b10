"""The Jaccard join against brute force where its bounds and classes are at work."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from stlayers.llm import jaccard, packed
from test_operators import brute_classes


def run(spark, rows, k=4, percent=85):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.jaccard_classes(df, k, percent).collect()}


@pytest.mark.parametrize("seed,rare,seen", [(1, 64, 16), (2, 1, 16), (3, 1, 1), (4, 3, 2)])
def test_groups_around_a_centre(spark, monkeypatch, seed, rare, seen):
    """Copies at all distances of a few bases, some of whose changes are shared: centre bounds, classes, hot tokens."""
    monkeypatch.setattr(jaccard, "RARE", rare)
    monkeypatch.setattr(packed, "SEEN", seen)
    monkeypatch.setattr(packed, "FLUSH", 3000)
    monkeypatch.setattr(packed, "BUCKET", 500)
    rng = random.Random(seed)
    texts = []
    for _ in range(4):
        base = [f"b{rng.randrange(10**6)}" for _ in range(rng.choice((60, 150, 300)))]
        changes = [(rng.randrange(len(base)), f"c{rng.randrange(10**6)}") for _ in range(8)]
        for _ in range(22):
            copy = list(base)
            for _ in range(rng.randint(0, max(1, len(base) // 40))):
                at, word = rng.choice(changes) if rng.random() < 0.5 else (rng.randrange(len(copy)), f"d{rng.randrange(10**6)}")
                copy[at] = word
            cut = rng.randint(0, len(copy) // 10)
            texts.append(" ".join(copy[: len(copy) - cut] if rng.random() < 0.4 else copy))
    rows = list(enumerate(texts))
    k, percent = (5, 80) if seed % 2 else (4, 85)
    assert run(spark, rows, k, percent) == brute_classes(rows, k, percent)


def test_long_texts_and_frequent_words(spark, monkeypatch):
    """Sets of 20,000 tokens that many documents hold: entries stay in proportion to the set."""
    monkeypatch.setattr(jaccard, "RARE", 2)
    monkeypatch.setattr(jaccard, "CHUNK", 10_000)
    rng = random.Random(5)
    base = [f"w{rng.randrange(3000)}" for _ in range(20_000)]
    texts = []
    for share in (0, 0.001, 0.005, 0.02, 0.03, 0.05, 0.05, 0.2, 0.5):
        copy = list(base)
        for at in rng.sample(range(len(copy)), int(share * len(copy))):
            copy[at] = f"x{rng.randrange(10**7)}"
        texts.append(" ".join(copy))
    texts += [" ".join(base[:18_000]), " ".join(base[:15_000]), "y " * 70_000 + "z", "q" * 90_000]
    rows = list(enumerate(texts))
    assert run(spark, rows) == brute_classes(rows, 4, 85)


def test_entries_grow_with_the_set_and_not_its_square():
    sizes = [1_000, 4_000, 16_000]
    counts = []
    for n in sizes:
        hs = np.random.default_rng(n).integers(-(2**62), 2**62, n)
        counts.append(len(jaccard.index_entries(n, np.full(n, 1000), hs, 85)))
    assert all(c < 12 * n for c, n in zip(counts, sizes))


def test_words_and_sets_of_odd_texts():
    texts = [None, "", " \n\t\x0b\x0c\r", "A", "a b", "É é İ 漢字 a\x85b", "x" * 9000, "The the THE " * 5, "a b c d e"]
    sizes = [0, 0, 0, 1, 1, 2, 1, 1, 2]
    apart = [jaccard.gram_sets([t], 4)[0].tolist() for t in texts]
    assert [len(s) for s in apart] == sizes
    together = [s.tolist() for s in jaccard.gram_sets(texts, 4)]
    assert apart == together


def test_a_doc_id_with_two_texts_loses_the_copy_only(spark):
    one, two = "alpha beta gamma delta epsilon zeta eta theta " * 2, "ein ganz anderer Text mit vielen neuen Worten und mehr davon"
    df = spark.createDataFrame([(1, one), (2, one), (2, two), (2, two), (None, one)], "doc_id long, text string").withColumn("t", F.lit(3)).withColumn("k1", F.lit("x"))
    left = sorted((str(r["doc_id"]), r["text"]) for r in jaccard.keep_representatives(df).collect())
    assert left == sorted([("1", one), ("2", two), ("2", two), ("None", one)])
    assert jaccard.keep_representatives(df).columns == df.columns
