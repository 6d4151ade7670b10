"""The stages on odd rows and empty tables, and the near-duplicate and line stages against brute force."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from test_operators import LOW, ODD, brute_classes

NAMES = ["row", "kept", "t", "n", "k1", "rep", "copies", "rate", "size", "keys", "words", "hash"]


def table_of(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name in NAMES:
        df = df.withColumn(name, F.lit(f"user's {name}"))
    return df


def odd_rows():
    rows = [(i, t, "en", f"s{i % 3}", len(t or "")) if not isinstance(t, tuple) else (None, t[1], None, None, None) for i, t in enumerate(ODD)]
    rows += [(3, "a", "en", "s0", 1), (3, "a", "en", "s0", 1), (900, None, None, None, None), (901, "words of a document whose source is not known " * 3, None, None, None)]
    shared = "a line that many of these documents hold in common"
    rows += [(1000 + i, f"{shared}\nits own text number {i} with some words of its own {i * 7919}", "en", "hot", 60) for i in range(30)]
    return rows


@pytest.fixture()
def labelled(spark, tmp_path):
    spark.createDataFrame([(i, 1, int(i % 9 == 0)) for i in range(1000, 1030)] + [(None, None, None)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    return str(tmp_path)


def test_stages_on_odd_rows(spark, labelled):
    docs = table_of(spark, odd_rows())
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs.count()
        docs = spark.createDataFrame(stage(spark, docs, labelled).collect(), docs.schema)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars", *NAMES], name
        assert all(r[c] == f"user's {c}" for r in docs.collect() for c in NAMES), name
        assert name == "mixing" or docs.count() <= before
    last = corpus_pipeline.STAGES[-1][1](spark, docs, labelled)
    assert last.count() == docs.count() and last.where("n_tokens <> size(ids)").count() == 0


def test_stages_on_an_empty_table(spark, labelled):
    docs = table_of(spark, odd_rows()).limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, labelled).count() == 0, name


def test_without_toxic_labels_nothing_goes(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    docs = table_of(spark, odd_rows())
    assert corpus_pipeline.toxicity(spark, docs, str(tmp_path)).count() == docs.count()


def test_line_and_duplicate_stages_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    holders = {}
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(LOW)
    for i, t in texts.items():
        for k in {key(line) for line in t.split("\n")}:
            if len(k) >= 20:
                holders.setdefault(k, set()).add(i)
    shared = {k: max(v) for k, v in holders.items() if len(v) >= 3}
    cut = {i: "\n".join(line for line in t.split("\n") if shared.get(key(line), i) == i) for i, t in texts.items()}
    after = corpus_pipeline.line_dedup(spark, docs, sf)
    got = {r["doc_id"]: (r["text"] or "", r["n_chars"]) for r in after.collect()}
    assert got == {i: (t, len(t) if docs else 0) for i, t in cut.items()}
    kept = {r["doc_id"] for r in corpus_pipeline.near_duplicates(spark, after, sf).collect()}
    assert kept == {i for i, (_, c) in brute_classes(sorted(cut.items()), 5, 80).items() if i == c}
