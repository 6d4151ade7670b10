"""Each operator against SQL, brute force or the library it follows, and its defined cases."""

import hashlib
import math
import random
import re
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from stlayers.llm import bpe, components, embedding_dedup, jaccard, language, line_dedup, mixing, packed, pii, quality, registry, suffix_dedup, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ODD = [None, "", "   \n\t", "a", "x" * 70_000, "w " * 30_000, "same text here " * 9, "same text here " * 9, "é漢字🙂 ' \x1c\x85 <|endoftext|>", (None, "no id at all " * 8)]


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_queries_equal_sql(spark, sf, oracle, name):
    got = sorted(map(str, (tuple(r[c] for c in sorted(r.asDict())) for r in registry.QUERIES[name](spark, sf).collect())))
    want = oracle.sql(registry.ORACLES[name])
    order = sorted(range(len(want.columns)), key=lambda i: want.columns[i])
    assert got == sorted(str(tuple(r[i] for i in order)) for r in want.fetchall())


# Line dedup


def test_lines_stay_in_the_last_document(make):
    line = "A line that many documents share"
    docs = make([f"{line}\nown {i}\n  {line.upper()} " for i in range(4)] + ["short\nshort", None])
    out = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(docs).collect()}
    assert out[0] == "own 0" and out[3] == f"{line}\nown 3\n  {line.upper()} " and out[4] == "short\nshort" and out[5] is None
    assert line_dedup.dedup_lines(docs).columns == docs.columns


def test_lines_odd_inputs(make):
    docs = make(ODD)
    assert line_dedup.dedup_lines(docs).count() == len(ODD) and line_dedup.dedup_lines(docs.limit(0)).count() == 0


def test_columns_of_any_name_stay(spark):
    """Names that operators use inside, as strings, must come back as they are."""
    names = ["_ld_lines", "lines", "kept", "gone", "row", "body", "pos", "n_lines", "rate", "copies", "its", "salt", "own", "target", "source_size", "hash", "id", "doc", "t", "n", "key"]
    text = "a line that three documents hold\nown {}"
    docs = spark.createDataFrame([(i, text.format(i), "s") for i in range(4)], "doc_id long, text string, source string")
    for name in names:
        docs = docs.withColumn(name, F.lit(f"user's {name}"))
    for fn in (line_dedup.dedup_lines, mixing.mix_sources, jaccard.keep_representatives):
        out = fn(docs)
        assert out.columns == docs.columns
        assert all(r[name] == f"user's {name}" for r in out.collect() for name in names), fn


# Mixing


def test_water_filling(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 500), (None, 200), ("e", 0)], "source string, size long")
    rows = {r["source"]: r for r in mixing.source_rates(sizes).collect()}
    assert rows["a"]["target"] == 30.0 and rows["e"]["rate"] == 0.0
    assert math.isclose(sum(r["target"] for r in rows.values()), 1710.0) and all(r["target"] <= 3 * r["source_size"] for r in rows.values())


def test_mix_comes_near_its_targets(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.concat(F.lit("s"), (F.col("id") % 3)).alias("source"), F.lit("one two three").alias("text"), F.lit(1).alias("_x"))
    rates = {r["source"]: r for r in mixing.source_rates(docs.select("source", F.lit(3).alias("size"))).collect()}
    out = mixing.mix_sources(docs)
    assert out.columns == docs.columns
    for r in out.groupBy("source").count().collect():
        assert abs(3 * r["count"] - rates[r["source"]]["target"]) < 0.08 * rates[r["source"]]["target"]
    assert out.exceptAll(mixing.mix_sources(docs.repartition(7))).count() == 0
    assert mixing.mix_sources(docs.limit(0)).count() == 0


def test_many_sources_take_the_salted_way(spark):
    docs = spark.range(200).select(F.col("id").alias("doc_id"), (F.col("id") % 9).cast("string").alias("source"), F.lit("a b").alias("text"))
    rates = mixing.source_rates(docs.select("source", F.lit(2).alias("size")))
    a, b = (mixing.with_rates(docs, rates, limit).select("doc_id", "rate") for limit in (3, 100))
    assert a.count() == 200 and a.exceptAll(b).count() == 0


# Personal data

BASE = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
        ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]


def plain_spans(text):
    out = []
    for k, (kind, pattern) in enumerate(BASE):
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m.group().split(".")),
                  "card": 13 <= len(digits) <= 19 and pii.luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
            if ok:
                out.append((k, m.start(), m.end()))
    return out


def test_base_spans_equal_the_patterns():
    rng = random.Random(5)
    bits = ["a", "B7", "@", ".", "-", "+", "1", "23", "255", "256", "4111 1111 1111 1111", "(", ")", " ", "x@y.z", "1.2.3.4", "+1 (555) 555-0100", "_%", "é"]
    for _ in range(4000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(0, 14)))
        assert pii.base_spans(text) == plain_spans(text), text


def test_pii_runs_in_linear_time_and_adds_spans(make):
    docs = make(["1" * 300_000, "a" * 300_000, "1." * 90_000, *["mail bob (at) host (dot) com now, token = " + "0123456789abcdef" * 2 + f"{i:08x} end" for i in range(30)], *ODD])
    rows = pii.find_spans(docs.drop("n")).collect()
    assert len(rows) == docs.count() and sum(len(r["added"]) for r in rows) >= 30
    assert pii.mask(docs, pii.find_spans(docs)).where("text like '%<token>%'").count() == 30
    assert pii.find_spans(docs.limit(0)).count() == 0


def test_pii_query_equals_the_patterns(spark, sf):
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = pii.op3_pii(spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        base = sorted(plain_spans(texts[r["doc_id"]]))
        listed = [f"{pii.KINDS[k]}:{s}:{e}" for k, s, e in base]
        assert [r[f"n_{k}"] for k in pii.KINDS[:4]] == [sum(1 for x, _, _ in base if x == k) for k in range(4)]
        assert r["base_sha256"] == hashlib.sha256(",".join(listed).encode()).hexdigest()
        every = r["spans"].split(",") if r["spans"] else []
        assert set(listed) <= set(every) and len(set(every)) == len(every)


def test_masking_keeps_repeated_rows(make):
    docs = make([(1, "write to a@b.org"), (1, "write to a@b.org"), (1, "call +1 555 555 0100 now"), (None, "x@y.net"), (2, None)])
    out = pii.mask(docs, pii.find_spans(docs))
    assert out.columns == docs.columns
    assert sorted((str(r["doc_id"]), str(r["text"])) for r in out.collect()) == sorted([
        ("1", "write to <email>"), ("1", "write to <email>"), ("1", "call <phone> now"), ("None", "<email>"), ("2", "None")])


def test_reliabilities_are_recovered():
    rng = np.random.default_rng(2)
    truth = rng.random(4000) < 0.4
    votes = [np.where(rng.random(4000) < acc, truth, ~truth) for acc in (0.95, 0.9, 0.6)]
    counts = defaultdict(float)
    for row in zip(*votes):
        counts[tuple(1 if v else 2 for v in row)] += 1
    post, rel, prior = pii.estimate(counts)
    assert abs(prior - 0.4) < 0.08 and rel[0, 1, 1] > rel[2, 1, 1] and post[(1, 1, 1)] > 0.9 > 0.1 > post[(2, 2, 2)]


# Embeddings


def brute_links(rows, cosine):
    ids = [r[0] for r in rows]
    links, parent = dict.fromkeys(ids, 0), {i: i for i in ids}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in range(len(rows)):
        for b in range(a):
            (i, x, l), (j, y, m) = rows[a], rows[b]
            if l is None or l != m or not x or not y or len(x) != len(y):
                continue
            x, y = np.array(x, float), np.array(y, float)
            if not (np.isfinite(x).all() and np.isfinite(y).all() and x.any() and y.any()):
                continue
            if x @ y / math.sqrt(x @ x) / math.sqrt(y @ y) >= cosine:
                links[i] += 1
                links[j] += 1
                p, q = find(i), find(j)
                parent[max(p, q)] = min(p, q)
    return {i: (links[i], find(i)) for i in ids}


def test_embedding_links_equal_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = []
    for c in range(25):
        centre = rng.normal(size=8)
        for _ in range(8):
            rows.append((len(rows), [float(np.float32(v)) for v in centre + 0.25 * rng.normal(size=8)], int(c % 3)))
    rows += [(len(rows) + k, rows[5][1], rows[5][2]) for k in range(6)]
    rows += [(900, None, 1), (901, [], 1), (902, [0.0] * 8, 1), (903, [math.nan] * 8, 1), (904, rows[5][1], None), (905, [math.inf] * 8, 1)]
    monkeypatch.setattr(embedding_dedup, "PER_LIST", 12)
    monkeypatch.setattr(embedding_dedup, "BLOCK", 7)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.near_copies(df).collect()}
    assert got == brute_links(rows, 0.93)
    assert embedding_dedup.near_copies(df.limit(0)).count() == 0


def test_every_vector_length_is_compared(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "FITTED", 2)
    rows = [(3 * n + k, [1.0] * n if k < 2 else [1.0] * (n - 1) + [-9.0], 1) for n in range(2, 72) for k in range(3)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label long")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.near_copies(df).collect()}
    assert got == brute_links(rows, 0.93)


@pytest.mark.parametrize("recall", [1.0, 0.99])
def test_lists_beyond_the_coarse_cells(spark, monkeypatch, recall):
    """Few coarse cells and small lists, so that subspace codes cut them further."""
    monkeypatch.setattr(embedding_dedup, "MAX_LISTS", 3)
    monkeypatch.setattr(embedding_dedup, "PER_LIST", 2)
    monkeypatch.setattr(embedding_dedup, "CODEWORDS", 4)
    rng = np.random.default_rng(8)
    rows = []
    for c in range(120):
        centre = rng.normal(size=16)
        for _ in range(3):
            rows.append((len(rows), (centre + rng.choice([0.02, 0.1, 0.25]) * rng.normal(size=16)).tolist(), f"l{c % 2}"))
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string")
    models = embedding_dedup.fitted(df.select("vec_id", F.col("vec_id").alias("rep"), "label", F.col("embedding").alias("vec"), F.size("embedding").alias("dim")), 0.93, recall)
    assert len(models[16].cells) > 2
    got = {r["vec_id"]: r["n_links"] for r in embedding_dedup.near_copies(df, recall=recall).collect()}
    want = {i: n for i, (n, _) in brute_links(rows, 0.93).items()}
    assert all(got[i] <= n for i, n in want.items()) and sum(got.values()) >= (1.0 if recall == 1 else 0.97) * sum(want.values())


def test_recall_of_the_embedding_query(spark, tmp_path):
    """op4 on clustered vectors whose cosines lie about the threshold, against brute force."""
    rng = np.random.default_rng(11)
    rows = []
    for c in range(300):
        centre = rng.normal(size=64)
        for _ in range(4):
            rows.append((len(rows), (centre + rng.uniform(0.05, 0.3) * rng.normal(size=64)).astype(np.float32).astype(float).tolist(), c % 2))
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.op4_embedding_near_dedup(spark, str(tmp_path)).collect()}
    want = brute_links(rows, 0.93)
    assert all(got[i][0] <= n and got[i][1] >= c and got[i][2] == (got[i][1] == i) for i, (n, c) in want.items())
    assert sum(n for n, _, _ in got.values()) >= 0.99 * sum(n for n, _ in want.values()) > 300


# Toxicity


def test_risk_is_not_negative_and_separates():
    rng = np.random.default_rng(4)
    p = [np.array([0, 1 + rng.integers(20)]) for _ in range(200)]
    u = [np.array([0, 1 + rng.integers(20)]) if rng.random() < 0.1 else np.array([1 + rng.integers(20)]) for _ in range(800)]
    w, b, risks = toxicity.fit_risk(p, u, 21, 0.1)
    assert min(risks) >= 0 and risks[-1] < risks[0] and w[0] > 2 * np.abs(w[1:]).max()


def test_toxic_documents_are_rejected(spark):
    rng = random.Random(6)
    base = [" ".join(rng.choice("alpha beta gamma delta omega sigma kappa".split()) for _ in range(30)) for _ in range(600)]
    toxic = {i for i in range(600) if i % 6 == 0}
    docs = spark.createDataFrame([(i, t + " vileword nastyword" if i in toxic else t, "z") for i, t in enumerate(base)] + [(600, None, "z"), (601, "", "z"), (None, "alpha", "z")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, int(i in toxic)) for i in range(0, 600, 2)] + [(1, None)], "doc_id long, toxic int")
    left = {r["doc_id"] for r in toxicity.reject_toxic(docs, labels).collect()}
    assert left == set(range(602)) - toxic | {None}
    assert toxicity.reject_toxic(docs, labels.limit(0)).count() == 603 and toxicity.reject_toxic(docs.limit(0), labels).count() == 0


def test_wording_inside_long_runs_counts(spark):
    rng = random.Random(7)
    plain = lambda: " ".join(rng.choice("alpha beta gamma delta omega sigma kappa".split()) for _ in range(30))
    run = lambda bad: "".join(rng.choice("abcdefgh") for _ in range(100)) + ("vileword" if bad else "") + "".join(rng.choice("abcdefgh") for _ in range(100))
    docs = spark.createDataFrame([(i, f"{plain()} {run(i % 5 == 0)}") for i in range(600)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(0, 600, 3)], "doc_id long, toxic int")
    score = {r["doc_id"]: r["score"] for r in toxicity.score_toxicity(docs, toxicity.train(docs, labels)).collect()}
    bad, good = [score[i] for i in range(600) if i % 5 == 0], [score[i] for i in range(600) if i % 5]
    assert np.mean(bad) > 3 * np.mean(good) and np.median(bad) > max(np.percentile(good, 95), 0.3)


def test_toxicity_query_on_held_out_rows(spark, tmp_path):
    """The query's folds, columns, thresholds and accuracy; its scores against the model written out."""
    import zlib

    rows = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text").collect()
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet").select("doc_id", "toxic")
    docs = spark.createDataFrame([*map(tuple, rows), (10**9, None), (10**9 + 1, "")], "doc_id long, text string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    got = {r["doc_id"]: r for r in toxicity.op5_toxicity(spark, str(tmp_path)).collect()}
    assert len(got) == len(rows) + 2 and got[10**9]["score"] == got[10**9 + 1]["score"]
    model = toxicity.train(docs, labels)
    for doc, text in [*map(tuple, rows)][:200]:
        words = set(re.findall(r"\w+", (text or "").lower()))
        margin = model["bias"] + sum(model["weights"].get(f, 0.0) for w in words for f in set(toxicity.word_features(w)))
        assert math.isclose(got[doc]["score"], 1 / (1 + math.exp(-max(-40, min(40, margin)))), rel_tol=1e-9, abs_tol=1e-12)
    for doc, r in got.items():
        assert r["held_out"] == (zlib.crc32(str(doc).encode()) % 4 == 2) and r["predicted"] == int(r["score"] >= 0.3) and 0 <= r["score"] <= 1
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect() if r["toxic"] is not None}
    held = [(truth[d], got[d]["predicted"]) for d in truth if d in got and got[d]["held_out"]]
    hits = sum(1 for t, p in held if t == 1 and p == 1)
    assert hits >= 0.85 * sum(t for t, _ in held) > 50 and hits >= 0.85 * sum(p for _, p in held)


# Suffixes


def brute_cut(texts):
    seen, out = set(), {}
    for i, t in texts:
        b = (t or "").encode()
        gone, new = bytearray(len(b)), []
        for p in range(len(b) - 49):
            w = b[p : p + 50]
            if w in seen:
                gone[p : p + 50] = b"\1" * 50
            else:
                new.append(w)
        seen.update(new)
        out[i] = (len(b), sum(gone), (b"\0" + bytes(gone)).count(b"\0\1"), bytes(c for c, g in zip(b, gone) if not g))
    return out


@pytest.mark.parametrize("hot,seen,flush", [(1, 16, 1 << 20), (20_000, 16, 1 << 20), (3, 1, 500)])
def test_suffixes_equal_brute_force(spark, monkeypatch, hot, seen, flush):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    monkeypatch.setattr(suffix_dedup, "TOKENS", 200)
    monkeypatch.setattr(suffix_dedup, "TEXT", 3000)
    monkeypatch.setattr(suffix_dedup, "PIECE", 1500)
    monkeypatch.setattr(packed, "SEEN", seen)
    monkeypatch.setattr(packed, "FLUSH", flush)
    rng = random.Random(7)
    parts = ["".join(rng.choice("abcdeé ") for _ in range(rng.randint(40, 90))) for _ in range(12)]
    texts = ["".join(rng.choice(parts)[rng.randint(0, 9) :] for _ in range(rng.randint(0, 6))) for _ in range(80)]
    texts += [None, "", "a" * 400, "a" * 500, parts[0] * 2, parts[0] * 2, "q" * 49, "q" * 49, "r" * 50, "r" * 50, "".join(parts) * 4, "z" + "".join(parts) * 4]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("doc", F.lit("x")).repartition(3)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in suffix_dedup.cut_repeats(df).collect()}
    assert got == brute_cut(rows)


def test_suffix_query_equals_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").orderBy("doc_id").collect()
    want = {i: (n, gone, runs, hashlib.sha256(kept).hexdigest()) for i, (n, gone, runs, kept) in brute_cut([tuple(r) for r in docs]).items()}
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.op6_suffix_dedup(spark, sf).collect()}
    assert got == want


def test_suffix_odd_inputs(make):
    rows = suffix_dedup.cut_repeats(make([*ODD, (None, "no id at all " * 8)])).collect()
    gone = {r["doc_id"]: r["n_removed"] for r in rows}
    assert len(rows) == len(ODD) + 1 and gone[7] == len(ODD[7]) and gone[6] == 0 and gone[4] == 0 and gone[None] == 0
    assert suffix_dedup.cut_repeats(make(ODD).limit(0)).count() == 0


# Jaccard


def brute_classes(texts, k, percent):
    sets = {}
    for i, t in texts:
        w = WORD.findall((t or "").translate(LOW))
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()
    parent = {i: i for i in sets}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    keys = sorted(sets)
    for a in keys:
        for b in keys:
            if b < a and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    p, q = find(a), find(b)
                    parent[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), find(i)) for i in keys}


@pytest.mark.parametrize("rare", [64, 2])
def test_classes_equal_brute_force(spark, monkeypatch, rare):
    monkeypatch.setattr(jaccard, "RARE", rare)
    rng = random.Random(8)
    vocabulary = [f"w{i}" for i in range(60)]
    passage = [rng.choice(vocabulary) for _ in range(25)]
    texts = []
    for _ in range(14):
        base = [rng.choice(vocabulary) for _ in range(rng.randint(2, 60))]
        for _ in range(rng.randint(1, 7)):
            copy = list(base)
            for _ in range(rng.randint(0, 3)):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            texts.append(" ".join(copy + (passage if rng.random() < 0.4 else [])))
    texts += [None, "", "one", "One", "one two three", "one  two\tthree", "x " * 5000, "x " * 6000]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("sig", F.lit(1))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.jaccard_classes(df, 4, 85).collect()}
    assert got == brute_classes(rows, 4, 85)


def test_links_on_one_token_are_refused(make):
    for run in (jaccard.jaccard_classes, jaccard.keep_representatives):
        with pytest.raises(ValueError, match="percent"):
            run(make(["a", "a b"]), 1, 50)


def test_representatives(make):
    docs = make(ODD)
    left = jaccard.keep_representatives(docs)
    assert left.columns == docs.columns and sorted(r["doc_id"] for r in left.where("doc_id is not null").collect()) == [0, 1, 2, 3, 4, 5, 6, 8]
    assert left.count() == 9 and jaccard.keep_representatives(docs.limit(0)).count() == 0


def test_components(spark):
    rng = random.Random(9)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(400 + i, 401 + i) for i in range(60)] + [(1000, 1001 + i) for i in range(50)] + [(5, None), (7, 7)]
    parent = {}

    def find(i):
        parent.setdefault(i, i)
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in links:
        if b is not None and a != b:
            p, q = find(a), find(b)
            parent[max(p, q)] = min(p, q)
    for part in (components.PART, 40):
        got = {r["node"]: r["component"] for r in components.connected_components(spark.createDataFrame(links, "a long, b long").repartition(9), part=part).collect()}
        assert got == {i: find(i) for i in list(parent)}


# Language


def test_languages_are_told_apart_on_held_out_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = language.op8_language_id(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert rows and np.mean([r["lang_pred"] == r["lang"] for r in rows]) > 0.95


def test_pieces_do_not_change_scores(monkeypatch):
    texts = ["the quick brown fox " * 40, "", "été à l'école " * 30, "a"]
    logs = np.log(np.random.default_rng(1).random((2, language.BUCKETS + 1)))
    logs[:, -1] = 0
    whole = language.score_texts(texts, ["x", "y"], logs)
    monkeypatch.setattr(language, "PIECE", 17)
    cut = language.score_texts(texts, ["x", "y"], logs)
    assert whole[0] == cut[0] and np.allclose(whole[1], cut[1])


def test_language_odd_inputs(make):
    docs = make(ODD + ["123 456", "..."])
    got = language.identify(docs, language.train(docs)).collect()
    assert len(got) == docs.count() and [r["lang_pred"] for r in got if r["doc_id"] in (0, 1, 2, 10, 11)] == ["und"] * 5
    assert language.identify(docs.limit(0), []).count() == 0


def test_groups_of_languages_equal_one_matrix(spark, sf, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    read = lambda: {r["doc_id"]: (r["lang_pred"], round(r["score"], 9)) for r in language.identify(docs, language.train(docs)).collect()}
    whole = read()
    monkeypatch.setattr(language, "GROUP", 1)
    assert read() == whole and len(set(x for x, _ in whole.values())) > 3


def test_language_scores_equal_a_plain_sum(spark, sf):
    """The query's scores against naive Bayes written out over dictionaries."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang").collect()
    import zlib

    def buckets(text):
        codes = [ord(c) for c in text.lower()]
        for n in language.ORDERS:
            for i in range(len(codes) - n + 1):
                h = n
                for j in range(n):
                    h = (h * 0x9E3779B97F4A7C15 + codes[i + j]) % 2**64
                h ^= h >> 29
                h = h * 0xBF58476D1CE4E5B9 % 2**64
                yield (h ^ h >> 32) % language.BUCKETS

    counts = {}
    for r in docs:
        if r["lang"] and r["text"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2:
            sums = counts.setdefault(r["lang"], np.full(language.BUCKETS, language.SMOOTHING))
            for b in buckets(r["text"]):
                sums[b] += 1
    logs = {k: np.log(v / v.sum()) for k, v in counts.items()}
    got = {r["doc_id"]: r for r in language.op8_language_id(spark, sf).collect()}
    for r in docs[:40]:
        if r["text"] and any(map(str.isalpha, r["text"])):
            at = list(buckets(r["text"]))
            sums = {k: v[at].sum() for k, v in logs.items()}
            best = max(sorted(sums), key=sums.get)
            assert got[r["doc_id"]]["lang_pred"] == best
            assert math.isclose(got[r["doc_id"]]["score"], 1 / sum(math.exp(v - sums[best]) for v in sums.values()), rel_tol=1e-6)
        else:
            assert got[r["doc_id"]]["lang_pred"] == "und" and got[r["doc_id"]]["score"] == 0


# Byte-pair encoding


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.default_tokenizer())


@pytest.mark.parametrize("long,leaf", [(8, 4), (bpe.LONG, bpe.LEAF)])
def test_encoding_equals_the_library(library, long, leaf):
    rng = random.Random(10)
    letters = "aaabcdeéthinerß'sǺΣσ漢字🙂<|startoftext|> \n\x1c\x85  12 .,-İ!"
    pieces = ["the", "ing", "a", "er", "b", "tion", "s", "<|endoftext|>", "!!", "'s"]
    texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 200))) for _ in range(400)]
    texts += ["".join(rng.choice(pieces) for _ in range(rng.randint(0, 500))) for _ in range(80)] + ["a" * 5000, "ab" * 3000, "é" * 4000, "!" * 3000, "", None]
    enc = bpe.Encoder(bpe.default_tokenizer(), long, leaf)
    for text, (n, ids, decoded) in zip(texts, enc.batch(texts)):
        want = library.encode(text or "", add_special_tokens=False).ids
        assert ids == " ".join(map(str, want)) and n == len(want) and decoded == library.decode(want, skip_special_tokens=False)


def test_encoded_documents(make, library):
    docs = make(ODD)
    rows = bpe.encode_documents(docs, keep=("doc_id", "n")).collect()
    texts = {i: t for i, t in (t if isinstance(t, tuple) else (k, t) for k, t in enumerate(ODD))}
    assert len(rows) == len(ODD)
    for r in rows:
        assert r["ids"] == library.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids
    assert bpe.decode_ids(bpe.encode_documents(docs)).count() == len(ODD) and bpe.encode_documents(docs.limit(0)).count() == 0


def test_long_words_are_shared_out(spark, library):
    rng = random.Random(12)
    word = lambda n: "".join(rng.choice("aabcdeehinorstth") for _ in range(n))
    one, two = word(9000), word(5003)
    texts = [one, f"before {one} after", f"{two}12{two}", f"x<|endoftext|>{one}", "é" * 3000, "!" * 2600, "ab" * 1700 + "'s " + two[:1001], "short", "", None, one]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("keys", F.lit("k"))
    got = {r["doc_id"]: r for r in bpe.encode_documents(df, keep=("doc_id", "keys"), leaf=64, parallel=1000).collect()}
    assert len(got) == len(texts)
    for i, text in enumerate(texts):
        want = library.encode(text or "", add_special_tokens=False).ids
        assert got[i]["ids"] == want and got[i]["n_tokens"] == len(want) and got[i]["decoded"] == library.decode(want, skip_special_tokens=False), i


def test_bpe_query_equals_the_library(spark, sf, library):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = bpe.op9_bpe(spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        ids = library.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids
        decoded = library.decode(ids, skip_special_tokens=False)
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (
            len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest())


def test_plain_texts_equal_the_library(library):
    """Plain Latin texts, whose units are encoded together, with a cache that overflows all the time."""
    rng = random.Random(13)
    letters = "aabcdeéÉßÀÖØöøÿhinorstTHE 0123.,;!-()[]{}~@#*/_\n\t"
    texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 300))) for _ in range(600)]
    enc = bpe.Encoder(bpe.default_tokenizer(), cache_bytes=20_000)
    for at in range(0, 600, 50):
        for text, (n, ids, decoded) in zip(texts[at : at + 50], enc.batch(texts[at : at + 50])):
            want = library.encode(text, add_special_tokens=False).ids
            assert ids == " ".join(map(str, want)) and n == len(want) and decoded == library.decode(want, skip_special_tokens=False)


# Quality


def test_host_verdicts(spark):
    good, bad = "clean words that do not repeat at all in this short text " + "and more", "spam " * 40
    rows = [(i, good + f" {i}", "fine.example") for i in range(60)] + [(100 + i, bad if i % 10 else good, "bad.example") for i in range(60)] + [(500, bad, "tiny.example"), (501, good, None), (502, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, url string")
    got = {r["doc_id"]: r for r in quality.quality_report(docs, F.col("url")).collect()}
    assert all(got[i]["kept"] for i in range(60)) and not any(got[100 + i]["kept"] for i in range(60))
    assert not got[500]["host_failed"] and got[501]["kept"] and not got[502]["kept"] and got[101]["n_repeat_words"] == 40
    assert quality.quality_report(docs.limit(0), F.col("url")).count() == 0


def test_small_hosts_are_judged_by_the_prior(spark, tmp_path):
    good, bad = "clean words that do not repeat at all in this short text " + "and more", "spam " * 40
    rows = [(i, good, "fine") for i in range(60)] + [(100 + i, bad if i % 20 else good, "bad") for i in range(60)] + [(200 + i, bad if i < 15 else good, "tail") for i in range(19)]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(str(tmp_path / "documents.parquet"))
    kept = {r["doc_id"] for r in quality.op10_quality_rules(spark, str(tmp_path)).where("kept").collect()}
    assert kept == set(range(60))


def test_hosts_of_addresses(spark):
    df = spark.createDataFrame([("https://A.Example/x?y",), (None,), ("http://a b c", ), ("::not an address",), ("",)], "url string")
    assert [r[0] for r in df.select(quality.url_host(F.col("url"))).collect()] == ["a.example", None, None, None, None]


# Pipeline


def test_pipeline_keeps_columns_and_stays_deterministic(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sizes = []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        sizes.append(docs.count())
    assert sizes[0] < 200 and sizes[0] == sizes[1] > sizes[2]
    out = corpus_pipeline.run(spark, sf)
    assert out.columns == ["doc_id", "source", "n_tokens", "ids", "decoded_sha256"] and out.count() == sizes[3]
    assert out.select(F.sum("n_tokens")).first()[0] == out.select(F.sum(F.size("ids"))).first()[0]
