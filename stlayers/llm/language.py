"""Language identification: multinomial naive Bayes over hashed character n-grams.

Counts come from a bounded sample of the labelled rows outside the held-out fold (TRAIN_PER_LANGUAGE documents a
language, in hash order). Languages are taken GROUP at a time: a log-probability matrix of GROUP x BUCKETS doubles (16 MB)
is broadcast, texts go through one scan for each group, and the running best and total travel with them; any number of
languages gives what one matrix would. Scoring reads Arrow batches and works on pieces of at most PIECE characters, so
one very long text needs no more memory than a batch does; every n-gram of the whole text counts.

Defined cases: null text or a text without letters is `und` with score 0; null language rows are not learned
from; a null doc_id is scored and never held out; ties go to the language that sorts first; a table without
labelled rows gives `und` everywhere; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, hash_order, held_out, prepare, table, text_pieces, trimmed

BUCKETS = 1 << 15
ORDERS = (1, 2, 3)
PIECE = 1 << 19
TRAIN_PER_LANGUAGE = 4000
GROUP = 64
SMOOTHING = 0.5


def _code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.uint64)


def _mix(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return h


def gram_buckets(texts: list[str], buckets: int = BUCKETS):
    """Yields (owner, bucket arrays): for each group of pieces, whose text each starts in and the n-grams' buckets.

    owner[i] is the text of position i; a bucket equal to `buckets` stands for an n-gram that leaves its text.
    """
    top = max(ORDERS)
    group, size = [], 0
    for k, text in enumerate(texts):
        for at in range(0, len(text), PIECE):
            piece = text[at : at + PIECE + top - 1]
            group.append((k, piece, min(PIECE, len(text) - at)))
            size += len(piece)
            if size >= PIECE:
                yield _grams(group, buckets)
                group, size = [], 0
    if group:
        yield _grams(group, buckets)


def _grams(group, buckets: int):
    codes, owner, room, starts = [], [], [], []
    for k, piece, n in group:
        c = _code_points(piece)
        codes.append(c)
        owner.append(np.full(len(c), k, dtype=np.int64))
        room.append(np.arange(len(c), 0, -1))
        starts.append(np.arange(len(c)) < n)  # lower-casing may lengthen a piece by a few characters
    c, room, first = np.concatenate(codes), np.concatenate(room), np.concatenate(starts)
    out = []
    for n in ORDERS:
        h = np.full(len(c), n, dtype=np.uint64)
        for j in range(n):
            h = h * np.uint64(0x9E3779B97F4A7C15)
            h[: len(c) - j] += c[j:]
        b = (_mix(h) & np.uint64(buckets - 1)).astype(np.int64)
        out.append(np.where((room >= n) & first, b, buckets))
    return np.concatenate(owner), out


def train(docs: DataFrame, per_language: int = TRAIN_PER_LANGUAGE) -> list[tuple[list[str], np.ndarray]]:
    """Groups of (languages, log probabilities [language, bucket]), in order of language; the last bucket is neutral."""
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")) & F.col("doc_id").isNotNull())
    sizes = durable(rows.groupBy("lang").agg(F.count(F.lit(1)).alias("size")), "languages", 1)  # a row for each language
    names = [r["lang"] for r in sizes.select("lang").orderBy("lang").collect()]
    keep = F.pmod(hash_order(F.col("doc_id"), 8), F.lit(1 << 30)) < F.least(F.lit(1.0), per_language / F.col("size")) * (1 << 30)
    sample = rows.select("doc_id", "lang", "text").join(F.broadcast(sizes), "lang").where(keep).select("lang", "text")

    prepare(docs.sparkSession)

    def counts(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            langs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lang in set(langs):
                mine = [t for k, t in zip(langs, texts) if k == lang]
                sums = total.setdefault(lang, np.zeros(BUCKETS + 1, dtype=np.int64))
                for _, grams in gram_buckets(mine):
                    for g in grams:
                        sums += np.bincount(g, minlength=BUCKETS + 1)
        for lang, sums in total.items():
            at = np.flatnonzero(sums[:BUCKETS])
            yield pa.record_batch([pa.array([lang] * len(at)), pa.array(at), pa.array(sums[at])], names=["lang", "bucket", "n"])

    found = sample.mapInArrow(trimmed(counts), "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    if len(names) > GROUP:
        found = durable(found, "grams")
    groups = []
    for at in range(0, len(names), GROUP):
        languages = names[at : at + GROUP]
        matrix = np.full((len(languages), BUCKETS), SMOOTHING)
        got = (found if len(names) <= GROUP else found.where(F.col("lang").isin(languages))).toPandas()  # at most GROUP x BUCKETS rows
        matrix[np.searchsorted(languages, got["lang"]), got["bucket"]] += got["n"]
        logs = np.log(matrix / matrix.sum(axis=1, keepdims=True))
        groups.append((languages, np.hstack([logs, np.zeros((len(languages), 1))])))
    return groups


def has_letters(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def score_texts(texts: list[str | None], languages: list[str], logs: np.ndarray) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(best language, its log score, sum of all languages' likelihoods over its own) of each text; `und` and 0 without letters."""
    sums = np.zeros((len(texts), len(languages)))
    letters = np.array([has_letters(t) for t in texts], dtype=bool)
    for owner, grams in gram_buckets([t if ok else "" for t, ok in zip(texts, letters)]):
        for k in range(len(languages)):
            per = logs[k][grams[0]]
            for g in grams[1:]:
                per += logs[k][g]
            sums[:, k] += np.bincount(owner, weights=per, minlength=len(texts))
    best = sums.argmax(axis=1)
    top = sums[np.arange(len(texts)), best]
    total = np.exp(sums - top[:, None]).sum(axis=1)
    labels = [languages[b] if ok else "und" for b, ok in zip(best.tolist(), letters)]
    return labels, np.where(letters, top, -np.inf), np.where(letters, total, 0.0)


def merged(a: tuple, b: tuple) -> tuple:
    """Results for the same texts from two groups of languages, of which a's sort first."""
    top = np.maximum(a[1], b[1])
    with np.errstate(invalid="ignore"):
        shift = [np.where(x[2] > 0, x[2] * np.exp(np.where(np.isfinite(top), x[1] - top, 0.0)), 0.0) for x in (a, b)]
    return [y if t > s else x for x, y, s, t in zip(a[0], b[0], a[1], b[1])], top, shift[0] + shift[1]


def identify(docs: DataFrame, groups: list[tuple[list[str], np.ndarray]]) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for every row of docs."""
    spark = docs.sparkSession
    prepare(spark)
    state = "doc_id long, held_out boolean, lang_pred string, top double, total double"
    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.lit("und").alias("lang_pred"),
                       F.lit(float("-inf")).alias("top"), F.lit(0.0).alias("total"), "text")

    def step(model, last: bool):
        def run(batches):
            names, matrix = model.value
            for batch in batches:
                for at, texts in text_pieces(batch.column(5)):
                    part = batch.slice(at, len(texts))
                    so_far = part.column(2).to_pylist(), *(part.column(i).to_numpy() for i in (3, 4))
                    labels, top, total = merged(so_far, score_texts(texts, names, matrix))
                    columns = [part.column(0), part.column(1), pa.array(labels, pa.string()), pa.array(top), pa.array(total)]
                    kept = [] if last else [part.column(5)]
                    yield pa.RecordBatch.from_arrays([*columns, *kept], names=["doc_id", "held_out", "lang_pred", "top", "total", "text"][: 5 + len(kept)])

        return run

    for k, group in enumerate(groups):
        last = k == len(groups) - 1
        rows = rows.mapInArrow(trimmed(step(spark.sparkContext.broadcast(group), last)), state if last else f"{state}, text string")
    return rows.select("doc_id", "held_out", "lang_pred", F.when(F.col("total") > 0, 1 / F.col("total")).otherwise(0.0).alias("score"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs, train(docs))


QUERIES = {"op8_language_id": op8_language_id}
