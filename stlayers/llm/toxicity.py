"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents (P) and unlabelled text (U) train a linear model in numpy under the class-prior
corrected risk  prior*E_P[l(f)] + max(0, E_U[l(-f)] - prior*E_P[l(-f)]).  A document's features are the words it
holds and their prefixes, hashed (of runs of over LONG_WORD letters also all their pieces); features that P does not hold
clearly more or less often than U are left out. A word's weight is the sum over its features, so that scoring a text adds
up one number per distinct word. The learned bias ranks nothing, and under a clipped risk it drifts; it is replaced by
the one at which unlabelled text scores the class prior on average.

Bounds, by parameter: at most MAX_P and MAX_U training documents (first in hash order), BUCKETS features of which
at most MAX_FEATURES are used; the model is broadcast. Labels come only from rows outside the held-out fold.

Defined cases: null or empty text scores as the model's bias; null labels are unlabelled; a null doc_id is scored
and never learned from; without any confirmed toxic row every score is 0; an empty table gives an empty result;
other columns are not read (reject_toxic passes them through).
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, hash_order, held_out, prepare, table, text_pieces, trimmed

BUCKETS = 1 << 18
PREFIXES = (4, 5, 6, 7, 8)
MAX_P, MAX_U, MAX_FEATURES = 4000, 16000, 20000
MIN_P, MIN_Z = 4, 4.0
THRESHOLD = 0.3
WORDS = re.compile(r"\w+").findall
CACHE, LONG_WORD = 100_000, 64


def word_features(word: str) -> list[int]:
    """The whole word and its prefixes; of a long run of letters also its overlapping pieces, so that wording inside it counts."""
    forms = [word, *(f"{word[:n]}*" for n in PREFIXES if len(word) >= n)]
    if len(word) > LONG_WORD:
        forms += {word[at : at + n] for n in PREFIXES for at in range(len(word) - n + 1)}
    return [zlib.crc32(f.encode("utf-8", "surrogatepass")) & (BUCKETS - 1) for f in forms]


def text_features(text: str | None, cache: dict | None = None) -> set[int]:
    found: set[int] = set()
    cache = {} if cache is None else cache
    for w in set(WORDS((text or "").lower())):
        got = cache.get(w)
        if got is None:
            got = word_features(w)
            if len(cache) >= CACHE:
                cache.clear()
            if len(w) <= LONG_WORD:
                cache[w] = got
        found.update(got)
    return found


def fit_risk(p_rows: list[np.ndarray], u_rows: list[np.ndarray], width: int, prior: float, steps: int = 400, rate: float = 0.05,
             decay: float = 2e-4) -> tuple[np.ndarray, float, list[float]]:
    """(weights, bias, risks): Adam on the non-negative risk; rows are arrays of feature numbers."""
    sides = []
    for rows in (p_rows, u_rows):
        flat = np.concatenate([*rows, np.zeros(0, np.int64)]).astype(np.int64)
        owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        sides.append((flat, owner, max(1, len(rows))))
    w, b = np.zeros(width), float(np.log(prior / (1 - prior)))
    m, v = np.zeros(width + 1), np.zeros(width + 1)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    loss = lambda z: np.logaddexp(0, -z)
    risks = []
    for step in range(1, steps + 1):
        fp, fu = (b + np.bincount(owner, weights=w[flat], minlength=n) for flat, owner, n in sides)
        negative = loss(-fu).mean() - prior * loss(-fp).mean()
        risks.append(prior * loss(fp).mean() + max(0.0, negative))
        p_plus, p_minus, u_minus = -prior * sigmoid(-fp) / len(fp), -prior * sigmoid(fp) / len(fp), sigmoid(fu) / len(fu)
        if negative >= 0:
            gp, gu = p_plus + p_minus, u_minus
        else:  # the part that must not be negative is stepped back
            gp, gu = -p_minus, -u_minus
        grad = np.zeros(width + 1)
        for (flat, owner, _), g in zip(sides, (gp, gu)):
            grad[:width] += np.bincount(flat, weights=g[owner], minlength=width)
            grad[width] += g.sum()
        grad[:width] += decay * w
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w, b = w - move[:width], b - move[width]
    return w, float(b), risks


def _feature_rows(sample: DataFrame, chosen: np.ndarray | None = None) -> DataFrame:
    """(side, feature list) for each sampled text; with `chosen` only those features, by their number."""

    def run(batches):
        cache: dict = {}
        for batch in batches:
            found = [np.fromiter(text_features(t, cache), np.int64) for t in batch.column(1).to_pylist()]
            if chosen is not None:
                at = [np.searchsorted(chosen, f) for f in found]
                found = [a[(a < len(chosen)) & (chosen[np.minimum(a, len(chosen) - 1)] == f)] for a, f in zip(at, found)]
            yield pa.record_batch([batch.column(0), pa.array([f.tolist() for f in found], pa.list_(pa.int64()))], names=["side", "features"])

    prepare(sample.sparkSession)
    return sample.select("side", "text").mapInArrow(trimmed(run), "side string, features array<long>")


def train(docs: DataFrame, labels: DataFrame, max_p: int = MAX_P, max_u: int = MAX_U) -> dict | None:
    """The model, from docs (doc_id, text) and labels (doc_id, toxic); None where nothing is labelled toxic."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    share = known.agg(F.avg((F.col("toxic") == 1).cast("double")).alias("s")).first()["s"]
    if not share:
        return None
    prior = min(max(share, 0.01), 0.9)
    order = lambda seed: hash_order(F.col("doc_id"), seed)
    p_ids = known.where(F.col("toxic") == 1).select("doc_id").distinct().orderBy(order(5), "doc_id").limit(max_p)
    ids = docs.select("doc_id").where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    u_ids = ids.orderBy(order(6), "doc_id").limit(max_u)
    chosen_ids = durable(p_ids.select("doc_id", F.lit("P").alias("side")).union(u_ids.select("doc_id", F.lit("U").alias("side"))), "pu-ids")
    sample = durable(docs.select("doc_id", "text").join(F.broadcast(chosen_ids), "doc_id"), "pu-text")  # at most max_p + max_u ids
    counts = {r["side"]: r["n"] for r in sample.groupBy("side").agg(F.count(F.lit(1)).alias("n")).collect()}
    n_p, n_u = counts.get("P", 0), counts.get("U", 0)
    if not n_p or not n_u:
        return None
    is_p = F.col("side") == "P"
    held = _feature_rows(sample).select("side", F.explode("features").alias("f")).groupBy("f").agg(
        F.sum(F.when(is_p, 1).otherwise(0)).alias("p"), F.sum(F.when(is_p, 0).otherwise(1)).alias("u"))
    a, c = (F.col("p") + 0.5) / (n_p + 1.0), (F.col("u") + 0.5) / (n_u + 1.0)
    pool = (F.col("p") + F.col("u") + 1.0) / (n_p + n_u + 2.0)
    z = F.abs(a - c) / F.sqrt(pool * (1 - pool) * (1.0 / n_p + 1.0 / n_u))
    picked = held.withColumn("z", z).where((F.col("z") >= MIN_Z) & (F.col("p") >= MIN_P)).orderBy(F.desc("z"), "f").limit(MAX_FEATURES)
    chosen = np.array(sorted(r["f"] for r in picked.select("f").collect()), dtype=np.int64)
    if not len(chosen):
        chosen = np.array([0], dtype=np.int64)
    rows = _feature_rows(sample, chosen).collect()  # at most max_p + max_u short lists
    sides = {s: [np.array(r["features"], dtype=np.int64) for r in rows if r["side"] == s] for s in "PU"}
    weights, _, risks = fit_risk(sides["P"], sides["U"], len(chosen), prior)
    margins = np.array([weights[r].sum() for r in sides["U"]])
    return {"weights": dict(zip(chosen.tolist(), weights.tolist())), "bias": prior_bias(margins, prior), "prior": prior, "risks": risks}


def prior_bias(margins: np.ndarray, prior: float) -> float:
    """The bias at which unlabelled text scores the class prior on average."""
    low, high = -60.0, 60.0
    for _ in range(60):
        middle = (low + high) / 2
        mean = (1 / (1 + np.exp(-np.clip(margins + middle, -40, 40)))).mean()
        low, high = (middle, high) if mean < prior else (low, middle)
    return low


def score_texts(texts: list[str | None], model: dict | None, cache: dict) -> np.ndarray:
    """P(toxic) of each text; cache holds weights of words and is bounded."""
    if model is None:
        return np.zeros(len(texts))
    weights, out = model["weights"], []
    for t in texts:
        total = model["bias"]
        for w in set(WORDS(t.lower())) if t else ():
            got = cache.get(w)
            if got is None:
                got = sum(weights.get(f, 0.0) for f in set(word_features(w)))
                if len(cache) >= CACHE:
                    cache.clear()
                if len(w) <= LONG_WORD:
                    cache[w] = got
            total += got
        out.append(total)
    return 1 / (1 + np.exp(-np.clip(np.array(out, dtype=float), -40, 40)))


def _scored(docs: DataFrame, model: dict | None, finish, schema):
    """docs through finish(batch, scores); the model travels as a broadcast of bounded size."""
    prepare(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches):
        cache: dict = {}
        for batch in batches:
            for lo, texts in text_pieces(batch.column(at)):
                yield finish(batch.slice(lo, len(texts)), score_texts(texts, sent.value, cache))

    return docs.mapInArrow(trimmed(run), schema)


def score_toxicity(docs: DataFrame, model: dict | None) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row."""
    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    out = _scored(rows, model, lambda b, s: pa.record_batch([b.column(0), b.column(1), pa.array(s)], names=["doc_id", "held_out", "score"]),
                  "doc_id long, held_out boolean, score double")
    return out.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def reject_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs without the documents that the model, trained on them, rejects; columns as in docs."""
    model = train(docs.select("doc_id", "text"), labels)
    return _scored(docs, model, lambda b, s: b.filter(pa.array(s < THRESHOLD)), docs.schema)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return score_toxicity(docs, train(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic")))


QUERIES = {"op5_toxicity": op5_toxicity}
