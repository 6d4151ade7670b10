"""Personal data by weak supervision.

Regular expressions propose spans. The strict ones are base spans and always stay. Looser ones (e-mail addresses
written out, telephone numbers without a plus, IPv6, cards with other separators, tokens after a key word) are
candidates on which labelers vote: pattern strictness, checksums and value ranges, gazetteers, cue words before
the span, and counter-evidence around it. Expectation-maximisation over the counts of vote patterns estimates each
labeler's reliability per kind; a logistic span classifier is then trained on the posteriors, over counts of
(kind, votes, shape) cells of the whole corpus, and its probability decides which candidates are added.

Texts are read once: spans, votes and shapes are written down, the cell table (bounded by the number of kinds,
vote patterns and shapes) comes to the driver, and the decision per cell goes back with the second step.

Defined cases: null or empty text has no spans; a candidate that overlaps a base span is not added; repeated rows
give repeated results; without candidates only base spans remain; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, prepare, table, text_pieces, trimmed

# The kinds in their order, gazetteers and cue words.
KINDS = ("email", "ip", "card", "phone", "token")
TOP_DOMAINS = frozenset("com org net edu gov io info biz de fr es uk eu us ca au in it nl ch at be pl ru jp cn br".split())
CALLING_CODES = tuple("1 7 20 27 30 31 32 33 34 39 40 41 43 44 45 46 47 48 49 52 55 61 62 63 64 65 81 82 86 90 91".split())
CARD_STARTS = ("4", "51", "52", "53", "54", "55", "34", "37", "36", "6011", "65", "35", "2221")
CUES = {
    "email": "mail contact write courriel correo".split(),
    "ip": "ip host server address login adresse".split(),
    "card": "card visa mastercard amex credit karte carte tarjeta pay".split(),
    "phone": "tel phone call mobile fax telefon appel llame".split(),
    "token": "token secret key password passwd apikey bearer auth".split(),
}
COUNTER = "version isbn order invoice chapter page section fig build".split()

EMAIL_TAIL = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]*\Z")
LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
SPELLED_EMAIL = re.compile(r"\b[A-Za-z0-9._%+-]{1,64} ?[\[(] ?(?:at|AT) ?[\])] ?[A-Za-z0-9-]{1,63}(?: ?[\[(] ?(?:dot|DOT) ?[\])] ?[A-Za-z0-9-]{1,63})+")
IP6 = re.compile(r"\b(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}\b")
LOOSE_CARD = re.compile(r"(?<![0-9.])[0-9]{4}([./_])[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}(?![0-9])")
LOOSE_PHONE = re.compile(r"(?<![+0-9(.-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9-])|(?<![0-9+])00[1-9][0-9]{8,12}(?![0-9])")
TOKEN = re.compile(r"(?<![0-9A-Za-z])(?:[0-9a-f]{32,64}|AKIA[0-9A-Z]{16}|[a-z]{2,4}_[0-9A-Za-z]{24,64})(?![0-9A-Za-z])")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def octet_ok(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or "0") <= 255


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind number, start, end), leftmost and not overlapping within a kind; in linear time on any text.

    An address is found from its @: its local part is the run of local characters before it, back to the last
    match at most, which is where a scan from the left would have begun.
    """
    out = []
    if "@" in text:
        done = 0
        for m in EMAIL_TAIL.finditer(text):
            i = m.start()
            while i > done and text[i - 1] in LOCAL_CHARS:
                i -= 1
            if i < m.start():
                out.append((0, i, m.end()))
                done = m.end()
    for m in IP.finditer(text):
        if all(map(octet_ok, m.group().split("."))):
            out.append((1, m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = re.sub(r"[^0-9]", "", m.group())
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 9 <= sum(c.isdigit() for c in m.group()) <= 15:
                out.append((3, m.start(), m.end()))
    return out


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Looser spans that do not overlap a base span or each other."""
    found = []
    for kind, pattern, gate in ((0, SPELLED_EMAIL, ("at", "AT")), (1, IP6, (":",)), (2, LOOSE_CARD, None), (3, LOOSE_PHONE, None), (4, TOKEN, None)):
        if gate is None or any(g in text for g in gate):
            found += [(kind, m.start(), m.end()) for m in pattern.finditer(text)]
    taken = sorted((s, e) for _, s, e in base)
    out, at, last = [], 0, 0
    for kind, s, e in sorted(found, key=lambda x: (x[1], x[0])):
        while at < len(taken) and taken[at][1] <= s:
            at += 1
        if s >= last and not (at < len(taken) and taken[at][0] < e):
            out.append((kind, s, e))
            last = e
    return out


def votes(text: str, kind: int, s: int, e: int, strict: bool) -> tuple[int, ...]:
    """One vote per labeler: 1 for, 2 against, 0 none."""
    span = text[s:e]
    before = text[max(0, s - 32) : s].lower()
    digits = re.sub(r"[^0-9]", "", span)
    if kind == 0:
        domain = re.split(r"[@\])]", span)[-1].strip().rsplit(".", 1)[-1].lower()
        valid, listed = bool(re.search(r"[A-Za-z]", span)), domain in TOP_DOMAINS
    elif kind == 1:
        parts = span.split(".")
        valid, listed = ":" in span or all(map(octet_ok, parts)), ":" in span or parts[0] not in ("0", "00", "000")
    elif kind == 2:
        valid, listed = 13 <= len(digits) <= 19 and luhn(digits), digits.startswith(CARD_STARTS)
    elif kind == 3:
        valid, listed = 9 <= len(digits) <= 15, digits.lstrip("0").startswith(CALLING_CODES) or span.startswith("(")
    else:
        valid, listed = len(set(span)) >= 10, bool(re.search(r"[0-9]", span) and re.search(r"[A-Za-z]", span))
    cue = any(c in before for c in CUES[KINDS[kind]])
    counter = any(c in before for c in COUNTER) or (e < len(text) and text[e] in "%/") or (s > 0 and text[s - 1] in "/=&")
    return int(strict), 1 if valid else 2, int(listed), int(cue), 2 * int(counter)


def shape(text: str, kind: int, s: int, e: int) -> tuple[int, ...]:
    """Small discrete features of the span that no labeler looks at as such."""
    span = text[s:e]
    share = sum(c.isdigit() for c in span) * 3 // max(1, len(span))
    side = lambda c: 0 if c in "" or c.isspace() else 1 if c.isalnum() else 2
    return min(7, (e - s) // 8), share, side(text[s - 1 : s]), side(text[e : e + 1]), int("\n" in text[max(0, s - 2) : e + 2])


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, t, n_base, cells, spans): all proposed spans; cells[i] holds kind, votes and shape of spans[i]; t is a hash of
    the text."""

    def run(batches):
        for batch in batches:
            spans, cells, n_base = [], [], []
            for _, texts in text_pieces(batch.column(2)):
                for text in texts:
                    text = text or ""
                    base = base_spans(text)
                    more = candidates(text, base)
                    every = [(x, True) for x in base] + [(x, False) for x in more]
                    n_base.append(len(base))
                    spans.append([list(x) for x, _ in every])
                    cells.append([",".join(map(str, (x[0], *votes(text, *x, strict), *shape(text, *x)))) for x, strict in every])
            yield pa.record_batch(
                [batch.column(0), batch.column(1), pa.array(n_base, pa.int64()), pa.array(spans, pa.list_(pa.list_(pa.int64()))), pa.array(cells, pa.list_(pa.string()))],
                names=["doc_id", "t", "n_base", "spans", "cells"])

    prepare(docs.sparkSession)
    rows = docs.select("doc_id", F.xxhash64("text").alias("t"), "text")
    return rows.mapInArrow(trimmed(run), "doc_id long, t long, n_base long, spans array<array<long>>, cells array<string>")


def estimate(patterns: dict[tuple[int, ...], float], rounds: int = 60) -> tuple[dict[tuple[int, ...], float], np.ndarray, float]:
    """EM over vote patterns of one kind: (posterior by pattern, reliability [labeler, class, vote], prior)."""
    keys = list(patterns)
    n = np.array([patterns[k] for k in keys], dtype=float)
    v = np.array(keys)
    labelers = v.shape[1]
    post = np.clip(0.5 + 0.2 * ((v == 1).sum(1) - (v == 2).sum(1)), 0.05, 0.95)
    rel, prior = np.zeros((labelers, 2, 3)), 0.5
    for _ in range(rounds):
        prior = float(np.clip((n @ post + 1) / (n.sum() + 2), 0.02, 0.98))
        for j in range(labelers):
            for vote in range(3):
                hit = v[:, j] == vote
                rel[j, 1, vote] = (n * post)[hit].sum() + (1.0 if vote == 1 else 0.5)
                rel[j, 0, vote] = (n * (1 - post))[hit].sum() + (1.0 if vote == 2 else 0.5)
            rel[j] /= rel[j].sum(axis=1, keepdims=True)
        log = np.log([[1 - prior], [prior]]) + sum(np.log(rel[j][:, v[:, j]]) for j in range(labelers))
        post = 1 / (1 + np.exp(np.clip(log[0] - log[1], -40, 40)))
    return dict(zip(keys, post.tolist())), rel, prior


def fit_classifier(cells: dict[str, int], rounds: int = 300) -> dict[str, float]:
    """P(personal data) for each cell: logistic regression on one-hot kind, votes and shape against EM's posteriors."""
    if not cells:
        return {}
    names = list(cells)
    rows = np.array([[int(x) for x in c.split(",")] for c in names])
    n = np.array([cells[c] for c in names], dtype=float)
    target = np.zeros(len(names))
    for kind in np.unique(rows[:, 0]):
        mine = np.flatnonzero(rows[:, 0] == kind)
        counts: dict[tuple[int, ...], float] = {}
        for i in mine:
            key = tuple(rows[i, 1:6].tolist())
            counts[key] = counts.get(key, 0) + n[i]
        post, _, _ = estimate(counts)
        target[mine] = [post[tuple(rows[i, 1:6].tolist())] for i in mine]
    columns = [np.ones(len(names))]
    for j in range(rows.shape[1]):
        columns += [(rows[:, j] == x).astype(float) for x in np.unique(rows[:, j])]
    x = np.array(columns).T
    w = np.zeros(x.shape[1])
    weight = np.sqrt(n) / np.sqrt(n).sum()  # frequent cells must not drown rare ones
    for _ in range(rounds):  # Newton steps with a ridge
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (weight * (p - target)) + 1e-4 * w
        hess = (x * (weight * p * (1 - p))[:, None]).T @ x + 1e-4 * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
    return dict(zip(names, p.tolist()))


def find_spans(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """(doc_id, t, base, added): arrays of [kind number, start, end], each in order of kind and start; t is a hash of the text."""
    seen = durable(scan(docs), "pii")
    counted = seen.select(F.explode("cells").alias("cell")).groupBy("cell").agg(F.count(F.lit(1)).alias("n"))
    chance = fit_classifier({r["cell"]: r["n"] for r in counted.collect()})  # bounded by kinds x votes x shapes
    good = seen.sparkSession.sparkContext.broadcast(frozenset(c for c, p in chance.items() if p >= threshold))

    def run(batches):
        for batch in batches:
            base, added = [], []
            for n, spans, cells in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4))):
                base.append(sorted(spans[:n]))
                added.append(sorted(s for s, c in zip(spans[n:], cells[n:]) if c in good.value))
            kind = pa.list_(pa.list_(pa.int64()))
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(base, kind), pa.array(added, kind)], names=["doc_id", "t", "base", "added"])

    return seen.mapInArrow(trimmed(run), "doc_id long, t long, base array<array<long>>, added array<array<long>>")


def _listed(spans):
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, F.get(s, 0).cast("int")), F.get(s, 1), F.get(s, 2))), ",")


def mask(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """docs with every span of find_spans replaced by its kind in angle brackets; columns as in docs. Rows are matched by
    doc_id and text, so that repeated rows and doc_ids stay as they are."""
    found = spans.dropDuplicates(["doc_id", "t"])
    on = docs["doc_id"].eqNullSafe(found["doc_id"]) & (F.xxhash64(docs["text"]) == found["t"])
    joined = docs.join(found, on, "left").select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.array_union("base", "added").alias("spans"))

    prepare(docs.sparkSession)
    @F.pandas_udf("string")
    def masked(texts, spans):
        import pandas as pd

        out = []
        for text, found in zip(texts, spans):
            for kind, s, e in sorted(map(list, found if found is not None else []), key=lambda x: -x[1]):
                text = f"{text[:s]}<{KINDS[kind]}>{text[e:]}"
            out.append(text)
        return pd.Series(out, dtype=object)

    return joined.select(*[masked(F.col("row")["text"], F.col("spans")).alias(c) if c == "text" else F.col("row")[c].alias(c) for c in docs.columns])


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_spans(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda k: F.size(F.filter("base", lambda s: F.get(s, 0) == k)).cast("long")
    every = F.array_sort(F.concat("base", "added"))
    return found.select(
        "doc_id", *[count(k).alias(f"n_{KINDS[k]}") for k in range(4)],
        F.sha2(_listed(F.col("base")).cast("binary"), 256).alias("base_sha256"), _listed(every).alias("spans"),
    )


QUERIES = {"op3_pii": op3_pii}
