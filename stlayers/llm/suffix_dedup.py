"""Suffix-array dedup by a depth-limited radix sort.

Only suffixes whose first DEPTH bytes repeat are of interest. They are ordered no further than that, by passes from the
most significant digit down, and what stands alone after a pass leaves the sort; the groups that are left after the last
pass are exactly the repeated windows of DEPTH bytes.
  1. Deal. Sorting every suffix of the corpus by its first bytes would send a row for every byte over the network. So
     windows are dealt by their representative, the least GRAM-byte gram they hold by a fixed hash (leftmost among
     equals): equal windows have equal ones, neighbours mostly share one, and the windows of one representative travel as
     one string, a run. Grams that a single document holds leave here, and with them all windows they represent.
  2. Runs of a gram are ordered as whole strings by digits of eight bytes. Of equal ones the least document's stays; those
     of larger documents are removed entirely. Documents whose whole text a smaller one has are removed before that.
  3. The windows of the runs that are left are ordered by digits of eight bytes through DEPTH bytes. In each group that is
     left all windows but those of the least document are removed.
Equality is by bytes throughout. A gram that more than HOT documents hold takes one more pass in the deal: each of its
windows travels on its own, dealt by all of its bytes. Such grams are a fraction of 1 / HOT_SHARE of all at most.

Defined cases: null or empty text has no bytes; texts under DEPTH bytes lose nothing; a document loses nothing to
itself; a null doc_id neither removes nor loses; rows that repeat a doc_id are taken to repeat its text; an empty
table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, durable, prepare, table, text_pieces, trimmed
from .packed import DEALT, bucket_of, by_bucket, cuts_of, dealt, mix, packed_rows, shared_tokens

DEPTH, GRAM = 50, 20
PIECE = 1 << 21
BATCH = 1 << 23
HOT, HOT_SHARE = 20_000, 2_000_000
GRAM_BYTES = 18  # text for each gram, about
TOKENS, TEXT = 1 << 17, 1 << 22  # grams and bytes of a bucket
_POSITION = np.uint64((1 << 22) - 1)


def _words(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, as one number."""
    return np.ndarray(shape=(len(data) - 7,), dtype="<u8", buffer=data.data, strides=(1,))


def _span_hash(words: np.ndarray, width: int, n: int) -> np.ndarray:
    """A hash of the `width` bytes from each of the first n positions on."""
    out = np.full(n, width, dtype=np.uint64)
    for at in [*range(0, width - 8, 8), width - 8]:
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + words[at : at + n])
    return out


def gram_runs(blobs: list[bytes], depth: int = DEPTH, gram: int = GRAM, piece: int = PIECE):
    """Yields (data, owner, offset, first, last, hash): for each run of windows with one representative, its document,
    the start of its first and last window there (offset + index), and the representative's hash."""
    group, size = [], 0
    for k, blob in enumerate(blobs):
        for at in range(0, len(blob) - depth + 1, piece):
            part = blob[at : at + piece + depth - 1]
            if size + len(part) > piece + depth and group:
                yield _runs(group, depth, gram)
                group, size = [], 0
            group.append((k, at, part))
            size += len(part)
    if group:
        yield _runs(group, depth, gram)


def _runs(group, depth: int, gram: int):
    data = np.frombuffer(b"".join(p for _, _, p in group), dtype=np.uint8)
    sizes = np.array([len(p) for _, _, p in group])
    begins = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    n = len(data) - gram + 1
    h = _span_hash(_words(data), gram, n)
    low = (h & ~_POSITION) | np.arange(n, dtype=np.uint64)
    width, have = depth - gram + 1, 1
    while have * 2 <= width:
        low = np.minimum(low[:-have], low[have:])
        have *= 2
    if have < width:
        low = np.minimum(low[: len(low) - (width - have)], low[width - have :])
    place = (low & _POSITION).astype(np.int64)  # of the representative of the window at each position
    first = np.ones(len(place), dtype=bool)
    first[1:] = place[1:] != place[:-1]
    first[begins] = True
    part = np.repeat(np.arange(len(group)), sizes)[: len(place)]
    inside = np.arange(len(place)) <= (begins + sizes - depth)[part]
    at = np.flatnonzero(first & inside)
    stop = np.minimum(np.append(at[1:], len(place)), (begins + sizes - depth + 1)[part[at]])
    owner = np.array([k for k, _, _ in group])[part[at]]
    shift = (np.array([o for _, o, _ in group]) - begins)[part[at]]
    return data, owner, shift, at, stop - 1, h[place[at]].view(np.int64)


def _bytes_of(texts: list[str | None]) -> list[bytes]:
    return [(t or "").encode("utf-8", "surrogatepass") for t in texts]


def _grams(batch: pa.RecordBatch):
    """(doc, doc, grams that represent its windows) of each document."""
    for at, texts in text_pieces(batch.column(1), PIECE):
        docs = batch.column(0).slice(at, len(texts)).to_numpy()
        found: list[list[np.ndarray]] = [[] for _ in texts]
        for _, owner, _, _, _, h in gram_runs(_bytes_of(texts)):
            for a, b in zip((cuts := cuts_of(owner))[:-1], cuts[1:]):
                found[owner[a]].append(h[a:b])
        for doc, hs in zip(docs.tolist(), found):
            if hs:
                yield doc, doc, np.unique(np.concatenate(hs))


def refine(active: np.ndarray, group: np.ndarray, digit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One pass: active in order of (group, digit), with the groups' new numbers; what stands alone leaves."""
    order = np.lexsort((digit, group))
    active, group, digit = active[order], group[order], digit[order]
    new = np.ones(len(active), dtype=bool)
    new[1:] = (group[1:] != group[:-1]) | (digit[1:] != digit[:-1])
    number = np.cumsum(new) - 1
    keep = np.bincount(number, minlength=1)[number] > 1
    return active[keep], number[keep]


class Runs:
    """Runs of windows: gram key, document, start in it, and where their bytes stand in data, which ends with eight spare bytes."""

    def __init__(self, key, doc, start, begin, size, data):
        self.key, self.doc, self.start, self.begin, self.size, self.data = key, doc, start, begin, size, data

    def take(self, i) -> "Runs":
        return Runs(self.key[i], self.doc[i], self.start[i], self.begin[i], self.size[i], self.data)

    def larger_copies(self) -> np.ndarray:
        """Which runs a smaller document has as well, as a whole, under the same key."""
        gone = np.zeros(len(self.key), dtype=bool)
        if not len(gone):
            return gone
        words = _words(self.data)
        active, group = refine(np.arange(len(self.key)), self.key, self.size)
        at = 0
        while len(active):
            offset = np.minimum(at, self.size[active] - 8)
            active, group = refine(active, group, words[self.begin[active] + offset])
            at += 8
            whole = self.size[active] <= at
            if whole.any():
                done, its = active[whole], group[whole]
                cuts = cuts_of(its)
                least = np.minimum.reduceat(self.doc[done], cuts[:-1])
                gone[done] = self.doc[done] > np.repeat(least, np.diff(cuts))
                active, group = active[~whole], group[~whole]
        return gone

    def repeated_windows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(run, first, last) of the stretches of windows that a smaller document has as well, under the same key."""
        many = self.size - DEPTH + 1
        run = np.repeat(np.arange(len(many)), many)
        index = np.arange(len(run)) - np.repeat(np.cumsum(many) - many, many)
        words, place = _words(self.data), self.begin[run] + index
        active, group = np.arange(len(run)), self.key[run]
        for at in [*range(0, DEPTH - 8, 8), DEPTH - 8]:
            active, group = refine(active, group, words[place[active] + at])
        flagged = np.zeros(len(run), dtype=bool)
        if len(active):
            cuts = cuts_of(group)
            own = self.doc[run[active]]
            least = np.minimum.reduceat(own, cuts[:-1])
            flagged[active] = own > np.repeat(least, np.diff(cuts))
        f = np.flatnonzero(flagged)
        new = np.ones(len(f), dtype=bool)
        new[1:] = (np.diff(f) != 1) | (run[f[1:]] != run[f[:-1]])
        a = np.flatnonzero(new)
        b = np.append(a, len(f))[1:] - 1
        return run[f[a]], index[f[a]], index[f[b]]

    def blob(self) -> bytes:
        at = np.repeat(self.begin - (np.cumsum(self.size) - self.size), self.size) + np.arange(int(self.size.sum()))
        head = np.stack([self.key, self.doc, self.start, self.size])
        return b"".join([np.int64(len(self.key)).tobytes(), head.tobytes(), self.data[at].tobytes()])


def _from_blobs(blobs: list[bytes]) -> Runs:
    heads, bodies = [np.zeros((4, 0), np.int64)], []
    for b in blobs:
        n = int(np.frombuffer(b, dtype=np.int64, count=1)[0])
        heads.append(np.frombuffer(b, dtype=np.int64, count=4 * n, offset=8).reshape(4, n))
        bodies.append(memoryview(b)[8 + 32 * n :])
    key, doc, start, size = np.concatenate(heads, axis=1)
    return Runs(key, doc, start, np.cumsum(size) - size, size, np.frombuffer(b"".join([*bodies, bytes(8)]), dtype=np.uint8))


def _known(doc: np.ndarray, start: np.ndarray, stop: np.ndarray, buckets: int):
    """Ranges that are removed whatever else is found, dealt by their documents."""
    if len(doc):
        order = np.argsort(bucket := bucket_of(doc, buckets), kind="stable")
        rows, cuts = np.stack([doc[order], start[order], stop[order]]), cuts_of(bucket[order])
        yield packed_rows(bucket[order][cuts[:-1]], True, [rows[:, a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:])])


def _emit(batches, buckets: int, hot: np.ndarray):
    """Runs of the grams that stay, from batches (doc, text, hs, whole)."""
    for batch in batches:
        for at, texts in text_pieces(batch.column(1), BATCH):
            part = batch.slice(at, len(texts))
            docs, whole = part.column(0).to_numpy(), np.array(part.column(3).to_pylist(), dtype=bool)
            blobs = _bytes_of(texts)
            sizes = np.array([len(b) for b in blobs], dtype=np.int64)
            gone = whole & (sizes >= DEPTH)
            yield from _known(docs[gone], np.zeros(int(gone.sum()), np.int64), sizes[gone], buckets)
            lists = part.column(2)
            counts = np.diff(lists.offsets.to_numpy())
            stay = _tagged(lists.flatten().to_numpy(), np.repeat(np.arange(len(texts)), counts))
            found = [_picked(*x, docs, stay, hot) for x in gram_runs([b"" if w else b for b, w in zip(blobs, whole)])]
            if found:
                shift = np.cumsum([0, *(len(r.data) for r in found[:-1])])
                runs = Runs(*(np.concatenate([getattr(r, name) for r in found]) for name in ("key", "doc", "start")),
                            np.concatenate([r.begin + s for r, s in zip(found, shift)]), np.concatenate([r.size for r in found]),
                            np.concatenate([*(r.data for r in found), np.zeros(8, np.uint8)]))
                copy = runs.larger_copies()
                yield from _known(runs.doc[copy], runs.start[copy], (runs.start + runs.size)[copy], buckets)
                runs = runs.take(~copy)
                bucket = bucket_of(runs.key, buckets)
                order = np.argsort(bucket, kind="stable")
                cuts = cuts_of(bucket[order])
                if len(order):
                    yield packed_rows(bucket[order][cuts[:-1]], False, [runs.take(order[a:b]).blob() for a, b in zip(cuts[:-1], cuts[1:])])


def _tagged(h: np.ndarray, owner: np.ndarray) -> np.ndarray:
    return mix(h.view(np.uint64) + owner.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def _picked(data, owner, shift, first, last, h, docs, stay, hot) -> Runs:
    pick = np.flatnonzero(np.isin(_tagged(h, owner), stay))
    h, owner, shift, first, last = h[pick], owner[pick], shift[pick], first[pick], last[pick]
    often = np.isin(h, hot) if len(hot) else np.zeros(len(h), dtype=bool)
    if often.any():  # one more pass: every window on its own, by all of its bytes
        many = (last - first + 1)[often]
        at = np.repeat(first[often] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
        own = _span_hash(_words(data), DEPTH, len(data) - DEPTH + 1)[at].view(np.int64)
        h, first, last = np.concatenate([h[~often], own]), np.concatenate([first[~often], at]), np.concatenate([last[~often], at])
        owner, shift = (np.concatenate([x[~often], np.repeat(x[often], many)]) for x in (owner, shift))
    return Runs(h, docs[owner], first + shift, first, last - first + DEPTH, data)


def _match(batches):
    """(doc, start, stop) of what is removed, one bucket after the other."""
    names = ["doc", "start", "stop"]
    for _, blobs, known in by_bucket(batches):
        for b in known:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in np.frombuffer(b, dtype=np.int64).reshape(3, -1)], names=names)
        if blobs:
            runs = _from_blobs(blobs)
            copy = runs.larger_copies()
            yield pa.RecordBatch.from_arrays([pa.array(x[copy]) for x in (runs.doc, runs.start, runs.start + runs.size)], names=names)
            runs = runs.take(~copy)
            run, a, b = runs.repeated_windows()
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (runs.doc[run], runs.start[run] + a, runs.start[run] + b + DEPTH)], names=names)


def _cut(batches, names, types, digests: bool):
    for batch in batches:
        lists = batch.column(2)
        for at, texts in text_pieces(batch.column(1), BATCH):
            cols: list[list] = [[], [], [], []]
            for blob, spans in zip(_bytes_of(texts), lists.slice(at, len(texts))):
                merged: list[list[int]] = []
                if spans.is_valid:
                    both = spans.values
                    start, stop = both.field("start").to_numpy(), np.minimum(both.field("stop").to_numpy(), len(blob))
                    order = np.argsort(start, kind="stable")
                    for a, b in zip(start[order].tolist(), stop[order].tolist()):
                        if merged and a <= merged[-1][1]:
                            merged[-1][1] = max(merged[-1][1], b)
                        elif a < b:
                            merged.append([a, b])
                kept, done = [], 0
                for a, b in merged:
                    kept.append(blob[done:a])
                    done = b
                kept.append(blob[done:])
                left = b"".join(kept)
                for column, x in zip(cols, (len(blob), len(blob) - len(left), len(merged), hashlib.sha256(left).hexdigest() if digests else left)):
                    column.append(x)
            yield pa.record_batch([batch.column(0).slice(at, len(texts)), *(pa.array(c, t) for c, t in zip(cols, types))], names=names)


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(doc, spans): for each document that loses bytes, the byte ranges [start, stop), which may overlap."""
    prepare(docs.sparkSession)
    texts = docs.where(F.col("doc_id").isNotNull()).select("doc_id", "text")
    sizes = durable(texts.select("doc_id", F.xxhash64("text").alias("a"), F.xxhash64(F.lit(50), F.col("text")).alias("b"), F.octet_length("text").alias("n")), "sizes")
    total = sizes.agg(F.sum("n").cast("long")).first()[0] or 0
    tokens = total // GRAM_BYTES
    found = durable(shared_tokens(texts, max(1, -(-tokens // TOKENS)), _grams, max(HOT, tokens // HOT_SHARE)), "grams")
    hot = np.concatenate([np.zeros(0, np.int64), *(np.array(r["hs"], dtype=np.int64) for r in found.where("rep is null").select("hs").collect())])
    # At most HOT_SHARE grams can be hot, as each of them is that share of all.
    hot = texts.sparkSession.sparkContext.broadcast(np.unique(hot))

    first = sizes.where(F.col("n") >= DEPTH).groupBy("a", "b", "n").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("c")).where("c > 1")
    copies = sizes.join(first, ["a", "b", "n"]).where("doc_id > least").select(F.col("doc_id").alias("doc"), F.lit(True).alias("whole")).distinct()
    stay = found.where("rep is not null").join(copies, F.col("rep") == F.col("doc"), "full")
    none = F.array().cast("array<bigint>")
    whole = F.coalesce("whole", F.lit(False))
    stay = stay.select(F.coalesce("doc", "rep").alias("doc"), F.when(whole | F.col("hs").isNull(), none).otherwise(F.col("hs")).alias("hs"), whole.alias("whole"))
    buckets = max(1, -(-total // TEXT))
    emit = lambda batches: _emit(batches, buckets, hot.value)
    runs = texts.join(stay.hint("merge"), texts["doc_id"] == stay["doc"]).select("doc", "text", "hs", "whole").mapInArrow(trimmed(emit), DEALT)
    ranges = dealt(runs).mapInArrow(trimmed(_match), "doc long, start long, stop long")
    spans = durable(ranges.groupBy("doc").agg(F.collect_list(F.struct("start", "stop")).alias("spans")), "spans")
    for t in (found, sizes):
        discard(t)
    return spans


def cut_repeats(docs: DataFrame, digests: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans) and the kept bytes, or their digest, for every row."""
    spans = repeated_spans(docs)
    rows = docs.select("doc_id", "text").join(spans.hint("merge"), F.col("doc_id") == spans["doc"], "left").select("doc_id", "text", "spans")
    last, kind = ("kept_sha256", "string") if digests else ("kept", "binary")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", last]
    types = [pa.int64()] * 3 + [pa.string() if digests else pa.binary()]
    return rows.mapInArrow(trimmed(lambda it: _cut(it, names, types, digests)), f"doc_id long, n_bytes long, n_removed long, n_spans long, {last} {kind}")


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), digests=True)


QUERIES = {"op6_suffix_dedup": op6_suffix_dedup}
