"""Tokens of many sets, dealt by hash value in packed rows.

A row holds the entries of one bucket of hash values as numpy arrays: (bucket, known, blob), the blob being the int64
columns sig, rep, who of its entries, one after the other. Buckets grow in number with the tokens, so that each holds
about BUCKET of them. A token that one batch of sets holds often is settled in that batch and sends no more than SEEN
entries to its bucket, so a hot token is nobody's bucket.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import trimmed

FLUSH, BUCKET, SEEN = 1 << 20, 1 << 17, 16
DEALT = "bucket long, known boolean, blob binary"
A, B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9)


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * B
    return h ^ (h >> np.uint64(29))


def bucket_of(x: np.ndarray, buckets: int) -> np.ndarray:
    return (mix(x.view(np.uint64) * A) % np.uint64(buckets)).astype(np.int64)


def count_buckets(tokens: int | None) -> int:
    return max(1, -(-(tokens or 0) // BUCKET))


def dealt(rows: DataFrame) -> DataFrame:
    """Rows of one bucket one after the other in one task."""
    return rows.repartition("bucket").sortWithinPartitions("bucket")


def cuts_of(x: np.ndarray) -> np.ndarray:
    """Where runs of equal values of a sorted array begin, and its end."""
    return np.append(np.flatnonzero(np.append(True, x[1:] != x[:-1])[: len(x)]), len(x))


def _packed(bucket: np.ndarray, known: bool, columns: tuple[np.ndarray, ...]):
    if len(bucket):
        order = np.argsort(bucket, kind="stable")
        bucket, columns = bucket[order], np.stack([c[order] for c in columns])
        cuts = cuts_of(bucket)
        blobs = [columns[:, a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:])]
        yield packed_rows(bucket[cuts[:-1]], known, blobs)


def packed_rows(bucket: np.ndarray, known: bool, blobs: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(bucket, pa.int64()), pa.array([known] * len(blobs), pa.bool_()), pa.array(blobs, pa.binary())], names=["bucket", "known", "blob"])


def _asked(sig: np.ndarray, rep: np.ndarray, who: np.ndarray, buckets: int, counted: bool):
    """Entries of one batch of sets. Where a token's entries differ in who, the answer is known; two of them still go to
    the token's bucket, where other batches ask. Of entries that agree, SEEN go there and the others count as known.
    counted: who is rep, and its place is taken by the number of entries that an asking one stands for."""
    order = np.lexsort((who, sig))
    sig, rep, who = sig[order], rep[order], who[order]
    cuts = cuts_of(sig)
    starts, sizes = cuts[:-1], np.diff(cuts)
    group = np.repeat(np.arange(len(starts)), sizes)
    mixed = (who[starts] != who[starts + sizes - 1])[group]
    place = np.arange(len(sig)) - starts[group]
    last = place == sizes[group] - 1
    ask = np.where(mixed, (place == 0) | last, place < SEEN)
    if counted:
        who = np.where(mixed & last, sizes[group] - 1, 1)
    yield from _packed(bucket_of(sig[ask], buckets), False, (sig[ask], rep[ask], who[ask]))
    yield from _packed(bucket_of(rep[~ask], buckets), True, (sig[~ask], rep[~ask], who[~ask]))


def by_bucket(batches):
    """(bucket, blobs that ask, blobs of what is known) of one bucket after the other."""
    now, parts = None, ([], [])
    for batch in batches:
        for bucket, known, blob in zip(*(c.to_pylist() for c in batch.columns)):
            if bucket != now and now is not None:
                yield now, *parts
                parts = ([], [])
            now = bucket
            parts[known].append(blob)
    if now is not None:
        yield now, *parts


def _entries(blobs: list[bytes]) -> np.ndarray:
    return np.concatenate([np.zeros((3, 0), np.int64), *(np.frombuffer(b, dtype=np.int64).reshape(3, -1) for b in blobs)], axis=1)


def _sets(batch: pa.RecordBatch):
    for rep, who, tokens in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
        yield rep, who, np.frombuffer(tokens.as_py(), dtype=np.int64) if pa.types.is_binary(tokens.type) else tokens.values.to_numpy()


def shared_tokens(nodes: DataFrame, buckets: int, sets: Callable = _sets, hot: int | None = None) -> DataFrame:
    """(rep, hs) from nodes(rep, who, tokens as binary or array): each set's tokens that sets of another who hold as well.

    sets: (rep, who, tokens) from a batch of nodes, where they are not columns. Of a token that very many sets of one who
    hold, some may be returned although no other who holds it. hot: who is rep everywhere; rows without a rep list tokens
    that more than so many sets hold.
    """

    def ask(batches):
        held, size = [], 0
        for batch in batches:
            for item in sets(batch):
                held.append(item)
                size += len(item[2])
                if size >= FLUSH:
                    yield from flush(held)
                    held, size = [], 0
        if held:
            yield from flush(held)

    def flush(held):
        sizes = [len(x) for _, _, x in held]
        each = [np.repeat(np.array([x[i] for x in held], dtype=np.int64), sizes) for i in (0, 1)]
        yield from _asked(np.concatenate([x for _, _, x in held]), *each, buckets, hot is not None)

    def answer(batches):
        for _, asked, known in by_bucket(batches):
            sig, rep, who = _entries(asked)
            order = np.argsort(sig, kind="stable")
            sig, rep, who = sig[order], rep[order], who[order]
            if len(sig):
                cuts = cuts_of(sig)
                starts, sizes = cuts[:-1], np.diff(cuts)
                if hot is None:
                    mixed = np.minimum.reduceat(who, starts) != np.maximum.reduceat(who, starts)
                else:
                    mixed = sizes > 1
                    often = sig[starts[np.add.reduceat(who, starts) > hot]]
                    if len(often):
                        yield packed_rows(np.array([-1]), False, [np.stack([often, often, often]).tobytes()])
                keep = np.repeat(mixed, sizes)
                sig, rep, who = sig[keep], rep[keep], who[keep]
            sig, rep, who = (np.concatenate(pair) for pair in zip((sig, rep, who), _entries(known)))
            yield from _packed(bucket_of(rep, buckets), False, (sig, rep, who))

    def regroup(batches):
        for bucket, blobs, _ in by_bucket(batches):
            sig, rep, _ = _entries(blobs)
            if bucket < 0:
                cuts, reps = np.array([0, len(sig)]), pa.array([None], pa.int64())
            else:
                order = np.lexsort((sig, rep))
                sig, rep = sig[order], rep[order]
                cuts = cuts_of(rep)
                reps = pa.array(rep[cuts[:-1]], pa.int64())
            yield pa.RecordBatch.from_arrays([reps, pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(sig))], names=["rep", "hs"])

    answered = dealt(nodes.mapInArrow(trimmed(ask), DEALT)).mapInArrow(trimmed(answer), DEALT)
    return dealt(answered).mapInArrow(trimmed(regroup), "rep long, hs array<bigint>")
