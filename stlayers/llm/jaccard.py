"""N-gram Jaccard join by token-combination prefixes.

A document is its set of word n-grams, as 64-bit hashes in order. With o the overlap a link needs and l a number of
tokens, two linked sets share at least l tokens within their first n - o + l in any common order: the extended prefix.
  1. Equal sets are one node. Each node's prefix in hash order is dealt by token; a node that shares fewer tokens with
     other nodes there than a link would need leaves, which most do.
  2. Star round, on FEW shared tokens of each node: it meets the least node and the one that shares the largest part of
     its tokens, and is verified against the CENTRES met most often; links give components. This only saves work later.
  3. Whole sets of what is left are dealt by token; tokens of a single component count as own, and a node whose other
     tokens are too few for a link leaves. The rest are ordered by exact frequency, rare ones first. Rare tokens of the
     prefix index alone. Frequent ones fall into classes by hash and index in combinations of two within a class; the
     prefix is longer by the number of classes, so that two linked sets share two tokens of some class. Classes grow with
     the set, so that its combinations grow in proportion to its length.
  4. Verification by exact set sizes; links of both rounds give the components. A pair with a common centre is verified
     only if its counts beside that centre, known from step 2, allow a link: copies that keep their distance from a group's
     centre do not meet all of the group.
Pairs inside a component are never formed, and every link between two components is found: the result is exact.

Tokens travel packed (see packed): a token that very many documents hold is nobody's bucket.

Defined cases: null or empty text has no tokens and links with nothing; texts with fewer words than n are one token; a
null doc_id has no component; rows that repeat a doc_id are taken for themselves and share its class; an empty table
gives an empty result; other columns pass through keep_representatives untouched, whatever their names.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import discard, durable, prepare, table, text_pieces, trimmed
from .components import connected_components
from .packed import A as _A, B as _B, count_buckets, mix as _mix, shared_tokens

CENTRES, FEW = 2, 8
RARE = 64
CLASS = 32  # set sizes for each doubling of the classes of frequent tokens
CHUNK = 1 << 22
LONG_WORD = 1 << 12
FEW_ROWS, PRE = 50_000, 16

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_MASK = np.array([(1 << (8 * i)) - 1 for i in range(9)], dtype=np.uint64)


def word_hashes(blobs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of the lower-cased words of all texts, and the number of words of each."""
    data = _LOWER[np.frombuffer(b"".join(blobs) + b" " * 9, dtype=np.uint8)]
    size = np.array([len(b) for b in blobs], dtype=np.int64)
    stop = np.cumsum(size)
    start = stop - size
    blank = _BLANK[data]
    first, last = ~blank, ~blank
    first[1:] &= blank[:-1]
    last[:-1] &= blank[1:]
    some = size > 0
    first[start[some]] |= ~blank[start[some]]
    last[stop[some] - 1] |= ~blank[stop[some] - 1]
    at = np.flatnonzero(first)
    n = np.flatnonzero(last) + 1 - at
    eight = np.ndarray(shape=(len(data) - 7,), dtype="<u8", buffer=data.data, strides=(1,))
    h = _mix((eight[at] & _MASK[np.minimum(n, 8)]) + n.astype(np.uint64) * _B)
    left, k = np.flatnonzero((n > 8) & (n <= LONG_WORD)), 8
    while len(left):
        h[left] = _mix(h[left] * _A + (eight[at[left] + k] & _MASK[np.minimum(n[left] - k, 8)]))
        k += 8
        left = left[n[left] > k]
    for i in np.flatnonzero(n > LONG_WORD).tolist():
        h[i] = int.from_bytes(hashlib.blake2b(data[at[i] : at[i] + n[i]].tobytes(), digest_size=8).digest(), "little")
    return h, np.searchsorted(at, stop) - np.searchsorted(at, start)


def _cut_at_blanks(blob: bytes, size: int):
    """Parts of about `size` bytes, cut between words."""
    lo = 0
    while lo < len(blob):
        hi = lo + size
        while hi < len(blob) and not _BLANK[blob[hi]]:
            hi += 1
        yield blob[lo:hi]
        lo = hi


def gram_sets(texts: list[str | None], k: int) -> list[np.ndarray]:
    """The distinct hashes of each text's k-word windows, in order, as signed numbers."""
    blobs = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    if len(blobs) == 1 and len(blobs[0]) > 2 * CHUNK:
        h = np.concatenate([word_hashes([part])[0] for part in _cut_at_blanks(blobs[0], CHUNK)])
        count = np.array([len(h)])
    else:
        h, count = word_hashes(blobs)
    grams = np.zeros(max(0, len(h) - k + 1), dtype=np.uint64)
    for j in range(k):
        grams = _mix(grams + h[j : j + len(grams)] * _A)
    out = []
    for n, at in zip(count.tolist(), (np.cumsum(count) - count).tolist()):
        if n >= k:
            x = np.sort(grams[at : at + n - k + 1].view(np.int64))
            out.append(x[np.append(True, x[1:] != x[:-1])])
        else:  # the few words there are, as one token
            whole = hashlib.blake2b(h[at : at + n].tobytes(), digest_size=8, person=b"few words").digest()
            out.append(np.frombuffer(whole, dtype=np.int64)[: 1 if n else 0])
    return out


def _key(grams: np.ndarray) -> tuple[int, int]:
    digest = hashlib.blake2b(grams.tobytes(), digest_size=16).digest()
    return int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:], "little", signed=True)


def _ceil(percent: int, n: int) -> int:
    return (percent * n + 99) // 100


def _shared(percent: int, n: int) -> int:
    """l for the prefix of n tokens in hash order."""
    return min(_ceil(percent, n), max(3, n // 10))


def _sketches(docs: DataFrame, k: int, percent: int) -> DataFrame:
    """(doc_id, t, n, k1, k2, prefix) for each row: the set's size and key, and its prefix in hash order."""

    def run(batches):
        for batch in batches:
            for at, texts in text_pieces(batch.column(2), CHUNK):
                sets = gram_sets(texts, k)
                keys = [_key(s) for s in sets]
                heads = [s[: len(s) - _ceil(percent, len(s)) + _shared(percent, len(s))].tobytes() if len(s) > 1 else b"" for s in sets]
                part = batch.slice(at, len(texts))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array([a for a, _ in keys], pa.int64()),
                     pa.array([b for _, b in keys], pa.int64()), pa.array(heads, pa.binary())], names=["doc_id", "t", "n", "k1", "k2", "prefix"])

    return docs.select("doc_id", "t", "text").mapInArrow(trimmed(run), "doc_id long, t long, n long, k1 long, k2 long, prefix binary")


def _whole_sets(docs: DataFrame, k: int) -> DataFrame:
    """(rep, n, hs) from (doc_id, k1, k2, text), for the rows whose set has that key."""

    def run(batches):
        for batch in batches:
            for at, texts in text_pieces(batch.column(3), CHUNK):
                part = batch.slice(at, len(texts))
                sets = gram_sets(texts, k)
                keys = zip(part.column(1).to_pylist(), part.column(2).to_pylist())
                same = np.flatnonzero([_key(s) == key for s, key in zip(sets, keys)])
                sets = [sets[i] for i in same]
                sizes = np.array([len(s) for s in sets], dtype=np.int64)
                flat = np.concatenate([np.zeros(0, np.int64), *sets])
                lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)).astype(np.int32)), pa.array(flat))
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(same)), pa.array(sizes), lists], names=["rep", "n", "hs"])

    found = docs.select("doc_id", "k1", "k2", "text").mapInArrow(trimmed(run), "rep long, n long, hs array<bigint>")
    return found.groupBy("rep", "n").agg(F.first("hs").alias("hs"))


def _compared(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b, i, s): for each of pairs(a, b) the tokens both sets hold, and the sum of their sizes."""
    sa = sets.select(F.col("rep").alias("a"), F.col("hs").alias("ha"))
    sb = sets.select(F.col("rep").alias("b"), F.col("hs").alias("hb"))
    both = pairs.join(sa.hint("merge"), "a").join(sb.hint("merge"), "b")
    return both.select("a", "b", F.size(F.array_intersect("ha", "hb")).cast("long").alias("i"), (F.size("ha") + F.size("hb")).alias("s"))


def _linked(compared: DataFrame, percent: int) -> DataFrame:
    return compared.where(100 * F.col("i") >= percent * (F.col("s") - F.col("i"))).select("a", "b")


def _star(able: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b): each node a of able(rep, n, q, few) with its centres b."""
    rows = able.select("rep", "n", "q", F.explode("few").alias("sig"))
    ends = rows.groupBy("sig").agg(F.min(F.struct("rep", "n")).alias("lo"), F.max(F.struct("q", "rep", "n")).alias("hi"))
    met = rows.join(ends.hint("merge"), "sig").withColumn("c", F.explode(F.array_distinct(F.array("lo", F.struct("hi.rep", "hi.n")))))
    close = f"100 * least(n, c.n) >= {percent} * greatest(n, c.n)"
    met = met.where(f"rep <> c.rep AND {close}").groupBy("rep", F.col("c.rep").alias("centre")).agg(F.count(F.lit(1)).alias("r"))
    best = met.withColumn("at", F.row_number().over(Window.partitionBy("rep").orderBy(F.desc("r"), "centre"))).where(F.col("at") <= CENTRES)
    return best.select(F.col("rep").alias("a"), F.col("centre").alias("b"))


def _references(open_: DataFrame, stars: DataFrame, sets: DataFrame) -> DataFrame:
    """open_ with refs, an array of (c, i, e): for each centre c of a node, and for a centre itself, how many tokens they
    share, and how many of hs, the tokens that other components hold as well, c lacks. Of two nodes with a common centre
    the shared tokens are at most the lesser i and, outside the centre, the lesser e."""
    own = stars.select(F.col("b").alias("rep")).distinct().join(open_.select("rep", "n").hint("merge"), "rep")
    refs = stars.select(F.col("a").alias("rep"), F.col("b").alias("c"), "i").union(own.select("rep", F.col("rep").alias("c"), F.col("n").alias("i")))
    held = sets.select(F.col("rep").alias("c"), F.col("hs").alias("hc"))
    met = refs.join(open_.select("rep", "hs").hint("merge"), "rep").join(held.hint("merge"), "c")
    met = met.select("rep", F.struct("c", "i", F.size(F.array_except("hs", "hc")).cast("long").alias("e")).alias("ref"))
    return open_.join(met.groupBy("rep").agg(F.collect_list("ref").alias("refs")), "rep", "left")


def _sketched(docs: DataFrame, k: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, t, n, component_id) for every row of docs, t being a hash of its text.

    percent must be over 50: only then do two different sets that link share two tokens, on which the index rests.
    """
    if percent <= 50:
        raise ValueError(f"percent must be over 50, not {percent}")
    prepare(docs.sparkSession)
    docs = docs.select("doc_id", F.xxhash64("text").alias("t"), "text")
    members = durable(_sketches(docs, k, percent), "sketches")
    rows = members.count()
    few, many = max(2, rows // FEW_ROWS), max(12, 6 * rows // FEW_ROWS)  # tasks for slim tables, and for those with sets
    named = members.where("doc_id is not null and n > 0")
    nodes = durable(named.groupBy("k1", "k2", "n").agg(F.min("doc_id").alias("rep"), F.first("prefix").alias("prefix")), "nodes", many)
    slim = nodes.select("k1", "k2", "n", "rep")

    tokens = nodes.agg(F.sum(F.octet_length("prefix") / 8).cast("long")).first()[0]
    met = shared_tokens(nodes.where("n > 1").select("rep", F.col("rep").alias("who"), "prefix"), count_buckets(tokens))
    met = met.where("rep is not null").select("rep", F.size("hs").alias("m"), F.slice("hs", 1, FEW).alias("few"))
    least = f"(({percent} * n + 99) div 100)"  # the smallest partner of a set of n tokens
    able = met.join(slim, "rep").where(f"m >= least(({percent} * {least} + 99) div 100, greatest(3L, {least} div 10L))")
    able = durable(able.select("rep", "n", "k1", "k2", F.expr("1000L * m div n").alias("q"), "few"), "able", few)
    # The node list grows with the corpus, so this join is never a broadcast.
    wanted = docs.join(able.hint("merge").select(F.col("rep").alias("doc_id"), "k1", "k2"), "doc_id")
    held = durable(_whole_sets(wanted, k), "sets", many)

    stars = durable(_compared(_star(able, percent), held), "stars", many)
    links = _linked(stars, percent)
    parts = durable(connected_components(links), "parts", few)
    placed = held.join(parts.select(F.col("node").alias("rep"), "component"), "rep", "left").withColumn("who", F.coalesce("component", "rep"))
    tokens = held.agg(F.sum("n")).first()[0]
    mixed = shared_tokens(placed.select("rep", "who", "hs"), count_buckets(tokens))
    open_ = mixed.join(placed.select("rep", "n", "who"), "rep").where(f"size(hs) >= {least}")
    open_ = durable(open_.select("rep", "n", F.col("who").alias("comp"), "hs"), "open", many)
    again = durable(_cross(_index(_references(open_, stars, held), percent, many), percent, many).distinct(), "pairs", many)
    more = durable(_linked(_compared(again, held), percent), "links", many)
    if more.limit(1).count():
        found = durable(connected_components(links.union(more)), "parts", few)
    else:
        found = parts

    classes = durable(slim.join(found.withColumnRenamed("node", "rep"), "rep", "left").select("k1", "k2", "n", F.coalesce("component", "rep").alias("component_id")), "classes", few)
    for t in (nodes, able, held, stars, open_, again, more):
        discard(t)
    out = members.drop("prefix").join(classes, ["k1", "k2", "n"], "left")
    return out.select("doc_id", "t", "n", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def jaccard_classes(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row of docs(doc_id, text)."""
    return _sketched(docs, k, percent).select("doc_id", F.col("n").alias("n_shingles"), "component_id")


def _level(n: int) -> int:
    """The frequent tokens of two linked sets, the smaller one of n tokens, fall into 2 ** level classes."""
    return max(1, n // CLASS).bit_length() - 1


def index_entries(n: int, df: np.ndarray, hs: np.ndarray, percent: int):
    """(sig, s, u, pre, classes) of a node of n tokens whose tokens hs, df nodes hold each, are not its own.

    s: the entry serves beside partners that are no smaller, whose larger overlap makes the prefix shorter. u: the most
    that two sets can share when the entry holds their first common token, or the first two common ones of a class. pre: the
    frequent tokens before the entry's second one, at most PRE of them, by which a pair is known to have met before.
    """
    order = np.lexsort((hs, df))
    df, hs = df[order], hs[order]
    m = len(hs)
    out: dict[tuple[int, bool], tuple] = {}
    needs = {True: -(-2 * percent * n // (100 + percent)), False: _ceil(percent, n)}
    own = _level(n)
    for level in {own, _level(_ceil(percent, n))}:  # of the smaller set of a pair
        classes = 1 << level
        for s, need in needs.items():
            if s and level != own:
                continue
            size = min(m, m - need + classes + 1)
            if size <= 0:
                continue
            single = int(np.searchsorted(df[:size], RARE, side="right"))
            for i in np.flatnonzero(df[:single] > 1).tolist():
                out[int(hs[i]), s] = (m - i, [], 1)
            kind = hs[single:size].view(np.uint64) >> np.uint64(17) & np.uint64(classes - 1)
            for c in np.unique(kind).tolist():
                mine = np.flatnonzero(kind == c) + single
                x, y = np.triu_indices(len(mine), 1)
                low, high = np.minimum(hs[mine[x]], hs[mine[y]]), np.maximum(hs[mine[x]], hs[mine[y]])
                sig = _mix(_mix(low.view(np.uint64) * _A + np.uint64(level)) + high.view(np.uint64) * _B).view(np.int64)
                pre = {at: hs[max(single, at - PRE) : at].tolist() for at in mine[1:].tolist()}
                for g, at in zip(sig.tolist(), mine[y].tolist()):
                    out[g, s] = (m - at + classes, pre[at], classes)
    return [(sig, s, *rest) for (sig, s), rest in out.items()]


REFS = "array<struct<c:bigint,i:bigint,e:bigint>>"


def _index(nodes: DataFrame, percent: int, files: int) -> DataFrame:
    """(sig, s, u, pre, classes, rep, n, comp, refs): the index entries of nodes(rep, n, comp, hs, refs)."""
    rows = nodes.select("rep", F.explode("hs").alias("h"))
    counts = durable(rows.groupBy("h").agg(F.count(F.lit(1)).alias("df")), "frequency", files)
    lists = rows.join(counts.hint("merge"), "h").groupBy("rep").agg(F.collect_list("df").alias("dfs"), F.collect_list("h").alias("hs"))
    lists = nodes.select("rep", "n", "comp", "refs").join(lists.hint("merge"), "rep").select("rep", "n", "comp", "refs", "dfs", "hs")

    def run(batches):
        for batch in batches:
            for i, n in enumerate(batch.column(1).to_pylist()):
                df, hs = (batch.column(c)[i].values.to_numpy() for c in (4, 5))
                found = index_entries(n, df, hs, percent)
                if found:
                    sig, s, u, pre, classes = zip(*found)
                    same = [batch.column(c).take(pa.array([i] * len(sig))) for c in range(4)]
                    own = [pa.array(sig, pa.int64()), pa.array(s), pa.array(u, pa.int64()), pa.array(pre, pa.list_(pa.int64())), pa.array(classes, pa.int32())]
                    yield pa.RecordBatch.from_arrays([*own, *same], names=["sig", "s", "u", "pre", "classes", "rep", "n", "comp", "refs"])

    return lists.mapInArrow(trimmed(run), f"sig long, s boolean, u long, pre array<bigint>, classes int, rep long, n long, comp long, refs {REFS}")


def _cross(rows: DataFrame, percent: int, files: int) -> DataFrame:
    """Pairs (a, b) of one sig in different components whose sizes and references allow a link.

    Never by broadcast: exploded rows have no size estimate to trust."""
    every = durable(rows, "entries", files)
    ends = every.groupBy("sig").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("sig")
    rows = durable(every.join(ends.hint("merge"), "sig"), "entries", files)  # written down, so that a hot sig can be split below
    discard(every)
    names = lambda p: [F.col(c).alias(f"{c}{p}") for c in ("rep", "n", "comp", "u", "refs", "pre")]
    x = rows.where("s").select("sig", "classes", *names(1))
    y = rows.where("not s").select("sig", *names(2))
    enough = lambda most: f"{100 + percent} * ({most}) >= {percent} * (n1 + n2)"
    fits = f"(n1 < n2 OR (n1 = n2 AND rep1 < rep2)) AND comp1 <> comp2 AND 100 * n1 >= {percent} * n2 AND {enough('least(u1, u2)')}"
    refs = f"forall(coalesce(refs1, array()), p -> forall(coalesce(refs2, array()), q -> p.c <> q.c OR {enough('least(p.i, q.i) + least(p.e, q.e)')}))"
    # Two tokens of one class before this entry are an entry as well, and the pair meets there.
    both = "array_intersect(pre1, pre2)"
    first = f"size({both}) = size(array_distinct(transform({both}, h -> shiftrightunsigned(h, 17) & CAST(classes - 1 AS BIGINT))))"
    met = x.join(y.hint("merge"), "sig").where(f"{fits} AND {first} AND {refs}")
    return met.select(F.least("rep1", "rep2").alias("a"), F.greatest("rep1", "rep2").alias("b"))


def keep_representatives(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """docs with one document (the least doc_id) of each group of near copies; columns as in docs.

    Rows without a doc_id are in no group and stay; so do equal rows of the document that stays. Rows go by doc_id and
    text, so that of a doc_id with two texts the one that is a copy goes.
    """
    stay = durable(_sketched(docs, k, percent).where("doc_id <> component_id").select("doc_id", "t").distinct(), "copies")
    gone = (docs["doc_id"] == stay["doc_id"]) & (F.xxhash64(docs["text"]) == stay["t"])
    return docs.join(stay, gone, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_classes(table(spark, sf_dir, "documents"), 4, 85)


QUERIES = {"op7_jaccard_join": op7_jaccard_join}
