"""BPE encoding and decoding, with tree concatenation for long unsplit text.

The vocabulary's normaliser and splitter never join characters across ASCII white space, so a text is the
sequence of its white-space-separated chunks, and a chunk's tokens do not depend on its neighbours. Short
chunks go to the tokenizers library once each (a cache bounded by bytes keeps their ids); plain Latin texts are cut into
still smaller units, where the splitter cuts anyway. A chunk over LONG characters
is split into its words by the library's own normaliser and splitter, and each long word is encoded by
halves: leaves of at most LEAF symbols are merged directly, and at every join a window around it is
re-encoded and grown until its first tokens are the left half's and its last tokens the right half's. Tokens
of a byte-pair encoding are valid as a whole when each adjacent pair is, so that agreement makes the join exact.
Words over PARALLEL characters are not one task's work: they are cut into rows, their parts are encoded by many tasks, and
neighbouring parts are joined level by level, each level a shuffle; the documents that hold them get the ids by a join.

Defined cases: null or empty text has no tokens and decodes to the empty string; special tokens spelled in a
text are matched as the library matches them; repeated rows give repeated results; an empty table gives an
empty result; other columns are not read (encode_documents passes them through in `keep`, whatever their names).
"""

from __future__ import annotations

import hashlib
import heapq
import json
import os
import re
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, durable, prepare, table, text_pieces, trimmed

LONG, LEAF, PARALLEL = 2000, 1024, 1 << 18
CACHE_BYTES, ENTRY_BYTES = 64 << 20, 360  # of one generation of the cache; of an entry beside its characters
TOGETHER, CUT = 256, "\n"  # units encoded as one text; what is put behind a word's last token to cut there
CHUNK = re.compile("[^ \t\n\r\x0b\x0c]+").findall
# In texts of these characters alone (no apostrophes, no special tokens) the splitter cuts wherever letters, digits
# and symbols meet, so that lower-case units, of which there are far fewer than chunks, can be kept instead.
PLAIN = re.compile("[\t-\r -&(-~À-ÖØ-öø-ÿ]*").fullmatch
UNIT = re.compile("[a-zß-öø-ÿ]+|[0-9]|[!-&(-/:-@\\[-`{-~]+").findall


def default_tokenizer() -> str:
    from stlayers import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class Merges:
    """The merge table of a byte-pair vocabulary with word ends, and encoding of one word by it."""

    def __init__(self, path: str):
        model = json.loads(open(path, encoding="utf-8").read())["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.end = model.get("end_of_word_suffix") or ""
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.rank = {(self.ids[a], self.ids[b]): (k, self.ids[a + b]) for k, (a, b) in enumerate(pairs)}

    def symbols(self, word: str) -> list[int]:
        last = len(word) - 1
        found = (self.ids.get(c + self.end if i == last else c) for i, c in enumerate(word))
        return [x for x in found if x is not None]

    def merge(self, symbols: list[int]) -> list[tuple[int, int]]:
        """(token, number of symbols) after all merges, lowest rank first, leftmost among equals."""
        n = len(symbols)
        ids, spans = list(symbols), [1] * n
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        heap = []
        for i in range(n - 1):
            if found := self.rank.get((ids[i], ids[i + 1])):
                heap.append((found[0], i, found[1], ids[i], ids[i + 1]))
        heapq.heapify(heap)
        while heap:
            _, i, made, a, b = heapq.heappop(heap)
            j = after[i]
            if spans[i] == 0 or j < 0 or ids[i] != a or ids[j] != b:
                continue
            ids[i], spans[i], spans[j] = made, spans[i] + spans[j], 0
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y >= 0 and (found := self.rank.get((ids[x], ids[y]))):
                    heapq.heappush(heap, (found[0], x, found[1], ids[x], ids[y]))
        return [(ids[i], spans[i]) for i in range(n) if spans[i]]

    def join(self, symbols: list[int], middle: int, left: list, right: list) -> list:
        """The encoding of symbols from those of its parts before and after `middle`."""
        width = 2
        while True:
            a, b = left[-width:] if width < len(left) else left, right[:width]
            lo = middle - sum(s for _, s in a)
            hi = middle + sum(s for _, s in b)
            window = self.merge(symbols[lo:hi])
            whole_left, whole_right = len(a) == len(left), len(b) == len(right)
            agrees_left = whole_left or window[:1] == a[:1]
            agrees_right = whole_right or window[-1:] == b[-1:]
            if agrees_left and agrees_right:
                return left[: len(left) - len(a)] + window + right[len(b) :]
            width *= 2

    def tree(self, symbols: list[int], leaf: int = LEAF) -> list:
        """Leaves first, then joins of neighbours level by level."""
        cuts = list(range(0, len(symbols), leaf)) or [0]
        parts = [(lo, min(lo + leaf, len(symbols)), self.merge(symbols[lo : lo + leaf])) for lo in cuts]
        while len(parts) > 1:
            joined = []
            for x in range(0, len(parts) - 1, 2):
                (lo, mid, left), (_, hi, right) = parts[x], parts[x + 1]
                joined.append((lo, hi, self.join(symbols[lo:hi], mid - lo, left, right)))
            parts = joined + parts[len(joined) * 2 :]
        return parts[0][2]

    def encode(self, word: str, leaf: int = LEAF) -> list[int]:
        return [t for t, _ in self.tree(self.symbols(word), leaf)]


def word_key(word: str) -> str:
    return hashlib.blake2b(word.encode("utf-8", "surrogatepass"), digest_size=16).hexdigest()


class Encoder:
    def __init__(self, path: str, long: int = LONG, leaf: int = LEAF, cache_bytes: int = CACHE_BYTES):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # one task, one core
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.no_truncation()
        self.tok.no_padding()
        self.merges = Merges(path)
        self.long, self.leaf, self.cache_bytes = long, leaf, cache_bytes
        self.given: dict[str, list[int]] = {}  # ids of words, by key, that other tasks have encoded
        self.special = {t.content: i for i, t in self.tok.get_added_tokens_decoder().items()}
        self.young: tuple[dict[str, str], dict[str, str]] = {}, {}  # ids as text and decoded text by chunk
        self.old: tuple[dict[str, str], dict[str, str]] = {}, {}
        self.young_bytes = 0
        self.names = [self.tok.id_to_token(i) for i in range(self.tok.get_vocab_size(True))]
        end = self.merges.end
        mark = [CUT if end and name.endswith(end) else "" for name in self.names]
        self.marked = [f"{i}{m}" for i, m in enumerate(mark)], [f"{name}{m}" for name, m in zip(self.names, mark)]

    def words(self, chunk: str):
        """(word or None, id of a special token or None) in order, for a chunk without white space."""
        pattern = "(" + "|".join(map(re.escape, self.special)) + ")"
        for part in re.split(pattern, chunk) if self.special else [chunk]:
            if part in self.special:
                yield None, self.special[part]
            elif part:
                for word, _ in self.tok.pre_tokenizer.pre_tokenize_str(self.tok.normalizer.normalize_str(part)):
                    yield word, None

    def long_chunk(self, chunk: str) -> list[int]:
        found: list[int] = []
        for word, special in self.words(chunk):
            if word is None:
                found.append(special)
            else:
                ids = self.given.get(word_key(word)) if self.given and len(word) > self.long else None
                found += self.merges.encode(word, self.leaf) if ids is None else ids
        return found

    def _entry(self, ids: list[int]) -> tuple[str, str]:
        """The ids as text, and the decoded text. Without a decoder, the library's decode joins the tokens by spaces."""
        text = " ".join([self.names[i] for i in ids]) if self.tok.decoder is None else self.tok.decode(ids, skip_special_tokens=False)
        return " ".join(map(str, ids)), text

    def _units(self, units: list[str]) -> bool:
        """Learns units, which are one word of the splitter each: many are encoded as one text and the results are cut at
        the tokens that end a word. False if that can't be."""
        if not self.merges.end or self.tok.decoder is not None:
            return False
        for at in range(0, len(units), 16 * TOGETHER):
            part = units[at : at + 16 * TOGETHER]
            got = self.tok.encode_batch_fast([" ".join(part[i : i + TOGETHER]) for i in range(0, len(part), TOGETHER)], add_special_tokens=False)
            ids = list(chain.from_iterable(e.ids for e in got))
            for kept, names in zip(self.young, self.marked):
                joined = " ".join([names[i] for i in ids])
                cut = joined.removesuffix(CUT).split(CUT + " ")
                if len(cut) != len(part):
                    return False
                kept.update(zip(part, cut))
                self.young_bytes += len(joined)
        return True

    def learn(self, chunks: set[str], units: bool) -> None:
        """Puts all chunks into the younger of two generations of the cache; when it is full it becomes the older one, and
        what is asked for again moves back."""
        new = chunks - self.young[0].keys()
        self.young_bytes += sum(map(len, new)) + ENTRY_BYTES * len(new)
        back = new & self.old[0].keys()
        for young, old in zip(self.young, self.old):
            moved = [old[c] for c in back]
            young.update(zip(back, moved))
            self.young_bytes += sum(map(len, moved))
        new = list(new - back)
        short = [c for c in new if len(c) <= self.long]
        if not (units and self._units(short)):
            for at in range(0, len(short), 4096):
                part = short[at : at + 4096]
                for c, e in zip(part, self.tok.encode_batch_fast(part, add_special_tokens=False)):
                    self._keep(c, self._entry(e.ids))
        for c in new:
            if len(c) > self.long:
                self._keep(c, self._entry(self.long_chunk(c)))

    def _keep(self, chunk: str, entry: tuple[str, str]) -> None:
        for young, x in zip(self.young, entry):
            young[chunk] = x
            self.young_bytes += len(x)

    def batch(self, texts: list[str | None]):
        """(number of tokens, ids as text, decoded text) for each text."""
        plain = [bool(t) and PLAIN(t) is not None and "<|" not in t for t in texts]
        split = [UNIT(t.lower()) if p else CHUNK(t) if t else [] for t, p in zip(texts, plain)]
        for kind in (True, False):
            self.learn(set().union(*[s for s, p in zip(split, plain) if p == kind]), kind)
        ids_of, text_of = (young.__getitem__ for young in self.young)
        if self.young_bytes > self.cache_bytes:
            self.old, self.young, self.young_bytes = self.young, ({}, {}), 0
        for chunks, p in zip(split, plain):
            ids, text = map(ids_of, chunks), map(text_of, chunks)
            if not p:  # the normaliser empties some chunks
                ids, text = filter(None, ids), filter(None, text)
            ids = " ".join(ids)
            yield ids.count(" ") + 1 if ids else 0, ids, " ".join(text)


@lru_cache(maxsize=2)
def encoder(path: str, long: int = LONG, leaf: int = LEAF, cache_bytes: int = CACHE_BYTES) -> Encoder:
    return Encoder(path, long, leaf, cache_bytes)


def _digests(texts: list[str]) -> pa.Array:
    return pa.array([hashlib.sha256(t.encode()).hexdigest() for t in texts], pa.string())


def _id_lists(texts: list[str]) -> pa.Array:
    flat = np.fromstring(" ".join(texts), dtype=np.int32, sep=" ")
    ends = np.cumsum([0, *(t.count(" ") + 1 if t else 0 for t in texts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))


#: What encode_documents can give: Spark type, and the column from all rows' (ids as text, decoded text).
OUTPUTS = {
    "ids": ("array<int>", lambda ids, texts: _id_lists(ids)),
    "decoded": ("string", lambda ids, texts: pa.array(texts, pa.string())),
    "ids_sha256": ("string", lambda ids, texts: _digests(ids)),
    "decoded_sha256": ("string", lambda ids, texts: _digests(texts)),
}


def encode_documents(docs: DataFrame, tokenizer: str | None = None, keep: tuple[str, ...] = ("doc_id",),
                     outputs: tuple[str, ...] = ("ids", "decoded"), long: int = LONG, leaf: int = LEAF,
                     cache_bytes: int = CACHE_BYTES, parallel: int = PARALLEL) -> DataFrame:
    """The columns in `keep`, then n_tokens and `outputs`, for every row of docs.

    tokenizer: the vocabulary file, at the same path on every executor; None takes the installed public one.
    cache_bytes: about the memory of one of the two generations of a worker's cache. parallel: words of more characters
    are encoded by many tasks, which is settled when this is called, by a scan of the texts' lengths.
    """

    def run(batches):
        enc = encoder(tokenizer or default_tokenizer(), long, leaf, cache_bytes)
        for batch in batches:
            for at, texts in text_pieces(batch.column(len(keep)), 1 << 20):
                if batch.num_columns == len(keep) + 1:
                    found = list(enc.batch(texts))
                else:
                    found = []
                    for text, words in zip(texts, batch.column(len(keep) + 1).slice(at, len(texts)).to_pylist()):
                        enc.given = {w["key"]: np.frombuffer(w["ids"], dtype=np.int32).tolist() for w in words or ()}
                        found += enc.batch([text])
                        enc.given = {}
                n, ids, decoded = zip(*found)
                made = [OUTPUTS[o][1](ids, decoded) for o in outputs]
                yield pa.RecordBatch.from_arrays([*batch.slice(at, len(texts)).columns[: len(keep)], pa.array(n, pa.int64()), *made],
                                                 names=[*keep, "n_tokens", *outputs])

    prepare(docs.sparkSession)
    rows = docs.select(*[F.col(f"`{c}`") for c in keep], F.col("text").alias("_bpe_text"))
    types = [f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[: len(keep)]]
    schema = ", ".join([*types, "n_tokens long", *(f"{o} {OUTPUTS[o][0]}" for o in outputs)])
    wide = F.coalesce(F.octet_length("_bpe_text") > parallel, F.lit(False))
    words = _long_words(docs.select("text").where(F.octet_length("text") > parallel), tokenizer, parallel)
    if words is None:
        return rows.mapInArrow(trimmed(run), schema)
    spread = _spread_words(words, tokenizer, leaf, parallel)
    held = words.select("t1", "t2", F.explode("keys").alias("key")).join(spread, "key").groupBy("t1", "t2").agg(F.collect_list(F.struct("key", "ids")).alias("_bpe_words"))
    on = (F.xxhash64("_bpe_text") == F.col("t1")) & (F.xxhash64(F.lit(50), F.col("_bpe_text")) == F.col("t2"))
    big = rows.where(wide).join(held.hint("merge"), on, "left").select(*[F.col(f"`{c}`") for c in keep], "_bpe_text", "_bpe_words")
    return rows.where(~wide).mapInArrow(trimmed(run), schema).unionByName(big.mapInArrow(trimmed(run), schema))


def _long_words(texts: DataFrame, tokenizer: str | None, parallel: int) -> DataFrame | None:
    """(t1, t2, keys, words): the words over `parallel` characters of each different text, t1 and t2 being hashes of it; None
    where there are none."""

    def run(batches):
        enc = encoder(tokenizer or default_tokenizer())
        for batch in batches:
            for i in range(len(batch)):
                found = {}
                for chunk in CHUNK(batch.column(2)[i].as_py()):
                    if len(chunk) > parallel:
                        found |= {word_key(w): w for w, _ in enc.words(chunk) if w is not None and len(w) > parallel}
                if found:
                    yield pa.record_batch([batch.column(0).slice(i, 1), batch.column(1).slice(i, 1), pa.array([list(found)], pa.list_(pa.string())),
                                           pa.array([list(found.values())], pa.list_(pa.string()))], names=["t1", "t2", "keys", "words"])

    if not texts.limit(1).count():
        return None
    hashed = texts.select(F.xxhash64("text").alias("t1"), F.xxhash64(F.lit(50), F.col("text")).alias("t2"), "text").dropDuplicates(["t1", "t2"])
    words = durable(hashed.mapInArrow(trimmed(run), "t1 long, t2 long, keys array<string>, words array<string>"), "long-words")
    return words if words.limit(1).count() else None


def _spread_words(words: DataFrame, tokenizer: str | None, leaf: int, parallel: int) -> DataFrame:
    """(key, ids): each word's ids as packed 32-bit numbers, its parts encoded and joined by many tasks."""
    part = max(leaf, parallel // 4)
    kind = "key string, no long, symbols binary, ids binary, spans binary"
    pack = lambda x: np.array(x, dtype=np.int32).tobytes()
    unpack = lambda x: np.frombuffer(x, dtype=np.int32).tolist()

    def rows_of(rows):
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), (pa.string(), pa.int64(), pa.binary(), pa.binary(), pa.binary()))],
                               names=["key", "no", "symbols", "ids", "spans"])

    def cut(batches):
        enc = encoder(tokenizer or default_tokenizer())
        for batch in batches:
            for key, word in zip(*(c.to_pylist() for c in batch.columns)):
                symbols = enc.merges.symbols(word)
                for no, at in enumerate(range(0, max(1, len(symbols)), part)):
                    yield rows_of([(key, no, pack(symbols[at : at + part]), b"", b"")])

    def encode(batches):
        enc = encoder(tokenizer or default_tokenizer())
        for batch in batches:
            for key, no, symbols in zip(*(batch.column(i).to_pylist() for i in range(3))):
                found = enc.merges.tree(unpack(symbols), leaf) if symbols else []
                yield rows_of([(key, no, symbols, pack([t for t, _ in found]), pack([n for _, n in found]))])

    def join(batches):
        enc = encoder(tokenizer or default_tokenizer())
        for batch in batches:
            for key, no, a, b in zip(*(c.to_pylist() for c in batch.columns)):
                if b is None:
                    yield rows_of([(key, no, a["symbols"], a["ids"], a["spans"])])
                    continue
                left, right = (list(zip(unpack(x["ids"]), unpack(x["spans"]))) for x in (a, b))
                symbols = unpack(a["symbols"] + b["symbols"])
                found = enc.merges.join(symbols, len(a["symbols"]) // 4, left, right)
                yield rows_of([(key, no, a["symbols"] + b["symbols"], pack([t for t, _ in found]), pack([n for _, n in found]))])

    each = words.select(F.explode(F.arrays_zip("keys", "words")).alias("w")).select(F.col("w.keys").alias("key"), F.col("w.words").alias("word")).dropDuplicates(["key"])
    leaves = durable(each.mapInArrow(trimmed(cut), kind), "leaves")
    last = leaves.agg(F.max("no")).first()[0]
    level = durable(leaves.repartition("key", "no").mapInArrow(trimmed(encode), kind), "level")
    while last:
        value = F.struct("symbols", "ids", "spans")
        halves = [level.where(F.col("no") % 2 == side).select("key", F.floor(F.col("no") / 2).alias("no"), value.alias(name)) for side, name in ((0, "a"), (1, "b"))]
        after = durable(halves[0].join(halves[1].hint("merge"), ["key", "no"], "left").mapInArrow(trimmed(join), kind), "level")
        discard(level)
        level, last = after, last // 2
    return level.select("key", "ids")


def decode_ids(encoded: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """encoded(doc_id, ids) back to (doc_id, decoded)."""

    prepare(encoded.sparkSession)
    def run(batches):
        enc = encoder(tokenizer or default_tokenizer())
        for batch in batches:
            texts = [enc.tok.decode(ids or [], skip_special_tokens=False) for ids in batch.column(1).to_pylist()]
            yield pa.record_batch([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "decoded"])

    return encoded.select("doc_id", "ids").mapInArrow(trimmed(run), "doc_id long, decoded string")


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), outputs=("ids_sha256", "decoded_sha256"))


QUERIES = {"op9_bpe": op9_bpe}
