"""Near copies among embeddings by product quantisation over coarse inverted lists.

A coarse codebook and, for the residuals, one codebook per subspace are fitted on at most TRAIN vectors of a length (in
hash order); every vector is indexed. Vectors are compared as points of the unit sphere, where cosine >= c means a
distance of at most r = sqrt(2 - 2c).
  * Equal vectors of a label are one node with a multiplicity, so a group of copies costs one row.
  * Lists grow in number with the largest label, PER_LIST points each. Beyond MAX_LISTS coarse cells, codes of whole
    vectors in single subspaces cut each cell further, as many as the size asks for.
  * A point probes the lists whose Voronoi cell it is near to. A pair at distance r may lie across a wall that is r away, but
    hardly ever does: few directions lead straight to a wall. So the distance to a wall up to which lists are probed is
    fitted: pairs at exactly the threshold, in directions that the sample takes, must be found in the share `recall`. Closer
    pairs are found more often. recall=1 probes by r itself and loses nothing. Of two lists the lower one probes.
  * Inside a list, table lookups give the distance to the quantised point; with each point's own quantisation
    error that bounds the true distance from below, and only pairs within the bound are reranked exactly.
  * Lists are cut into blocks of at most BLOCK rows and each pair of blocks is a task of its own, so a hot list is
    many tasks. A task gives one row for each of its nodes that links: its links and the least node it reaches here.

Defined cases: null, empty or zero vectors, vectors with null or non-finite components, and vectors with a null
label link with nothing; vectors of different lengths do not link, and lengths beyond the FITTED commonest ones have no
lists, their vectors being compared in blocks; a null vec_id is returned with no links and a null component; rows that
repeat a vec_id count as vectors of their own; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, durable, hash_order, prepare, table
from .components import connected_components

TRAIN, PER_LIST, MAX_LISTS = 20_000, 256, 1024
FITTED, PAIRS = 64, 8000
RECALL = 0.995
SUBSPACES, CODEWORDS = 8, 32
BLOCK, QUERIES_AT_ONCE = 4096, 256


def kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), size=min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        near = nearest(x, c)
        sums = np.zeros_like(c)
        np.add.at(sums, near, x)
        n = np.bincount(near, minlength=len(c))
        c = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], c)
    return c


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    out = np.empty(len(x), dtype=np.int64)
    half = (c * c).sum(1)
    for lo in range(0, len(x), 8192):
        out[lo : lo + 8192] = np.argmin(half - 2 * x[lo : lo + 8192] @ c.T, axis=1)
    return out


def unit(vectors) -> np.ndarray:
    x = np.array(list(vectors), dtype=np.float64)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


class Cells:
    """The Voronoi cells of a codebook for some components of a vector."""

    def __init__(self, points: np.ndarray, codewords: int, a: int, b: int):
        self.a, self.b = a, b
        self.book = kmeans(points[:, a:b], max(1, codewords))
        gap = np.sqrt(np.maximum(0, ((self.book[:, None] - self.book[None]) ** 2).sum(2)))
        self.gap = np.where(gap > 0, gap, np.inf)
        self.reach = math.inf

    def of(self, x: np.ndarray) -> np.ndarray:
        return nearest(x[:, self.a : self.b], self.book)

    def walls(self, x: np.ndarray, own: np.ndarray) -> np.ndarray:
        """How far each point is from the walls to the other cells."""
        d = (self.book * self.book).sum(1) - 2 * x[:, self.a : self.b] @ self.book.T
        return (d - d[np.arange(len(x)), own][:, None]) / (2 * self.gap[own])

    def fit_reach(self, x: np.ndarray, y: np.ndarray, recall: float) -> None:
        """Pairs (x, y) are found in the share `recall`, whichever side probes."""
        own, other = self.of(x), self.of(y)
        at = np.arange(len(x))
        far = np.maximum(self.walls(x, own)[at, other], self.walls(y, other)[at, own])
        self.reach = float(np.quantile(np.where(own == other, 0.0, far), recall)) + 1e-9 if len(x) else math.inf


class Quantiser:
    """The lists, by coarse cells and further cuts, and the residual codebooks."""

    def __init__(self, sample: np.ndarray, lists: int, cosine: float = 0.93, recall: float = 1.0):
        dim = sample.shape[1]
        cuts = np.linspace(0, dim, min(SUBSPACES, dim) + 1).astype(int)
        self.parts = list(zip(cuts[:-1].tolist(), cuts[1:].tolist()))
        self.cells = [Cells(sample, min(lists, MAX_LISTS), 0, dim)]
        for a, b in self.parts:
            if math.prod(len(c.book) for c in self.cells) >= lists or len(self.cells[0].book) < min(lists, MAX_LISTS):
                break
            self.cells.append(Cells(sample, CODEWORDS, a, b))
        self.coarse = self.cells[0].book
        rest = sample - self.coarse[nearest(sample, self.coarse)]
        self.books = [kmeans(rest[:, a:b], CODEWORDS) for a, b in self.parts]
        reach = math.sqrt(2 - 2 * cosine) + 1e-7
        x, y = self._pairs(sample, cosine) if recall < 1 else (sample[:0], sample[:0])
        for c in self.cells:
            if recall < 1 and len(x):
                c.fit_reach(x, y, recall ** (1 / len(self.cells)))
            c.reach = min(c.reach, reach)

    @staticmethod
    def _pairs(sample: np.ndarray, cosine: float) -> tuple[np.ndarray, np.ndarray]:
        """Points and partners at exactly the threshold, each in the direction of some other point of the sample."""
        rng = np.random.default_rng(5)
        x, to = (sample[rng.integers(0, len(sample), PAIRS)] for _ in range(2))
        side = to - (to * x).sum(1, keepdims=True) * x
        length = np.sqrt((side * side).sum(1))
        some = length > 1e-6
        x, side = x[some], side[some] / length[some, None]
        return x, cosine * x + math.sqrt(1 - cosine * cosine) * side

    def coarse_of(self, key: int) -> int:
        return key // math.prod(len(c.book) for c in self.cells[1:])

    def encode(self, x: np.ndarray):
        """(key of the list, codes, quantisation error, keys of the lists above it that are probed) of each point."""
        own = [c.of(x) for c in self.cells]
        rest = x - self.coarse[own[0]]
        codes = np.array([nearest(rest[:, a:b], book) for (a, b), book in zip(self.parts, self.books)], dtype=np.uint8).T
        near = np.concatenate([book[codes[:, m]] for m, book in enumerate(self.books)], axis=1)
        key = np.zeros(len(x), dtype=np.int64)
        for c, mine in zip(self.cells, own):
            key = key * len(c.book) + mine
        met = [c.walls(x, mine) <= c.reach for c, mine in zip(self.cells, own)]
        probes = []
        for i in range(len(x)):
            keys = np.zeros(1, dtype=np.int64)
            for c, ok, mine in zip(self.cells, met, own):
                ok[i, mine[i]] = True
                keys = (keys[:, None] * len(c.book) + np.flatnonzero(ok[i])[None]).ravel()
            probes.append(keys[keys > key[i]])
        return key, codes, np.sqrt(((rest - near) ** 2).sum(1)), probes

    def tables(self, x: np.ndarray, at: int) -> list[np.ndarray]:
        """Squared distances of each point's residual in coarse cell `at` to the codewords, one table per subspace."""
        rest = x - self.coarse[at]
        return [((rest[:, None, a:b] - book[None]) ** 2).sum(2) for (a, b), book in zip(self.parts, self.books)]


def block_links(q: Quantiser | None, at: int, left: pd.DataFrame, right: pd.DataFrame, cosine: float, same: bool) -> pd.DataFrame:
    """(node, links, root) for the nodes of one task; left points are looked up against right's codes."""
    reach = math.sqrt(2 - 2 * cosine) + 1e-7
    xl, xr = unit(left["vec"]), unit(right["vec"])
    codes = np.array(right["codes"].map(lambda b: np.frombuffer(b, np.uint8)).tolist()) if q else None
    error = right["error"].to_numpy()
    found_l, found_r = [], []
    for lo in range(0, len(xl), QUERIES_AT_ONCE):
        part = xl[lo : lo + QUERIES_AT_ONCE]
        if q:
            looked = sum(t[:, codes[:, m]] for m, t in enumerate(q.tables(part, q.coarse_of(at))))
            i, j = np.nonzero(looked <= (reach + error)[None] ** 2)
        else:
            i, j = np.nonzero(part @ xr.T >= cosine - 1e-9)
        if same:
            keep = i + lo < j
            i, j = i[keep], j[keep]
        for s in range(0, len(i), 1 << 16):
            a, b = i[s : s + (1 << 16)] + lo, j[s : s + (1 << 16)]
            hit = np.einsum("ij,ij->i", xl[a], xr[b]) >= cosine
            found_l.append(a[hit])
            found_r.append(b[hit])
    a, b = np.concatenate([*found_l, np.zeros(0, np.int64)]), np.concatenate([*found_r, np.zeros(0, np.int64)])
    ids_l, ids_r = left["rep"].to_numpy(), right["rep"].to_numpy()
    many_l, many_r = left["many"].to_numpy(), right["many"].to_numpy()
    nodes = np.concatenate([ids_l[a], ids_r[b]])
    if not len(nodes):
        return pd.DataFrame({"node": [], "links": [], "root": []}).astype("int64")
    links = np.concatenate([many_r[b], many_l[a]])
    names, place = np.unique(nodes, return_inverse=True)
    u, v = place[: len(a)], place[len(a) :]
    root = np.arange(len(names))
    while True:  # least labels spread along links, then along labels
        low = np.minimum(root[u], root[v])
        after = root.copy()
        np.minimum.at(after, u, low)
        np.minimum.at(after, v, low)
        after = np.minimum(after, after[after])
        if (after == root).all():
            break
        root = after
    return pd.DataFrame({"node": names, "links": np.bincount(place, weights=links).astype(np.int64), "root": names[root]})


def near_copies(vectors: DataFrame, cosine: float = 0.93, recall: float = 1.0) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of vectors(vec_id, embedding, label).

    recall: the share of pairs at the threshold that the probes must reach; 1 finds every pair.
    """
    prepare(vectors.sparkSession)
    e = F.col("embedding")
    finite = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    usable = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & e.isNotNull() & finite & F.exists(e, lambda x: x != 0)
    rows = vectors.select("vec_id", "embedding", "label", F.coalesce(usable, F.lit(False)).alias("usable"))
    rows = rows.withColumn("h1", F.when(F.col("usable"), F.xxhash64("label", "embedding"))).withColumn(
        "h2", F.when(F.col("usable"), F.xxhash64(F.lit(77), F.col("label"), F.col("embedding"))))
    members = rows.select("vec_id", "h1", "h2")
    reps = rows.where("usable").groupBy("h1", "h2").agg(
        F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("many"), F.first("label").alias("label"), F.first("embedding").alias("vec"))
    reps = durable(reps.withColumn("dim", F.size("vec")), "reps")
    found, used = _links(reps.select("rep", "many", "label", "vec", "dim"), cosine, recall)
    links = durable(found, "pq-links")
    parts = connected_components(links.select(F.col("node").alias("a"), F.col("root").alias("b")))
    counted = links.groupBy("node").agg(F.sum("links").alias("links"))
    state = reps.join(counted, reps["rep"] == counted["node"], "left").drop("node").join(parts, F.col("rep") == parts["node"], "left").select(
        "h1", "h2", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    state = durable(state, "pq-state")
    for t in (*used, links, reps):
        discard(t)
    out = members.join(state, ["h1", "h2"], "left")
    part = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), part.alias("component_id"),
                      F.coalesce(F.col("vec_id") == part, F.lit(False)).alias("kept"))


def fitted(reps: DataFrame, cosine: float, recall: float) -> dict[int, Quantiser]:
    """A quantiser for each of the FITTED commonest vector lengths, its lists fitting the largest label's points."""
    sizes = reps.groupBy("dim", "label").agg(F.count(F.lit(1)).alias("n")).groupBy("dim").agg(F.max("n").alias("most"), F.sum("n").alias("n"))
    out = {}
    for r in sizes.orderBy(F.desc("n"), "dim").limit(FITTED).collect():  # one length, in any sound table
        sample = reps.where(F.col("dim") == r["dim"]).orderBy(hash_order(F.col("rep"), 4), "rep").limit(TRAIN).select("vec").toPandas()
        out[r["dim"]] = Quantiser(unit(sample["vec"]), math.ceil(r["most"] / PER_LIST), cosine, recall)
    return out


def indexed_points(reps: DataFrame, sent) -> DataFrame:
    """reps with the list, codes, quantisation error and probed lists of each point; sent is the broadcast quantisers."""

    def assign(batches):
        models = sent.value
        for pdf in batches:
            for dim, part in pdf.groupby("dim", sort=False):
                if dim in models:
                    own, codes, error, probes = models[dim].encode(unit(part["vec"]))
                    yield part.assign(list=own, codes=[c.tobytes() for c in codes], error=error, probes=probes)
                else:
                    yield part.assign(list=0, codes=None, error=0.0, probes=[[] for _ in range(len(part))])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in reps.schema.fields)
    return reps.mapInPandas(assign, f"{kinds}, list long, codes binary, error double, probes array<long>")


def _links(reps: DataFrame, cosine: float, recall: float) -> tuple[DataFrame, list[DataFrame]]:
    """(node, links, root) rows of all tasks, and the tables they are made from."""
    # Codebooks: at most FITTED times MAX_LISTS and SUBSPACES x CODEWORDS rows, under 1 MB for one length of 64.
    sent = reps.sparkSession.sparkContext.broadcast(fitted(reps, cosine, recall))
    indexed = durable(indexed_points(reps, sent), "pq")
    point = ["rep", "many", "label", "vec", "dim", "codes", "error"]
    homes = indexed.select(*point, "list")
    guests = indexed.select("rep", "many", "label", "vec", "dim", F.lit(None).cast("binary").alias("codes"), F.lit(0.0).alias("error"), F.explode("probes").alias("list"))
    place = ["label", "dim", "list"]
    blocks = lambda df, name: df.groupBy(*place).agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias(name))
    n_home = durable(blocks(homes, "nh"), "nh")
    n_guest = durable(blocks(guests, "ng"), "ng")
    sized = n_home.join(n_guest, place, "left").withColumn("ng", F.coalesce("ng", F.lit(0)))
    slot = lambda m: F.pmod(F.xxhash64(F.lit(9), F.col("rep")), F.col(m)).cast("int")
    seq = lambda lo, hi: F.when(F.lit(lo) <= hi, F.sequence(F.lit(lo), hi)).otherwise(F.array().cast("array<int>"))
    home = homes.join(sized, place).withColumn("own", slot("nh"))
    tasks = F.concat(
        F.transform(seq(0, F.col("nh") - 1), lambda j: F.struct(
            F.least("own", j).alias("i"), F.greatest("own", j).alias("j"), F.lit("h").alias("t"), (F.col("own") > j).cast("int").alias("side"))),
        F.transform(seq(0, F.col("ng") - 1), lambda j: F.struct(F.col("own").alias("i"), j.alias("j"), F.lit("g").alias("t"), F.lit(1).alias("side"))),
    )
    guest = guests.join(sized, place).withColumn("own", slot("ng"))
    visits = F.transform(seq(0, F.col("nh") - 1), lambda i: F.struct(i.alias("i"), F.col("own").alias("j"), F.lit("g").alias("t"), F.lit(0).alias("side")))
    dealt = home.select(*point, "list", F.explode(tasks).alias("task")).union(guest.select(*point, "list", F.explode(visits).alias("task")))
    dealt = dealt.select(*point, "list", "task.i", "task.j", "task.t", "task.side")

    def compare(key, pdf):
        _, dim, at, i, j, kind = key
        model = sent.value.get(int(dim))
        if kind == "h" and i == j:
            return block_links(model, int(at), pdf, pdf, cosine, True)
        left, right = pdf[pdf["side"] == 0], pdf[pdf["side"] == 1]
        if not len(left) or not len(right):
            return pd.DataFrame({"node": [], "links": [], "root": []}).astype("int64")
        return block_links(model, int(at), left, right, cosine, False)

    found = dealt.groupBy("label", "dim", "list", "i", "j", "t").applyInPandas(compare, "node long, links long, root long")
    return found, [indexed, n_home, n_guest]


def op4_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_copies(table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label"), 0.93, RECALL)


QUERIES = {"op4_embedding_near_dedup": op4_embedding_near_dedup}
