"""Connected components of a link table.

Links are dealt into parts of at most PART; each part is contracted to a forest of stars by one task, in numpy. One part
is the answer. Forests of several parts are joined by alternating star contractions in DataFrame joins: each round links
every node's larger neighbours, then its smaller ones, to the least node near it; connectivity is kept and trees flatten
until every component is one star. Node minima are written down before they are joined back, so that both sides of a
join are plain shuffles and AQE can split a node with very many links.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, durable, prepare

PART = 1 << 19


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node reachable) for every node but the least ones of their components."""
    names, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    root = np.arange(len(names))
    while True:  # least labels spread along links, then along labels
        low = np.minimum(root[a], root[b])
        after = root.copy()
        for end in (a, b, root[a], root[b]):
            np.minimum.at(after, end, low)
        after = np.minimum(after, after[after])
        if (after == root).all():
            break
        root = after
    own = root != np.arange(len(names))
    return names[own], names[root[own]]


def _contract(batches):
    kept, held, limit = [], 0, 2 * PART
    for batch in batches:
        kept.append([batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)])
        held += len(batch)
        if held >= limit:  # a part may be larger than planned: what it holds is contracted on the way
            kept = [forest(*(np.concatenate(x) for x in zip(*kept)))]
            held = len(kept[0][0])
            limit = held + 2 * PART
    if held:
        u, v = forest(*(np.concatenate(x) for x in zip(*kept)))
        yield pa.record_batch([pa.array(u), pa.array(v)], names=["u", "v"])


def connected_components(links: DataFrame, max_rounds: int = 60, part: int = PART) -> DataFrame:
    """(node, component) for every node of links(a, b), which is read twice; component is the least node id reachable.

    Nulls and self-links are ignored; repeated links count once; no links give an empty table.
    """
    prepare(links.sparkSession)
    links = links.where("a is not null and b is not null and a <> b").select(F.col("a").cast("long").alias("u"), F.col("b").cast("long").alias("v"))
    parts = max(1, -(-links.count() // part))
    edges = durable(links.coalesce(parts).mapInArrow(_contract, "u long, v long"), "edges")
    for _ in range(max_rounds if parts > 1 else 0):
        parents = edges.select(F.col("v").alias("u")).distinct()
        nested = edges.join(parents, "u", "left_semi").limit(1).count()
        doubled = edges.groupBy("u").count().where("count > 1").limit(1).count()
        if not nested and not doubled:
            break
        both = edges.union(edges.select("v", "u"))
        least = durable(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "least", parts)
        large = durable(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "large", parts)
        down = durable(large.groupBy("u").agg(F.min("v").alias("m")), "down", parts)
        small = large.join(down, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = durable(small.union(down.select("u", F.col("m").alias("v"))).distinct(), "edges", parts)
        for t in (edges, least, large, down):
            discard(t)
        edges = after
    else:
        if parts > 1:
            raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )
