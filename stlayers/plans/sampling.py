"""Phase one: block budget, sample, and the histogram of time instants."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.types import t_us

POINT_BYTES = 24
SLICES_SENT = 100_000
INSTANTS = 2_000_000


def block_budget(total: int, block: int = 128 << 20) -> int:
    """Number of blocks that hold `total` bytes (or rows); at least one."""
    if block <= 0:
        raise ValueError("a block holds something")
    return max(1, math.ceil(total / block))


def input_bytes(df: DataFrame) -> int:
    """Bytes of the files that df reads, from file metadata alone where it has any."""
    try:
        sizes = df.select(F.col("_metadata.file_path").alias("p"), F.col("_metadata.file_size").alias("b")).distinct()
        return int(sizes.agg(F.sum("b")).first()[0] or 0)
    except Exception as e:  # a derived relation has no file metadata; nothing else is expected here
        if "metadata" not in str(e).lower() and "UNRESOLVED_COLUMN" not in str(e):
            raise
        return int(df.count() * 8 * len(df.columns))


def draw_sample(df: DataFrame, ratio: float = 0.01, max_bytes: int = 100 << 20, seed: int = 42, total_rows: int | None = None,
                per_slice_min: int = 0, slice_of=None) -> DataFrame:
    """(x, y, t, w): a repeatable Bernoulli sample by hash of the point, w being the weight of each.

    The ratio shrinks where it would pass max_bytes. With per_slice_min, each slice has a ratio of its own, under which
    it gets at least that many points but for a small chance (all of them where it has no more), so that each slice's tiles
    rest on something at any scale. Slices are counted beforehand; no row is shuffled.
    """
    points = df.select("x", "y", "t")
    if ratio >= 1:
        return points.withColumn("w", F.lit(1.0))
    total = df.count() if total_rows is None else total_rows
    ratio = min(ratio, max_bytes / max(1, total * POINT_BYTES))
    marked = df.select("x", "y", "t", _draw(df, seed).alias("h"))
    cut = int(ratio * (1 << 30))
    if not per_slice_min or slice_of is None:
        return marked.where(F.col("h") < cut).select("x", "y", "t", F.lit(1 / ratio).alias("w"))
    marked = marked.withColumn("s", slice_of)
    enough = per_slice_min + 5 * math.sqrt(per_slice_min) + 5
    share = marked.groupBy("s").agg(F.greatest(F.lit(ratio), F.least(F.lit(1.0), enough / F.count(F.lit(1)))).alias("share"))
    few = share.limit(SLICES_SENT + 1).count() <= SLICES_SENT  # slices are units of the calendar
    kept = marked.join(F.broadcast(share) if few else share, "s")
    return kept.where(F.col("h") < F.col("share") * (1 << 30)).select("x", "y", "t", (1 / F.col("share")).alias("w"))


def _draw(df: DataFrame, seed: int):
    return F.pmod(F.xxhash64(F.lit(seed), *[F.col(c) for c in df.columns if c in ("id", "x", "y", "t", "l_orderkey", "l_linenumber")]), F.lit(1 << 30))


def draw_samples(df: DataFrame, ratio: float, max_bytes: int, seed: int, total: int, n: int, per_slice_min: int = 0, slice_of=None) -> DataFrame:
    """(x, y, t, w, rank): the samples that draw_sample gives for n seeds from `seed` on, by one scan; only the first has the
    minimum per slice."""
    if ratio >= 1 or n == 1 or per_slice_min:
        drawn = draw_sample(df, ratio, max_bytes, seed, total, per_slice_min, slice_of)
        if ratio >= 1:  # each sample is everything
            return drawn.withColumn("rank", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
        first = drawn.withColumn("rank", F.lit(0))
        return first if n == 1 else first.unionByName(draw_samples(df, ratio, max_bytes, seed + 1, total, n - 1).withColumn("rank", F.col("rank") + 1))
    ratio = min(ratio, max_bytes / max(1, total * POINT_BYTES))
    taken = [_draw(df, seed + i) < int(ratio * (1 << 30)) for i in range(n)]
    ranks = F.array_compact(F.array(*[F.when(test, F.lit(i)) for i, test in enumerate(taken)]))
    return df.where(reduce(lambda p, q: p | q, taken)).select("x", "y", "t", F.lit(1 / ratio).alias("w"), F.explode(ranks).alias("rank"))


def time_histogram(sample: DataFrame, row_bytes: float = POINT_BYTES) -> DataFrame:
    """(t, n_hat, bytes_hat) for each instant of the sample, estimates for the whole data."""
    return sample.groupBy("t").agg(F.sum("w").alias("n_hat")).withColumn("bytes_hat", F.col("n_hat") * row_bytes)


def bounded_histogram(histogram: DataFrame, limit: int = INSTANTS) -> DataFrame:
    """(t, n_hat) with at most `limit` rows: of more, instants of equal spans of time count as their first one."""
    ends = histogram.agg(F.count(F.lit(1)).alias("n"), F.min(t_us()).alias("a"), F.max(t_us()).alias("b")).first()
    if ends["n"] <= limit:
        return histogram.select("t", "n_hat")
    step = -(-(ends["b"] - ends["a"] + 1) // limit)
    spans = histogram.groupBy(F.floor((t_us() - F.lit(ends["a"])) / step).alias("s"))
    return spans.agg(F.min("t").alias("t"), F.sum("n_hat").alias("n_hat")).select("t", "n_hat")


def block_slots(histogram: DataFrame, blocks: int) -> DataFrame:
    """The histogram with the block slot, in time order, that each instant begins in."""
    run = Window.orderBy("t").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    before = F.coalesce(F.sum("n_hat").over(run), F.lit(0.0))
    slot = F.floor(before * blocks / F.sum("n_hat").over(every)).cast("int")
    return histogram.withColumn("slot", F.least(slot, F.lit(blocks - 1)))
