"""The engines that the layered index is held against: no index, and a spatial index without time."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.types import Interval, Rect, overlaps
from ..plans.config import IndexConfig
from .index import StIndex, build_index, cells_a_file, row_bytes
from .range_query import plan_range
from .st_join import st_join


class Heap:
    """Records in equal blocks in no order; any query processes all of them. Blocks far below 8 MB share files, in pages of
    about a block."""

    def __init__(self, spark, dest: str, schema: str, block_rows: int):
        self.spark, self.dest, self.schema, self.block_rows = spark, dest, schema, block_rows

    def partitions(self, rows: int) -> int:
        """The number of blocks of so many rows."""
        return max(1, math.ceil(rows / self.block_rows))

    def read(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.dest)


def build_heap(df: DataFrame, dest: str, block_rows: int) -> Heap:
    blocks = max(1, math.ceil(df.count() / block_rows))
    files = math.ceil(blocks / cells_a_file(IndexConfig(block_rows=block_rows), row_bytes(df)))
    df.repartition(files).write.mode("overwrite").option("parquet.page.row.count.limit", block_rows).parquet(dest)
    return open_heap(df, dest, block_rows)


def open_heap(df: DataFrame, dest: str, block_rows: int) -> Heap:
    """The heap of df that was built at dest."""
    return Heap(df.sparkSession, dest, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields), block_rows)


def heap_range(heap: Heap, rect: Rect | None, interval: Interval | None) -> DataFrame:
    return heap.read().where(overlaps("x", "y", "t", rect, interval))


def heap_join(r: DataFrame, s: DataFrame, d: float, dt: int | None, rect=None, interval=None, **kw) -> DataFrame:
    """The bucket join with nothing pruned beforehand."""
    return st_join(r, s, d, dt, rect, interval, **kw)


def build_spatial_index(df: DataFrame, dest: str, method: str = "str", block_rows: int | None = None, **kw) -> StIndex:
    """One tiling of all data, whatever its time."""
    return build_index(df, dest, IndexConfig(slicing="all", spatial=method, block_rows=block_rows, **kw))


def spatial_range(index: StIndex, rect: Rect | None, interval: Interval | None) -> DataFrame:
    """Partitions are chosen by place alone; time is tested row by row, with the time tests outside the overlap."""
    rows = index.filter_overlaps(rect, None, strategy="level:all")
    return rows.where(interval.contains()) if interval else rows


def spatial_join(r: DataFrame, s: DataFrame, d: float, dt: int, rect=None, interval=None) -> DataFrame:
    """Buckets by place only; the time difference is tested on the pairs."""
    pairs = st_join(r, s, d, None, rect, interval)
    gap = F.abs(F.timestamp_diff("MICROSECOND", F.col("r_t"), F.col("s_t")))
    return pairs.where(gap <= dt)


def spatial_plan(index: StIndex, rect: Rect | None):
    return plan_range(index, rect, None, "level:all")
