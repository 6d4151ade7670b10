"""Extended objects: a box is stored in every partition that it overlaps, and answers a query once."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.types import Interval, Rect, ntz
from ..plans.slicing import calendar_id
from ..plans.spatial import assign_cells, bulk_load

CLASSES, CLASS_STEP, SLACK = 9, 1 << 27, 1 + 1e-9  # of box sizes: halves of the extent; cell ids of different classes lie apart


class BoxIndex:
    def __init__(self, spark, dest: str, layer: str, columns: list[str]):
        self.spark, self.dest, self.layer, self.columns = spark, dest, layer, columns

    @property
    def copies(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.dest}/data")

    @property
    def cells(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.dest}/cells")


def build_box_index(df: DataFrame, dest: str, layer: str = "day", spatial: str = "grid", block_rows: int = 500) -> BoxIndex:
    """One layer of copies by (slice, cell), for boxes with x1, x2, y1, y2, t1, t2."""
    spark = df.sparkSession
    mid = df.select(calendar_id(layer, "t1").alias("slice_id"), ((F.col("x1") + F.col("x2")) / 2).alias("x"), ((F.col("y1") + F.col("y2")) / 2).alias("y"), F.lit(1.0).alias("w"))
    bulk_load(mid, spatial, block_rows).coalesce(1).write.mode("overwrite").parquet(f"{dest}/cells")
    cells = spark.read.parquet(f"{dest}/cells")
    step = {"day": "interval 1 day", "week": "interval 1 week", "month": "interval 1 month", "year": "interval 1 year"}[layer]
    starts = F.sequence(F.to_date(F.date_trunc(layer, "t1")), F.to_date(F.date_trunc(layer, "t2")), F.expr(step))
    sliced = df.withColumn("slice_id", F.explode(F.transform(starts, lambda d: F.unix_date(d).cast("long"))))
    c = cells.select(F.col("slice_id").alias("_s"), "cell_id", "x_lo", "x_hi", "y_lo", "y_hi")
    on = (F.col("slice_id") == F.col("_s")) & (F.col("x2") >= F.col("x_lo")) & (F.col("x1") < F.col("x_hi")) & (F.col("y2") >= F.col("y_lo")) & (F.col("y1") < F.col("y_hi"))
    copies = sliced.join(c, on, "left").select(*df.columns, "slice_id", F.coalesce("cell_id", F.lit(0)).alias("cell_id"),
                                               *[F.coalesce(k, F.lit(v)).alias(k) for k, v in (("x_lo", -math.inf), ("x_hi", math.inf), ("y_lo", -math.inf), ("y_hi", math.inf))])
    copies.hint("rebalance", "slice_id").write.mode("overwrite").partitionBy("slice_id").parquet(f"{dest}/data")
    return BoxIndex(spark, dest, layer, list(df.columns))


def box_query(index: BoxIndex, rect: Rect, interval: Interval) -> DataFrame:
    """Boxes that meet the rectangle and interval. Of a box's copies the one counts whose cell and slice hold the low
    corner of its intersection with the query; slices outside the query are pruned by their directory."""
    lo, hi = interval.half_open
    low = F.greatest(F.col("t1"), ntz(lo))
    span = index.spark.range(1).select(calendar_id(index.layer, ntz(lo)).alias("a"), calendar_id(index.layer, ntz(max(lo, hi - 1))).alias("b")).first()
    copies = index.copies.where((F.col("slice_id") >= span["a"]) & (F.col("slice_id") <= span["b"]))
    met = copies.where(rect.meets("x1", "y1", "x2", "y2") & interval.meets("t1", "t2"))
    x, y = F.greatest(F.col("x1"), F.lit(rect.x1)), F.greatest(F.col("y1"), F.lit(rect.y1))
    own = (x >= F.col("x_lo")) & (x < F.col("x_hi")) & (y >= F.col("y_lo")) & (y < F.col("y_hi")) & (calendar_id(index.layer, low) == F.col("slice_id"))
    return met.where(own).select(*index.columns)


class BoxLayers:
    """Boxes in several time layers with a manifest: copies by (layer, slice, cell), pruned by slice and cell."""

    def __init__(self, spark, dest: str):
        import json

        from .index import read_text

        self.spark, self.dest = spark, dest
        state = json.loads(read_text(spark, f"{dest}/boxes.json"))
        self.layers, self.columns = state["layers"], state["columns"]

    def copies(self, layer: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dest}/data/layer={layer}")

    @property
    def manifest(self) -> DataFrame:
        """(layer, slice_id, cell_id, n_rows, x_lo..y_hi): a row for each cell that holds boxes."""
        return self.spark.read.parquet(f"{self.dest}/manifest")


def build_box_layers(df: DataFrame, dest: str, layers: tuple[str, ...] = ("day", "week", "month"), spatial: str = "kd", block_rows: int = 500, sample_ratio: float = 0.1,
                     sample_rows: int = 4_000_000) -> BoxLayers:
    """Copies of boxes (x1, x2, y1, y2, t1, t2) in every slice and cell that they meet, for each layer.

    Each slice has tilings of its own for boxes of different sizes, whose tiles are no narrower than their boxes: so a box
    meets four tiles of a slice at most, those of its corners, however many there are. Tiles rest on a sample of box centres
    (all of them where there are few), drawn for each layer. A cell that outgrows a task is split by the rebalance; small ones
    share files. The state file comes last, so that an index is there whole or not at all.
    """
    import json

    from .index import FILE_BYTES, _fs, remove

    spark, df = df.sparkSession, df.cache()
    ends = df.agg(F.count(F.lit(1)).alias("n"), *[f(c).alias(c) for f, c in ((F.min, "x1"), (F.max, "x2"), (F.min, "y1"), (F.max, "y2"))]).first()
    total = ends["n"]
    extent = (ends["x2"] - ends["x1"], ends["y2"] - ends["y1"]) if total else (0.0, 0.0)
    # The class of a box: how often the extent may be halved so that the box still fits.
    fits = lambda c: (F.col("x2") - F.col("x1") <= extent[0] * 0.5**c) & (F.col("y2") - F.col("y1") <= extent[1] * 0.5**c)
    size = F.greatest(F.lit(0), F.lit(0), *[F.when(fits(c), F.lit(c)).otherwise(F.lit(0)) for c in range(1, CLASSES)]).cast("long")
    side = lambda key: tuple(e * 0.5 ** (key % CLASSES) * SLACK for e in extent)
    keyed = lambda s: s * F.lit(CLASSES) + size
    group = max(1, FILE_BYTES // (block_rows * 8 * (len(df.columns) + 4)))
    remove(spark, f"{dest}/data")
    ratio = 1.0 if total <= sample_rows * sample_ratio else min(sample_ratio, sample_rows / total)
    manifest = None
    for rank, layer in enumerate(layers):
        drawn = df if ratio >= 1 else df.where(F.pmod(F.xxhash64(F.lit(rank), *df.columns), F.lit(1 << 30)) < int(ratio * (1 << 30)))
        mid = drawn.select(keyed(calendar_id(layer, "t1")).alias("slice_id"), ((F.col("x1") + F.col("x2")) / 2).alias("x"), ((F.col("y1") + F.col("y2")) / 2).alias("y"), F.lit(1 / ratio).alias("w"))
        bulk_load(mid, spatial, block_rows, side=side).coalesce(1).write.mode("overwrite").parquet(f"{dest}/cells/layer={layer}")
        cells = spark.read.parquet(f"{dest}/cells/layer={layer}")
        starts = F.sequence(F.to_date(F.date_trunc(layer, "t1")), F.to_date(F.date_trunc(layer, "t2")), F.expr(f"interval 1 {layer}"))
        sliced = df.withColumn("slice_id", F.explode(F.transform(starts, lambda d: F.unix_date(d).cast("long"))))
        corners = F.array(*[F.when(u & v, F.struct(F.col(a).alias("x"), F.col(b).alias("y"), F.lit(a == "x2").alias("right"), F.lit(b == "y2").alias("top")))
                            for a, u in (("x1", F.lit(True)), ("x2", F.col("x2") > F.col("x1"))) for b, v in (("y1", F.lit(True)), ("y2", F.col("y2") > F.col("y1")))])
        at = sliced.select(*df.columns, F.col("slice_id").alias("_own"), size.alias("_size"), keyed(F.col("slice_id")).alias("slice_id"), F.explode(F.array_compact(corners)).alias("_corner"))
        met = assign_cells(at.select(*[c for c in at.columns if c != "_corner"], "_corner.*"), cells, bounds=True)
        # Of the corners in one tile the lowest counts.
        met = met.where((~F.col("right") | (F.col("x1") < F.col("x_lo"))) & (~F.col("top") | (F.col("y1") < F.col("y_lo"))))
        copies = met.select(*df.columns, F.col("_own").alias("slice_id"), (F.col("_size") * CLASS_STEP + F.col("cell_id")).cast("int").alias("cell_id"), "x_lo", "x_hi", "y_lo", "y_hi")
        dealt = copies.withColumn("_file", F.floor(F.col("cell_id") / group)).hint("rebalance", "slice_id", "_file").sortWithinPartitions("slice_id", "cell_id").drop("_file")
        dealt.write.option("parquet.page.row.count.limit", block_rows).partitionBy("slice_id").parquet(f"{dest}/data/layer={layer}")
        listed = spark.read.parquet(f"{dest}/data/layer={layer}").groupBy("slice_id", "cell_id").agg(
            F.count(F.lit(1)).alias("n_rows"), *[F.first(k).alias(k) for k in ("x_lo", "x_hi", "y_lo", "y_hi")]).withColumn("layer", F.lit(layer))
        manifest = listed if manifest is None else manifest.unionByName(listed)
    manifest.hint("rebalance").write.mode("overwrite").parquet(f"{dest}/manifest")
    fs, path = _fs(spark, f"{dest}/boxes.json")
    out = fs.create(path, True)
    out.write(bytearray(json.dumps({"layers": list(layers), "columns": list(df.columns)}).encode()))
    out.close()
    df.unpersist()
    return BoxLayers(spark, dest)


def box_layers_query(index: BoxLayers, rect: Rect, interval: Interval, layer: str | None = None) -> DataFrame:
    """Boxes that meet the rectangle and interval, from the layer whose cells hold the fewest copies for it, or the named one.

    Of a box's copies the one counts whose cell and slice hold the low corner of its intersection with the query.
    """
    lo, hi = interval.half_open
    ends = index.spark.range(1).select(*[calendar_id(x, ntz(v)).alias(f"{x}_{k}") for x in index.layers for k, v in ((0, lo), (1, max(lo, hi - 1)))]).first()
    met = index.manifest.where((F.col("x_hi") > rect.x1) & (F.col("x_lo") <= rect.x2) & (F.col("y_hi") > rect.y1) & (F.col("y_lo") <= rect.y2))
    within = {x: (F.col("slice_id") >= ends[f"{x}_0"]) & (F.col("slice_id") <= ends[f"{x}_1"]) for x in index.layers}
    if layer is None:
        each = F.lit(False)
        for x, test in within.items():
            each = each | ((F.col("layer") == x) & test)
        sizes = {r["layer"]: r["n"] for r in met.where(each).groupBy("layer").agg(F.sum("n_rows").alias("n")).collect()}
        layer = min(index.layers, key=lambda x: sizes.get(x, 0))
    chosen = met.where((F.col("layer") == layer) & within[layer]).select("slice_id", "cell_id")
    copies = index.copies(layer).where(within[layer]).join(chosen, ["slice_id", "cell_id"], "left_semi")
    hit = copies.where(rect.meets("x1", "y1", "x2", "y2") & interval.meets("t1", "t2"))
    x, y = F.greatest(F.col("x1"), F.lit(rect.x1)), F.greatest(F.col("y1"), F.lit(rect.y1))
    own = (x >= F.col("x_lo")) & (x < F.col("x_hi")) & (y >= F.col("y_lo")) & (y < F.col("y_hi")) & (calendar_id(layer, F.greatest(F.col("t1"), ntz(lo))) == F.col("slice_id"))
    return hit.where(own).select(*index.columns)
