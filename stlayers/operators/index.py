"""The layered index: every layer holds all records, cut into time slices and each slice into cells.

On disk:  versions/<number>.json  (the state: parameters, slices, live parts);  cells/layer=*/set=*  (tiles);
data/layer=*/batch=*/part=*/slice_id=*;  manifest/layer=*/batch=*/part=*  (one row per partition);  rejects/batch=*/part=*.
Every write goes to folders of its own, then one new state names them: readers see all of a change or nothing of it, and
a writer that fell behind another is refused. Folders that no state names are removed afterwards; a crash leaves at most
such folders. Cells much smaller than a file share the files of their slice, sorted by cell, in pages of about a cell each.
Compaction numbers its batches downwards from -1, a caller's batches begin with 1.
"""

from __future__ import annotations

import json
import threading
import time
import uuid
from collections import OrderedDict
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.shipping import ship_package
from ..functions.types import t_us
from ..plans.config import IndexConfig
from ..plans.sampling import POINT_BYTES, block_budget, draw_sample, draw_samples, input_bytes, time_histogram
from ..plans.slicing import FAR, Slice, calendar_id, calendar_span, merge_slices, retained_from, slice_by_data, slice_id_of
from ..plans.spatial import TILE, assign_cells, bulk_load
from ..sources.loader import counted, split_rejects

MANIFEST = ("slice_id long, cell_id int, n_rows long, n_bytes long, x_min double, x_max double, y_min double, y_max double, "
            "t_min long, t_max long, v_sum double, v_min double, v_max double, paths array<string>, layer string, batch long")
CACHED_PARTITIONS, CACHED_VERSIONS = 100_000, 16
FILES_A_TASK, TASK_BYTES, FILE_BYTES = 100, 64 << 20, 8 << 20
LEAST_DEALT, DEALT_A_FILE, EXACT_SIZES = 200, 4, 2000  # beyond so many partitions Spark keeps their sizes roughly
_CACHE: OrderedDict = OrderedDict()
_CACHE_LOCK = threading.Lock()


def _fs(spark: SparkSession, path: str):
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()), target


def read_text(spark: SparkSession, path: str) -> str:
    fs, target = _fs(spark, path)
    stream = fs.open(target)
    try:
        return spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
    finally:
        stream.close()


def _exists(spark: SparkSession, path: str) -> bool:
    fs, target = _fs(spark, path)
    return fs.exists(target)


def remove(spark: SparkSession, path: str) -> None:
    fs, target = _fs(spark, path)
    fs.delete(target, True)


def latest_version(spark: SparkSession, dest: str) -> int | None:
    """The number of the newest state; None where there is no index."""
    fs, target = _fs(spark, f"{dest}/versions")
    if not fs.exists(target):
        return None
    names = [f.getPath().getName() for f in fs.listStatus(target)]
    return max((int(n[:-5]) for n in names if n.endswith(".json") and n[:-5].isdigit()), default=None)


def exists(spark: SparkSession, dest: str) -> bool:
    return latest_version(spark, dest) is not None


def _publish(spark: SparkSession, dest: str, state: dict, after: int) -> int:
    """Writes the state that follows version `after`; of two writers one is refused."""
    fs, final = _fs(spark, f"{dest}/versions/{after + 1:08d}.json")
    _, draft = _fs(spark, f"{dest}/versions/{uuid.uuid4().hex}.draft")
    out = fs.create(draft, False)
    out.write(bytearray(json.dumps(state).encode()))
    out.close()
    if fs.exists(final) or not fs.rename(draft, final):
        fs.delete(draft, False)
        raise RuntimeError(f"version {after + 1} of {dest} was written by another writer")
    return after + 1


class StIndex:
    """A handle on one version of an index. What planning needs of small manifests is kept per version and process."""

    def __init__(self, spark: SparkSession, dest: str, version: int | None = None):
        self.spark, self.dest = spark, dest.rstrip("/")
        self._open(latest_version(spark, self.dest) if version is None else version)

    def _open(self, version: int | None) -> None:
        if version is None:
            raise FileNotFoundError(f"no index at {self.dest}")
        self.version = version
        self.state = json.loads(read_text(self.spark, f"{self.dest}/versions/{version:08d}.json"))
        self.config = IndexConfig.loads(json.dumps(self.state["config"]))
        self.slices = {k: [Slice(k, *s) for s in v] for k, v in self.state["slices"].items()}
        self.columns = self.state["schema"]

    def _change(self, **parts) -> None:
        """Publishes a state that differs in `parts`, and opens it."""
        self._open(_publish(self.spark, self.dest, {**self.state, **parts}, self.version))

    def _kept(self, name: str, make):
        key = (self.spark.sparkContext.applicationId, id(self.spark), self.dest, self.state["id"], self.version)
        with _CACHE_LOCK:
            kept = _CACHE.setdefault(key, {})
            _CACHE.move_to_end(key)
            while len(_CACHE) > CACHED_VERSIONS:
                _CACHE.popitem(last=False)
        if name not in kept:
            kept[name] = make()
        return kept[name]

    @property
    def layers(self) -> tuple[str, ...]:
        return self.config.layers

    def parts(self, layer: str | None = None) -> list[dict]:
        """The records of parts that hold something."""
        return [p for p in self.state["parts"] if (layer is None or p["layer"] == layer) and p["partitions"]]

    def listed(self, parts: list[dict]) -> DataFrame:
        """The manifest's rows of some parts."""
        reader = self.spark.read.schema(f"{MANIFEST}, part string").option("basePath", f"{self.dest}/manifest")
        return reader.parquet(*[self.home(p, "manifest") for p in parts]).drop("part")

    def home(self, part: dict, kind: str) -> str:
        return f"{self.dest}/{kind}/layer={part['layer']}/batch={part['batch']}/part={part['part']}"

    @staticmethod
    def _live(parts: list[dict]):
        """A test for the rows of parts that no later change took out."""
        test = F.lit(True)
        for p in parts:
            if p["without"]:
                test = test & ~((F.col("layer") == p["layer"]) & (F.col("batch") == p["batch"]) & F.col("slice_id").isin(p["without"]))
        return test

    @property
    def manifest(self) -> DataFrame:
        parts = self.parts()
        if not parts:
            return self.spark.createDataFrame([], MANIFEST)
        return self.listed(parts).where(self._live(parts))

    def partitions(self) -> list | None:
        """The manifest's rows on the driver, read once for each version; None where there are more than CACHED_PARTITIONS."""
        if sum(p["partitions"] for p in self.parts()) > CACHED_PARTITIONS:
            return None
        return self._kept("partitions", lambda: self.manifest.collect())

    def cells(self, layer: str) -> DataFrame:
        return self.tiles(layer, self.state["cells"][layer]).withColumn("layer", F.lit(layer))

    def tiles(self, layer: str, name: str) -> DataFrame:
        """A set of tiles; its columns are known, so that no job reads them from the files."""
        return self.spark.read.schema(f"slice_id long, cell_id int, {TILE}").parquet(f"{self.dest}/cells/layer={layer}/set={name}")

    def layer(self, name: str) -> DataFrame:
        """All records, as one layer holds them, with slice_id, cell_id and batch: plain data for any program."""
        def make():
            parts = self.parts(name)
            rows = self._placed_files(name, [self.home(p, "data") for p in parts]).withColumn("layer", F.lit(name))
            return rows.where(self._live(parts)).drop("layer")

        return self._kept(f"layer {name}", make)

    def _placed_files(self, layer: str, paths: list[str]) -> DataFrame:
        schema = f"{self.columns}, cell_id int, batch long, slice_id long"
        if not paths:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).option("basePath", f"{self.dest}/data/layer={layer}").parquet(*paths).drop("part")

    def files(self, paths: list[str], layer: str | None = None) -> DataFrame:
        """The records in files that the manifest names, each file once; with slice_id, cell_id and batch where their layer is
        given. A file may hold more cells of its slice than those it was named for."""
        paths = [f"{self.dest}/{p}" for p in sorted(set(paths))]
        if layer is not None:
            return self._placed_files(layer, paths)
        return self.spark.read.schema(self.columns).parquet(*paths) if paths else self.spark.createDataFrame([], self.columns)

    def rejects(self) -> DataFrame:
        return self.spark.read.schema(self.columns).parquet(*[f"{self.dest}/{p}" for p in self.state["rejects"].values()])

    def span(self, layer: str, slice_id: int) -> tuple[int, int]:
        if layer in self.slices:
            return next((s.lo, s.hi) for s in self.slices[layer] if s.slice_id == slice_id)
        return calendar_span(layer, slice_id)

    def retained(self) -> dict[str, int]:
        """Layers that retention has cut, and where each begins now."""
        return self.state["retained"]

    def holder(self, since: int = -FAR) -> str:
        """The finest layer that holds everything from `since` on; failing that, the one that reaches back furthest."""
        begins = self.retained()
        return min(self.layers, key=lambda x: max(since, begins.get(x, -FAR)))

    def max_time(self) -> int:
        rows = self.partitions()
        if rows is not None:
            return max((r["t_max"] for r in rows if r["layer"] == self.holder()), default=None)
        return self.manifest.where(F.col("layer") == self.holder()).agg(F.max("t_max")).first()[0]

    # Shorthands; the work is in the other modules.
    def filter_overlaps(self, rect=None, interval=None, **kw) -> DataFrame:
        from .range_query import range_query

        return range_query(self, rect, interval, **kw)

    def join(self, other: "StIndex", d: float, dt: int | None, **kw) -> DataFrame:
        from .st_join import indexed_join

        return indexed_join(self, other, d, dt, **kw)


def slice_column(layer: str, slices: list[Slice] | None, t="t"):
    return slice_id_of(slices, t) if slices is not None else calendar_id(layer, t)


def plan_slices(config: IndexConfig, histogram: DataFrame, blocks: int) -> dict[str, list[Slice]]:
    """The slices of layers that are not calendar units."""
    if config.slicing == "time":
        return {}
    if config.slicing == "all":
        return {"all": [Slice("all", 0, -FAR, FAR)]}
    base = slice_by_data(histogram, blocks, f"x{config.fanouts[0]}")
    return {f"x{f}": merge_slices(base, f, f"x{f}") for f in config.fanouts}


def _write_parts(index: StIndex, placed: DataFrame, layers: tuple[str, ...], batch: int, tasks: int | None = None, files: int = 0) -> list[dict]:
    """Writes placed rows (layer, slice_id, cell_id, columns) as a part of each layer by one job, and lists them by another;
    returns the parts' records.

    Rows are dealt by file, which is a cell or a run of small ones, under a rebalance, so that a cell that outgrew a task is
    split and small ones share one. It begins with several partitions for each of about `files` files: one that holds many would
    be split as well, and every file in it with it. Where files are many for their size, `tasks` shares them out instead.
    """
    name = f"p{uuid.uuid4().hex}"
    parts = [{"layer": layer, "batch": batch, "part": name, "without": []} for layer in layers]
    key, folder = ["layer", "slice_id", "_file"], ["layer", "batch", "part", "slice_id"]
    file = F.floor(F.col("cell_id") / cells_a_file(index.config, row_bytes(placed)))
    tagged = placed.withColumns({"batch": F.lit(batch), "part": F.lit(name), "_file": file})
    apart = max(LEAST_DEALT, DEALT_A_FILE * files if DEALT_A_FILE * files <= EXACT_SIZES else max(EXACT_SIZES, 2 * files))
    dealt = (tagged.repartition(tasks, *key) if tasks else tagged.hint("rebalance", apart, *key)).sortWithinPartitions(*folder, "cell_id", "t", "x", "y").drop("_file")
    # Nothing reads a part before a state names it, so that tasks may commit their files themselves.
    options = {"mapreduce.fileoutputcommitter.algorithm.version": 2, **({"parquet.page.row.count.limit": index.config.block_rows} if index.config.block_rows else {})}
    _write_under(dealt, layers, folder, f"{index.dest}/data", options)
    return [{**p, "partitions": n} for p, n in zip(parts, _list_parts(index, parts))]


def _write_under(df: DataFrame, layers: tuple[str, ...], folder: list[str], root: str, options: dict) -> None:
    """Writes rows to folders under root. Rows of one layer go by that layer's folder, so that layers may be written side by
    side: writers to one folder clear each other's unfinished files."""
    if len(layers) == 1:
        df, folder, root = df.drop("layer"), folder[1:], f"{root}/layer={layers[0]}"
    df.write.mode("append").options(**options).partitionBy(*folder).parquet(root)


def _list_parts(index: StIndex, parts: list[dict]) -> list[int]:
    """Manifest rows of parts that were written together, measured on their files; returns their numbers."""
    there = [p for p in parts if _exists(index.spark, index.home(p, "data"))]  # no rows, no folder
    if not there:
        return [0] * len(parts)
    reader = index.spark.read.schema(f"{index.columns}, layer string, batch long, part string, slice_id long, cell_id int").option("basePath", f"{index.dest}/data")
    written = reader.parquet(*[index.home(p, "data") for p in there])
    value, folder = F.col(index.config.value or "x").cast("double"), ["layer", "batch", "part", "slice_id"]
    key = [*folder, "cell_id"]
    # Rows are grouped by file and cell alone; a file lies in one folder of each kind.
    rows = written.groupBy(F.col("_metadata.file_path").alias("at"), "cell_id").agg(
        F.max("_metadata.file_size").alias("size"), F.count(F.lit(1)).alias("n"), F.min("x").alias("xa"), F.max("x").alias("xb"), F.min("y").alias("ya"), F.max("y").alias("yb"),
        F.min(t_us()).alias("ta"), F.max(t_us()).alias("tb"), F.sum(value).alias("vs"), F.min(value).alias("va"), F.max(value).alias("vb"))
    named = lambda c: F.regexp_extract("at", f"/{c}=([^/]+)/", 1)
    rows = rows.withColumns({**{c: named(c).cast(k) for c, k in zip(folder, ("string", "long", "string", "long"))}, "file": F.regexp_extract("at", "([^/]+)$", 1)})
    share = F.col("n") / F.sum("n").over(Window.partitionBy(*folder, "file"))  # cells in one file share its bytes by their rows
    rows = rows.withColumn("size", F.round(F.col("size") * share).cast("long"))
    path = F.concat(*[x for c in folder for x in (F.lit(f"{'/' if c != 'layer' else 'data/'}{c}="), F.col(c).cast("string"))], F.lit("/"), "file")
    found = rows.groupBy(*key).agg(
        F.sum("n").alias("n_rows"), F.sum("size").alias("n_bytes"), F.min("xa").alias("x_min"), F.max("xb").alias("x_max"), F.min("ya").alias("y_min"),
        F.max("yb").alias("y_max"), F.min("ta").alias("t_min"), F.max("tb").alias("t_max"), F.sum("vs").alias("v_sum"), F.min("va").alias("v_min"),
        F.max("vb").alias("v_max"), F.sort_array(F.collect_list(path)).alias("paths"))
    # The last grouping's partitions are merged as their size asks for, and so are the manifest's files.
    _write_under(found.sortWithinPartitions(*key), tuple(p["layer"] for p in parts), folder[:3], f"{index.dest}/manifest", {})
    counts = {r["layer"]: r["n"] for r in index.listed(there).groupBy("layer").agg(F.count(F.lit(1)).alias("n")).collect()}
    return [counts.get(p["layer"], 0) for p in parts]


KEY_STEP = 1 << 40  # apart from each other, the slices of different layers


def _all_cells(index: StIndex) -> DataFrame:
    """The tiles of all layers, their slices KEY_STEP apart."""
    mine = [index.cells(x).select((F.col("slice_id") + F.lit(i * KEY_STEP)).alias("slice_id"), "cell_id", "x_lo", "x_hi", "y_lo", "y_hi") for i, x in enumerate(index.layers)]
    return reduce(DataFrame.union, mine)


def _placed(index: StIndex, points: DataFrame) -> DataFrame:
    """points once for each layer, with layer, slice_id and cell_id: one scan serves all layers."""
    layers, columns = index.layers, [F.col(f"`{c}`") for c in points.columns]
    of = {x: slice_column(x, index.slices.get(x)) for x in layers}
    each = F.explode(F.array(*[F.struct(F.lit(x).alias("layer"), of[x].alias("own"), F.lit(i * KEY_STEP).alias("step")) for i, x in enumerate(layers)]))
    keyed = points.select(*columns, each.alias("_place")).select(
        *columns, F.col("_place.layer").alias("layer"), F.col("_place.own").alias("_own"), (F.col("_place.own") + F.col("_place.step")).alias("slice_id"))
    return assign_cells(keyed, _all_cells(index)).select(*columns, "layer", F.col("_own").alias("slice_id"), "cell_id")


def _write_cells(index: StIndex, tiles: DataFrame, layer: str) -> str:
    name = f"c{uuid.uuid4().hex}"
    tiles.hint("rebalance").write.parquet(f"{index.dest}/cells/layer={layer}/set={name}")
    return name


def _write_tiles(index: StIndex, tiles: DataFrame) -> dict[str, str]:
    """Tiles of all layers at once, their slices KEY_STEP apart by the layer's rank; returns the set of each layer."""
    name = f"c{uuid.uuid4().hex}"
    rank = F.floor((F.col("slice_id") + KEY_STEP // 2) / KEY_STEP).cast("int")
    of = F.element_at(F.array(*[F.lit(x) for x in index.layers]), rank + 1)
    apart = tiles.withColumns({"layer": of, "set": F.lit(name), "slice_id": F.col("slice_id") - rank * F.lit(KEY_STEP)})
    apart.write.partitionBy("layer", "set").mode("append").parquet(f"{index.dest}/cells")
    for layer in index.layers:
        if not _exists(index.spark, f"{index.dest}/cells/layer={layer}/set={name}"):  # no points, no tiles
            tiles.limit(0).write.parquet(f"{index.dest}/cells/layer={layer}/set={name}")
    return {layer: name for layer in index.layers}


def _write_rejects(index: StIndex, rejects: DataFrame, batch: int, some: bool = True) -> str:
    """some: whether there are any, where the caller knows."""
    path = f"rejects/batch={batch}/part=p{uuid.uuid4().hex}"
    (rejects if some else rejects.where(F.lit(False))).write.parquet(f"{index.dest}/{path}")
    return path


def _files_of(index: StIndex, bytes_a_row: int) -> int:
    """How many files the tiles of all layers ask for."""
    m = _all_cells(index).groupBy("slice_id").agg(F.ceil(F.count(F.lit(1)) / cells_a_file(index.config, bytes_a_row)).alias("m"))
    return m.agg(F.sum("m")).first()[0] or 0


def build_index(df: DataFrame, dest: str, config: IndexConfig = IndexConfig(), timings: dict | None = None) -> StIndex:
    """Samples, bulk-loads every layer, then scans df once to write the partitions of all layers.

    The finest layer's tiles rest on a sample of df. Each coarser layer merges slices and draws a new sample of what it
    merges. df has x, y, t and any other columns but slice_id, cell_id, layer, batch and part. Points without a finite
    place or a time are kept apart as rejects. An empty df gives an index without partitions. What is at dest goes.
    """
    clash = {"slice_id", "cell_id", "layer", "batch", "part"} & set(df.columns)
    if clash:
        raise ValueError(f"columns {sorted(clash)} are the index's own")
    spark = df.sparkSession
    dest = dest.rstrip("/")
    clock = time.time()

    def lap(name: str) -> None:
        nonlocal clock
        if timings is not None:
            timings[name] = round(time.time() - clock, 3)
        clock = time.time()

    points, rejects = split_rejects(df)
    total, refused = counted(df)
    block = config.block_rows or config.block_bytes
    size = total if config.block_rows else input_bytes(df)
    blocks = block_budget(size, block)
    row_share = max(1.0, total / blocks)
    by = calendar_id(config.layers[0]) if config.slicing == "time" else None
    drawn = draw_samples(points, config.sample_ratio, config.sample_cap, config.seed, total, len(config.layers), config.per_slice_min, by).cache()
    slices = plan_slices(config, time_histogram(drawn.where("rank = 0"), size / max(1, total)), blocks)
    lap("sample")
    for old in ("versions", "data", "manifest", "cells", "rejects"):
        remove(spark, f"{dest}/{old}")
    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    state = {"id": uuid.uuid4().hex, "config": json.loads(config.dumps()), "schema": kept, "cells": {}, "parts": [], "rejects": {}, "retained": {},
             "slices": {k: [(s.slice_id, s.lo, s.hi, s.n_hat) for s in v] for k, v in slices.items()}}
    _publish(spark, dest, state, 0)
    index = StIndex(spark, dest)
    each = F.array(*[slice_column(layer, slices.get(layer)) + F.lit(i * KEY_STEP) for i, layer in enumerate(config.layers)])
    tiles = bulk_load(drawn.withColumn("slice_id", F.get(each, F.col("rank"))).drop("rank"), config.spatial, row_share, config.max_depth)
    index.state["cells"] = _write_tiles(index, tiles)
    drawn.unpersist()
    lap("bulk_load")
    held = _write_rejects(index, rejects, 0, refused > 0)
    files = _files_of(index, row_bytes(df))
    by_files, by_size = files // FILES_A_TASK, len(config.layers) * (size if not config.block_rows else total * row_bytes(df)) // TASK_BYTES
    parts = _write_parts(index, _placed(index, points), config.layers, 0, by_files if by_files > by_size else None, files)
    index._change(parts=parts, rejects={"0": held})
    lap("scan")
    return index


def open_index(spark: SparkSession, dest: str) -> StIndex:
    return StIndex(spark, dest)


def append_batch(index: StIndex, df: DataFrame, batch: int) -> StIndex:
    """Folds new records into every layer, under the bounds there are; slices that are new have one cell until compaction.

    batch is the caller's number (1 or more); writing the same batch again replaces it, so a retry changes nothing. Once
    a compaction or retention has taken slices out of a batch, it can't be written again.
    """
    if batch < 1:
        raise ValueError("batches of a caller begin with 1")
    old = [p for p in index.parts() if p["batch"] == batch]
    if any(p["without"] for p in old):
        raise ValueError(f"batch {batch} has been compacted or cut since it was written")
    points, rejects = split_rejects(df.select(*[F.col(f"`{c}`") for c in df.columns]))
    with ThreadPoolExecutor(1) as beside:
        refused = beside.submit(_write_rejects, index, rejects, batch)
        new = _write_parts(index, _placed(index, points), index.layers, batch)
        held = refused.result()
    gone = index.state["rejects"].get(str(batch))
    index._change(parts=[p for p in index.parts() if p["batch"] != batch] + new, rejects={**index.state["rejects"], str(batch): held})
    for p in old:
        for kind in ("data", "manifest"):
            remove(index.spark, index.home(p, kind))
    if gone:
        remove(index.spark, f"{index.dest}/{gone}")
    return index


def _taken_out(parts: list[dict], layer: str, slices: list[int]) -> list[dict]:
    """The parts, with those of the layer lacking `slices`; parts that batches of compaction held alone stay listed."""
    return [{**p, "without": sorted({*p["without"], *slices})} if p["layer"] == layer else p for p in parts]


def _sweep_out(index: StIndex, before: list[dict], layer: str, slices: list[int]) -> None:
    """Removes the files of slices that no state names any more."""
    for p in before:
        if p["layer"] == layer:
            for s in slices:
                remove(index.spark, f"{index.home(p, 'data')}/slice_id={s}")


def compact(index: StIndex, layer: str, factor: float = 2.0, block_rows: int | None = None) -> list[int]:
    """Loads slices anew in which a cell has outgrown `factor` blocks; returns their ids.

    Tiles rest on a sample of the slices' rows within the sample's cap. All batches of such a slice move into a batch of
    compaction's own; the layer's other slices keep their files.
    """
    return compact_layers(index, (layer,), factor, block_rows)[layer]


def compact_layers(index: StIndex, layers: tuple[str, ...], factor: float = 2.0, block_rows: int | None = None) -> dict[str, list[int]]:
    """Compacts some layers side by side and names the outcome in one state; returns each layer's slices that were loaded anew."""
    block = block_rows or index.config.block_rows
    if block is None:
        raise ValueError("compaction by bytes needs block_rows")
    ship_package(index.spark)
    with ThreadPoolExecutor(max(1, len(layers))) as pool:
        done = {layer: found for layer, found in zip(layers, pool.map(lambda x: _reload(index, x, factor, block), layers)) if found}
    if done:
        before, was = index.parts(), index.state["cells"]
        parts = before
        for layer, (heavy, _, _) in done.items():
            parts = _taken_out(parts, layer, heavy)
        index._change(parts=parts + [p for _, new, _ in done.values() for p in new], cells={**was, **{x: cells for x, (_, _, cells) in done.items()}})
        for layer, (heavy, _, _) in done.items():
            _sweep_out(index, before, layer, heavy)
            remove(index.spark, f"{index.dest}/cells/layer={layer}/set={was[layer]}")
    return {layer: done[layer][0] if layer in done else [] for layer in layers}


def _reload(index: StIndex, layer: str, factor: float, block: int) -> tuple[list[int], list[dict], str] | None:
    """Writes a layer's outgrown slices anew, beside what there is; returns the slices, the parts and the layer's new tiles."""
    config = index.config
    sizes = index.manifest.where(F.col("layer") == layer).groupBy("slice_id", "cell_id").agg(F.sum("n_rows").alias("n"))
    rows = sizes.groupBy("slice_id").agg(F.sum("n").alias("n"), F.max("n").alias("most")).where(F.col("most") > factor * block).orderBy("slice_id").collect()
    heavy = [r["slice_id"] for r in rows]  # a slice is a unit of the calendar or a share of the blocks
    if not heavy:
        return None
    total = sum(r["n"] for r in rows)
    moved = index.layer(layer).where(F.col("slice_id").isin(heavy))
    columns = [F.col(f"`{c}`") for c in moved.columns if c not in ("slice_id", "cell_id", "batch")]
    ratio = min(1.0, config.sample_cap / (POINT_BYTES * total))
    drawn = draw_sample(moved.select(*columns), ratio, config.sample_cap, config.seed, total)
    tiles = bulk_load(drawn.withColumn("slice_id", slice_column(layer, index.slices.get(layer))), config.spatial, block, config.max_depth)
    old = index.cells(layer).where(~F.col("slice_id").isin(heavy)).select(*tiles.columns)
    cells = _write_cells(index, old.unionByName(tiles), layer)
    theirs = index.tiles(layer, cells).where(F.col("slice_id").isin(heavy))
    fresh = min(0, *(p["batch"] for p in index.parts())) - 1
    files = len(heavy) + total * row_bytes(moved.select(*columns)) // FILE_BYTES
    new = _write_parts(index, assign_cells(moved.select(*columns, "slice_id"), theirs).withColumn("layer", F.lit(layer)), (layer,), fresh, files=files)
    return heavy, new, cells


def drop_layer(index: StIndex, layer: str) -> StIndex:
    """Forgets a layer; the others still answer everything."""
    left = tuple(x for x in index.layers if x != layer)
    if not left:
        raise ValueError("the last layer holds the data")
    if index.config.slicing == "data":
        config = replace(index.config, fanouts=tuple(int(x[1:]) for x in left))
    else:
        config = replace(index.config, resolutions=left)
    index._change(config=json.loads(config.dumps()), parts=[p for p in index.parts() if p["layer"] != layer])
    for kind in ("manifest", "data", "cells"):
        remove(index.spark, f"{index.dest}/{kind}/layer={layer}")
    return index


def drop_slices(index: StIndex, layer: str, before: int) -> int:
    """Retention: removes the slices of one layer that end by `before` (microseconds); returns how many partitions went.

    What the layer still holds is part of the same state, so that queries take the rest from layers that hold it.
    """
    begins = dict(index.retained())
    begins[layer] = max(begins.get(layer, -FAR), retained_from(layer, index.slices.get(layer), before))
    counts = index.manifest.where(F.col("layer") == layer).groupBy("slice_id").agg(F.count(F.lit(1)).alias("n")).collect()
    gone = [r["slice_id"] for r in counts if index.span(layer, r["slice_id"])[1] <= before]
    parts = index.parts()
    index._change(retained=begins, parts=_taken_out(parts, layer, gone))
    _sweep_out(index, parts, layer, gone)
    return sum(r["n"] for r in counts if r["slice_id"] in set(gone))


def cells_a_file(config: IndexConfig, bytes_a_row: int) -> int:
    """How many cells share a file: one where a cell is a file's size, more of smaller ones."""
    return max(1, FILE_BYTES // max(1, config.block_rows * bytes_a_row if config.block_rows else config.block_bytes))


def row_bytes(df: DataFrame) -> int:
    return POINT_BYTES if set(df.columns) == {"x", "y", "t"} else 8 * len(df.columns)
