"""A Python data source over an index: `spark.read.format("stlayers").load(dest)` with x, y and t filters pushed to the manifest.

Filter push-down to Python sources is off by default in Spark (spark.sql.python.filterPushdown.enabled); where it is on, the
option pushdown=true uses it, else the source reads the whole finest layer and Spark filters. Files are read by pyarrow, by the file system
that the index's address names (local, HDFS or an object store); the planner's own path (range_query) has no such need.
"""

from __future__ import annotations

import json
from datetime import datetime, timezone

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

EPOCH = datetime(1970, 1, 1)


def _micros(value) -> float:
    if isinstance(value, datetime):
        value = value.astimezone(timezone.utc).replace(tzinfo=None) if value.tzinfo else value
        d = value - EPOCH
        return (d.days * 86_400 + d.seconds) * 1_000_000 + d.microseconds
    return float(value)


def located(dest: str):
    """The pyarrow file system of a path or address, and the path in it."""
    from pyarrow import fs

    if "://" in dest or dest.startswith("file:"):
        return fs.FileSystem.from_uri(dest.replace(" ", "%20"))
    return fs.LocalFileSystem(), dest


def open_state(dest: str):
    from pyarrow import fs as pafs

    fs, base = located(dest)
    names = [f.base_name for f in fs.get_file_info(pafs.FileSelector(f"{base}/versions"))]
    last = max(n for n in names if n.endswith(".json"))
    with fs.open_input_file(f"{base}/versions/{last}") as f:
        return fs, base, json.loads(f.read())


class Files(InputPartition):
    def __init__(self, paths):
        self.paths = tuple(paths)
        super().__init__(self.paths)


class IndexReader(DataSourceReader):
    def __init__(self, dest: str, layer: str, names: list[str]):
        self.dest, self.layer, self.names = dest, layer, names
        self.bounds = {c: [float("-inf"), float("inf")] for c in ("x", "y", "t")}

    def partitions(self):
        import pyarrow.dataset as ds

        fs, base, state = open_state(self.dest)
        keep = ds.field("n_rows") > 0
        for c, (lo, hi) in self.bounds.items():
            if lo > float("-inf"):
                keep = keep & (ds.field(f"{c}_max") >= (int(lo) if c == "t" else lo))
            if hi < float("inf"):
                keep = keep & (ds.field(f"{c}_min") <= (int(hi) if c == "t" else hi))
        out = set()
        for p in state["parts"]:
            if p["layer"] == self.layer and p["partitions"]:
                table = ds.dataset(f"{base}/manifest/layer={p['layer']}/batch={p['batch']}/part={p['part']}", filesystem=fs, format="parquet")
                live = keep & ~ds.field("slice_id").isin(p["without"]) if p["without"] else keep
                out |= {f for r in table.to_table(columns=["paths"], filter=live).to_pylist() for f in r["paths"]}  # small cells share files
        return [Files([f]) for f in sorted(out)] or [Files([])]

    def read(self, partition):
        import pyarrow.parquet as pq

        fs, base = located(self.dest)
        for path in partition.paths:
            with fs.open_input_file(f"{base}/{path}") as f:
                yield from pq.ParquetFile(f).iter_batches(columns=self.names)


class PushingReader(IndexReader):
    def pushFilters(self, filters):
        """Bounds on x, y and t choose partitions; every filter is left for Spark to apply as well."""
        for f in filters:
            column = getattr(f, "attribute", None)
            if column and len(column) == 1 and column[0] in self.bounds:
                b, v = self.bounds[column[0]], None
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                    v = _micros(f.value)
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    b[0] = max(b[0], v)
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    b[1] = min(b[1], v)
            yield f


class IndexSource(DataSource):
    """Options: path (the index), layer (default: the finest), pushdown (true where the session allows it)."""

    @classmethod
    def name(cls):
        return "stlayers"

    def _state(self):
        dest = self.options["path"].rstrip("/")
        state = open_state(dest)[2]
        return dest, state["schema"], state["config"]

    def schema(self):
        return self._state()[1]

    def reader(self, schema):
        dest, _, config = self._state()
        order = ("day", "week", "month", "year")
        finest = min(config["resolutions"], key=order.index) if config["slicing"] == "time" else "all" if config["slicing"] == "all" else f"x{config['fanouts'][0]}"
        kind = PushingReader if self.options.get("pushdown", "false") == "true" else IndexReader
        return kind(dest, self.options.get("layer", finest), [f.name for f in schema.fields])


def register_source(spark: SparkSession) -> None:
    from ..functions.shipping import ship_package

    ship_package(spark)
    spark.dataSource.register(IndexSource)
