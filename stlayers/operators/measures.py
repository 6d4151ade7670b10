"""Cost measures of plans and engines, and the report that sets three engines side by side."""

from __future__ import annotations

import time
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.types import Interval, Rect
from .baselines import Heap, heap_range, spatial_plan, spatial_range
from .index import StIndex
from .range_query import execute, plan_range


def refinement(scanned: int, returned: int) -> tuple[float, float]:
    """Shares of the scanned objects that refinement discards and keeps, in per cent."""
    if not scanned:
        return 0.0, 100.0
    lost = 100.0 * (scanned - returned) / scanned
    return lost, 100.0 - lost


def partitions_total(index: StIndex) -> int:
    return index.manifest.count()


def storage_ratio(index: StIndex) -> float:
    """Rows of all layers for each row of the data: about the number of layers."""
    by = {r["layer"]: r["n"] for r in index.manifest.groupBy("layer").agg(F.sum("n_rows").alias("n")).collect()}
    return sum(by.values()) / max(1, max(by.values(), default=1))


def storage_bytes(index: StIndex) -> DataFrame:
    return index.manifest.groupBy("layer").agg(F.sum("n_bytes").alias("n_bytes"), F.sum("n_rows").alias("n_rows"), F.count(F.lit(1)).alias("partitions"))


def balance(index: StIndex) -> DataFrame:
    """Per layer, the largest over the mean size of slices and of cells."""
    m = index.manifest
    cells = m.groupBy("layer").agg((F.max("n_rows") / F.avg("n_rows")).alias("cell_skew"), F.count(F.lit(1)).alias("cells"))
    slices = m.groupBy("layer", "slice_id").agg(F.sum("n_rows").alias("n")).groupBy("layer").agg(
        (F.max("n") / F.avg("n")).alias("slice_skew"), F.count(F.lit(1)).alias("slices"))
    return slices.join(cells, "layer")


def sample_error(estimated: DataFrame, true: DataFrame) -> DataFrame:
    """(slice_id, n_hat, n, error) from (slice_id, n_hat) and (slice_id, n)."""
    both = estimated.join(true, "slice_id", "full").na.fill(0, ["n_hat", "n"])
    return both.withColumn("error", F.abs(F.col("n_hat") - F.col("n")) / F.greatest(F.col("n"), F.lit(1)))


PUSHDOWN = "spark.sql.parquet.filterPushdown"


def timed(df: DataFrame, runs: int = 5, pushdown: bool = True) -> float:
    """Median seconds of full runs into the noop sink, after one warm run. Without pushdown, row-group statistics do not
    stand in for an index."""
    spark, before = df.sparkSession, df.sparkSession.conf.get(PUSHDOWN)
    try:
        spark.conf.set(PUSHDOWN, str(pushdown).lower())
        out = []
        for _ in range(runs + 1):
            t = time.perf_counter()
            df.select("*").write.format("noop").mode("overwrite").save()
            out.append(time.perf_counter() - t)
        return median(out[1:])
    finally:
        spark.conf.set(PUSHDOWN, before)


def engine_costs(heap: Heap, spatial: StIndex, layered: StIndex, rect: Rect | None, interval: Interval | None, strategy: str = "optimal") -> list[dict]:
    """Partitions and objects that each engine processes, and what it returns, for one query."""
    n = heap.read().count()
    blocks = heap.partitions(n)
    sp, lp = spatial_plan(spatial, rect), plan_range(layered, rect, interval, strategy)
    answers = [heap_range(heap, rect, interval), spatial_range(spatial, rect, interval), execute(layered, lp, rect, interval)]
    selected = [blocks, sp.stats()["partitions"], lp.stats()["partitions"]]
    scanned = [n, sp.stats()["rows"], lp.stats()["rows"]]
    totals = [blocks, partitions_total(spatial), partitions_total(layered)]
    out = []
    for name, df, total, parts, rows in zip(("heap", "spatial_only", "layered"), answers, totals, selected, scanned):
        returned = df.count()
        out.append({"engine": name, "partitions_total": total, "partitions_selected": parts, "scanned": rows, "returned": returned,
                    "refinement_pct": refinement(rows, returned)[0], "df": df})
    return out


def compare(heap: Heap, spatial: StIndex, layered: StIndex, rect: Rect | None, interval: Interval | None, strategy: str = "optimal", runs: int = 3) -> DataFrame:
    """One row per engine: partitions, objects, refinement, seconds."""
    rows = engine_costs(heap, spatial, layered, rect, interval, strategy)
    data = [(r["engine"], r["partitions_total"], r["partitions_selected"], r["scanned"], r["returned"], float(r["refinement_pct"]), timed(r["df"], runs, r["engine"] != "heap")) for r in rows]
    return heap.spark.createDataFrame(
        data, "engine string, partitions_total long, partitions_selected long, scanned long, returned long, refinement_pct double, seconds double")


def job_progress(spark) -> list[dict]:
    """Running jobs and completed ones that Spark still remembers, with their finished and total tasks."""
    tracker = spark.sparkContext.statusTracker()
    out = []
    for job in sorted({*tracker.getActiveJobsIds(), *tracker.getJobIdsForGroup(None)}):
        info = tracker.getJobInfo(job)
        stages = [tracker.getStageInfo(s) for s in (info.stageIds if info else [])]
        out.append({"job": job, "status": info.status if info else "unknown", "tasks": sum(s.numTasks for s in stages if s), "done": sum(s.numCompletedTasks for s in stages if s)})
    return out
