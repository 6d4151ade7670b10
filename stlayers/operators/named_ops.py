"""Further operations on the index: nearest neighbours, reverse neighbours, aggregates, maps, trajectories, and a registry."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.types import Interval, Rect, overlaps, t_us
from ..plans.config import derived_folder
from ..plans.planner import touching
from ..plans.slicing import FAR
from .index import StIndex
from .range_query import execute, plan_range
from .st_join import st_join


def _near_parts(index: StIndex, layer: str, x: float, y: float, interval: Interval | None) -> DataFrame:
    gap = lambda lo, hi, v: F.greatest(F.col(lo) - v, F.lit(0.0), v - F.col(hi))
    dx, dy = gap("x_min", "x_max", F.lit(float(x))), gap("y_min", "y_max", F.lit(float(y)))
    parts = touching(index.manifest.where(F.col("layer") == layer), None, interval)
    return parts.withColumn("gap2", dx * dx + dy * dy)


def knn(index: StIndex, x: float, y: float, k: int, interval: Interval | None = None, where: Column | None = None, id: str = "id",
        time_weight: float = 0.0, at: int | None = None) -> DataFrame:
    """The k records nearest to (x, y) in the interval, with d2; ties go by id.

    Cells in order of their least distance are read until they hold k hits; the k-th distance then bounds which other
    cells can matter, and one more read settles the answer. time_weight adds (weight * seconds from `at`) squared.
    """
    layer = index.holder(-FAR if interval is None else interval.half_open[0])
    dx, dy = F.col("x") - float(x), F.col("y") - float(y)
    d2 = dx * dx + dy * dy
    if time_weight:
        s = (t_us() - F.lit(at)) / 1e6 * time_weight
        d2 = d2 + s * s
    parts = _near_parts(index, layer, x, y, interval)
    exact = overlaps("x", "y", "t", None, interval)
    exact = exact & where if where is not None else exact

    def ranked(paths: list[str]) -> DataFrame:
        return index.files(paths).where(exact).withColumn("d2", d2).orderBy("d2", id).limit(k)

    if k <= 0:
        return index.files([]).withColumn("d2", F.lit(0.0))
    first, bound = 8, math.inf
    while True:
        near = parts.orderBy("gap2", "slice_id", "cell_id").limit(first).select("gap2", "paths").collect()
        hits = ranked([p for r in near for p in r["paths"]]).select("d2").collect()
        if len(hits) == k:
            bound = hits[-1]["d2"]
            break
        if len(near) < first:
            break
        first *= 4
    paths = [r["p"] for r in parts.where(F.col("gap2") <= bound).select(F.explode("paths").alias("p")).collect()]
    return ranked(paths)


def knn_join(r: DataFrame, s: DataFrame, k: int, dt: int | None = None, r_id: str = "id", s_id: str = "id", start: float = 1.0, rounds: int = 40, few: int = 500) -> DataFrame:
    """(r_id, s_id, d2, rank): for each r the k nearest of s, within dt microseconds where given.

    Rounds of a distance join; rows of r with k partners inside the radius are settled, the others go on with twice the
    radius. At most `few` rows that are left, or those that a radius over the whole extent leaves, meet s in a scan. Each round
    is written down, so that plans do not grow with the rounds.
    """
    home = f"{derived_folder(r.sparkSession)}/knn-{uuid.uuid4().hex}"

    def written(df: DataFrame, name: str) -> DataFrame:
        df.write.parquet(f"{home}/{name}")
        return df.sparkSession.read.schema(df.schema).parquet(f"{home}/{name}")

    ends = r.select("x", "y").union(s.select("x", "y")).agg(F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("d")).first()
    reach = 0.0 if ends["a"] is None else math.hypot(ends["b"] - ends["a"], ends["d"] - ends["c"])
    todo, radius, out = written(r.select(F.col(r_id).alias("id"), "x", "y", "t"), "left"), start, []
    right = written(s.select(F.col(s_id).alias("id"), "x", "y", "t"), "right")
    for turn in range(rounds):
        pairs = st_join(todo, right, radius, dt).select(
            F.col("r_id").alias("r"), F.col("s_id").alias("s"),
            ((F.col("r_x") - F.col("s_x")) * (F.col("r_x") - F.col("s_x")) + (F.col("r_y") - F.col("s_y")) * (F.col("r_y") - F.col("s_y"))).alias("d2"))
        by = Window.partitionBy("r").orderBy("d2", "s")
        top = pairs.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)
        top = written(top.withColumn("have", F.count(F.lit(1)).over(Window.partitionBy("r"))), f"top-{turn}")
        done = top.where(F.col("have") == k)
        out.append(done.select("r", "s", "d2", "rank"))
        todo = written(todo.join(done.select(F.col("r").alias("id")).distinct(), "id", "left_anti"), f"todo-{turn}")
        left = todo.count()
        if left == 0:
            break
        if left <= few or radius >= reach:  # the rest, in blocks that are sent, meets all of s in one scan a block
            blocks = -(-left // few)
            dealt = todo.withColumn("g", F.pmod(F.xxhash64("id"), F.lit(2 * blocks))) if blocks > 1 else todo.withColumn("g", F.lit(0))
            for g in range(2 * blocks if blocks > 1 else 1):
                out.append(_nearest_of_block(dealt.where(F.col("g") == g).drop("g"), right, k, dt))
            break
        radius *= 2
    else:
        raise RuntimeError(f"{left} rows have no {k} neighbours after {rounds} rounds; begin with a larger radius")
    return reduce(DataFrame.union, out).select(F.col("r").alias("r_id"), F.col("s").alias("s_id"), "d2", "rank")


def _nearest_of_block(block: DataFrame, right: DataFrame, k: int, dt: int | None) -> DataFrame:
    """(r, s, d2, rank): the k nearest of all of right for each row of a block of bounded size. Every batch of right keeps k
    candidates for each row, which are ranked at the end."""
    import numpy as np
    import pyarrow as pa

    from ..functions.shipping import ship_package

    spark = block.sparkSession
    ship_package(spark)
    rows = block.select("id", "x", "y", t_us().alias("us")).collect()
    sent = spark.sparkContext.broadcast([np.array([r[i] for r in rows]) for i in range(4)])

    def run(batches):
        ids, xs, ys, us = sent.value
        for batch in batches:
            s, x, y, t = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            found = [[], [], []]
            for i in range(len(ids)):
                d2 = (xs[i] - x) * (xs[i] - x) + (ys[i] - y) * (ys[i] - y)
                ok = np.flatnonzero(np.abs(t - us[i]) <= dt) if dt is not None else np.arange(len(s))
                if len(ok) > k:
                    bound = np.partition(d2[ok], k - 1)[k - 1]
                    ok = ok[d2[ok] <= bound]
                    ok = ok[np.lexsort((s[ok], d2[ok]))][:k]
                for column, values in zip(found, (np.full(len(ok), ids[i]), s[ok], d2[ok])):
                    column.append(values)
            yield pa.record_batch([pa.array(np.concatenate([np.zeros(0, t_), *c])) for c, t_ in zip(found, (np.int64, np.int64, float))], names=["r", "s", "d2"])

    near = right.select("id", "x", "y", t_us().alias("us")).mapInArrow(run, "r long, s long, d2 double")
    by = Window.partitionBy("r").orderBy("d2", "s")
    return near.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)


def reverse_nn(points: DataFrame, x: float, y: float, rivals: DataFrame | None = None, id: str = "id", limit: int = 10_000) -> DataFrame:
    """Points that have no other point (or, with rivals, no rival) strictly nearer than (x, y).

    Only the nearest point in each of six 60-degree sectors around the query can qualify, ties included; these few
    are then held against everything. Points on the query's own place always qualify. With rivals the sectors say
    nothing, and each point is held against its nearest rivals by a distance join per point's own reach.
    """
    px, py = F.col("x") - float(x), F.col("y") - float(y)
    ranked = points.withColumn("d2", px * px + py * py)
    if rivals is not None:
        nearest = knn_join(points.withColumnRenamed(id, "id") if id != "id" else points, rivals, 1)
        return ranked.join(nearest.select(F.col("r_id").alias(id), F.col("d2").alias("o2")), id, "left").where(F.col("o2").isNull() | (F.col("d2") <= F.col("o2"))).drop("o2")
    slope = math.sqrt(3.0) * px
    sector = (F.when(py >= 0, F.when(py < slope, 0).when(py > -slope, 1).otherwise(2)).otherwise(F.when(py > slope, 3).when(py < -slope, 4).otherwise(5)))
    ranked = ranked.withColumn("sector", F.when(F.col("d2") == 0, -1).otherwise(sector))
    best = ranked.groupBy("sector").agg(F.min("d2").alias("m"))
    few = ranked.join(F.broadcast(best), "sector").where((F.col("sector") == -1) | (F.col("d2") <= F.col("m") * (1 + 1e-9))).drop("m", "sector")
    if few.limit(limit + 1).count() > limit:
        raise ValueError(f"more than {limit} points tie around the query")
    other = points.select(F.col(id).alias("_o"), F.col("x").alias("_ox"), F.col("y").alias("_oy"))
    gx, gy = F.col("x") - F.col("_ox"), F.col("y") - F.col("_oy")
    beaten = other.join(F.broadcast(few.select(id, "x", "y", "d2")), (F.col("_o") != F.col(id)) & (gx * gx + gy * gy < F.col("d2"))).select(id).distinct()
    return few.join(F.broadcast(beaten), id, "left_anti")


def agg_range(index: StIndex, rect: Rect | None, interval: Interval | None, value: str | None = None, strategy: str = "greedy") -> DataFrame:
    """One row (n, v_sum, v_min, v_max) over a box. Partitions wholly inside answer from the manifest; the rim is scanned."""
    value = value or index.config.value or "x"
    plan = plan_range(index, rect, interval, strategy)
    inner, rim = [], {}
    stored = value == (index.config.value or "x")
    for layer in plan.layers():
        windows = plan.windows(layer)
        ids = [c.slice.slice_id for c in plan.chosen if c.slice.layer == layer]
        met = touching(index.manifest.where((F.col("layer") == layer) & F.col("slice_id").isin(ids)), rect, interval)
        inside = reduce(lambda p, q: p | q, [(F.col("t_min") >= a) & (F.col("t_max") < b) for a, b in windows])
        if rect is not None:
            inside = inside & (F.col("x_min") >= rect.x1) & (F.col("x_max") <= rect.x2) & (F.col("y_min") >= rect.y1) & (F.col("y_max") <= rect.y2)
        inside = inside & F.lit(stored)
        inner.append(met.where(inside).select(F.col("n_rows").alias("n"), "v_sum", "v_min", "v_max"))
        rim[layer] = met.where(~inside).collect()
    from .range_query import _claimed, read_parts

    for layer, parts in rim.items():
        rows = read_parts(index, layer, parts).where(overlaps("x", "y", "t", rect, interval))
        if len(plan.layers()) > 1:
            rows = rows.where(_claimed(plan.windows(layer)))
        v = F.col(value).cast("double")
        inner.append(rows.agg(F.count(F.lit(1)).alias("n"), F.sum(v).alias("v_sum"), F.min(v).alias("v_min"), F.max(v).alias("v_max")))
    if not inner:
        inner = [index.files([]).agg(F.count(F.lit(1)).alias("n"), *[F.lit(None).cast("double").alias(c) for c in ("v_sum", "v_min", "v_max")])]
    every = reduce(DataFrame.unionByName, inner)
    return every.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"), F.sum("v_sum").alias("v_sum"), F.min("v_min").alias("v_min"), F.max("v_max").alias("v_max"))


def agg_groups(points: DataFrame, by: list, aggs: list[Column], mode: str = "group") -> DataFrame:
    """Grouped aggregates of a range query's rows: group, rollup or cube."""
    return {"group": points.groupBy, "rollup": points.rollup, "cube": points.cube}[mode](*by).agg(*aggs)


def area_series(index: StIndex, rect: Rect, resolution: str, interval: Interval) -> DataFrame:
    """(slice_lo, n): records of an area in each calendar slice of the interval, zeros included."""
    rows = execute(index, plan_range(index, rect, interval, f"level:{resolution}"), rect, interval)
    unit = lambda c: F.date_trunc(resolution, c).cast("timestamp_ntz")
    counted = rows.groupBy(unit(F.col("t")).alias("slice_lo")).agg(F.count(F.lit(1)).alias("n"))
    from ..functions.types import ntz

    lo, hi = interval.half_open
    every = index.spark.range(1).select(F.explode(F.sequence(unit(ntz(lo)), unit(ntz(hi - 1)), F.expr(f"interval 1 {resolution}"))).alias("slice_lo"))
    return every.join(counted, "slice_lo", "left").select("slice_lo", F.coalesce("n", F.lit(0)).alias("n"))


def pixel_map(points: DataFrame, rect: Rect, width: int, height: int) -> DataFrame:
    """(px, py, n) of the points inside the rectangle on a width x height raster; the far edges belong to the last pixels."""
    inside = points.where(rect.contains())
    px = F.least(F.floor((F.col("x") - rect.x1) * width / (rect.x2 - rect.x1)), F.lit(width - 1)).cast("int")
    py = F.least(F.floor((F.col("y") - rect.y1) * height / (rect.y2 - rect.y1)), F.lit(height - 1)).cast("int")
    return inside.groupBy(px.alias("px"), py.alias("py")).agg(F.count(F.lit(1)).alias("n"))


def trajectory_steps(points: DataFrame, oid: str = "oid", id: str = "id") -> DataFrame:
    """Each point with its predecessor on the object's path: step2 (squared length) and wait_us."""
    by = Window.partitionBy(oid).orderBy("t", id)
    px, py = F.lag("x").over(by), F.lag("y").over(by)
    dx, dy = F.col("x") - px, F.col("y") - py
    return points.withColumns({"step2": dx * dx + dy * dy, "wait_us": t_us() - F.lag(t_us()).over(by)})


def trajectory_sessions(points: DataFrame, gap: str = "6 hours", oid: str = "oid") -> DataFrame:
    """(oid, begin, end, n): runs of an object's points with gaps under `gap`."""
    w = F.session_window("t", gap)
    return points.groupBy(oid, w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("begin"), F.max("t").alias("end")).drop("w")


def asof_last(points: DataFrame, probe: Column, target: Column, oid: str = "oid", id: str = "id") -> DataFrame:
    """For each row that meets `probe`, the latest earlier row of the same object that meets `target`: adds last_id, last_t."""
    by = Window.partitionBy(oid).orderBy("t", id).rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(target, F.struct(F.col(id).alias("i"), F.col("t").alias("t"))), ignorenulls=True).over(by)
    return points.withColumn("_seen", seen).where(probe).withColumns({"last_id": F.col("_seen.i"), "last_t": F.col("_seen.t")}).drop("_seen")


OPERATIONS: dict[str, Callable] = {}


def register_operation(name: str, fn: Callable) -> None:
    """Adds a developer's operation: fn(index, rect, interval, **kw) -> DataFrame."""
    OPERATIONS[name] = fn


register_operation("range", lambda index, rect, interval, **kw: index.filter_overlaps(rect, interval, **kw))
register_operation("join", lambda index, rect, interval, other, d, dt=None, **kw: index.join(other, d, dt, rect=rect, interval=interval, **kw))
register_operation("aggregate", lambda index, rect, interval, **kw: agg_range(index, rect, interval, **kw))
register_operation("map", lambda index, rect, interval, width=64, height=64: pixel_map(index.filter_overlaps(rect, interval), rect, width, height))


def run_request(index: StIndex, rect: Rect | None, interval: Interval | None, op: str = "range", **kw) -> tuple[DataFrame, dict]:
    """What a front end asks for: the result, and what the plan reads."""
    if op not in OPERATIONS:
        raise KeyError(op)
    return OPERATIONS[op](index, rect, interval, **kw), plan_range(index, rect, interval).stats()
