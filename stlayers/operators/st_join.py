"""Spatio-temporal joins: pairs within distance d and time dt.

Hash step: one side is copied to every bucket that its neighbourhood meets, the other goes to the one bucket that holds
it. So a pair meets in exactly one bucket and needs no duplicate removal. Buckets are squares of a fixed side and spans of
time, or the cells of the right side's index, which follow its density. Join step: an equi-join on the bucket with the exact
test (native; AQE may split hot buckets), or a plane sweep per bucket.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.shipping import ship_package
from ..functions.types import Interval, Rect, overlaps, t_us

DAY = 86_400_000_000
WINDOW = 1 << 21


def widths(d: float, dt: int | None, wx: float | None = None, wt: int | None = None, times: int = 4) -> tuple[float, int | None]:
    """Bucket sides: four times the reach (more for a sweep, which needs no small buckets), or a fixed side where the reach
    is zero."""
    wx = wx or (float(times) * d if d > 0 else 1.0)
    wt = None if dt is None else wt or (times * dt if dt > 0 else DAY)
    if wx < d or (wt is not None and wt < dt):
        raise ValueError("buckets must not be narrower than the reach")
    return wx, wt


def theta(d: float, dt: int | None, a: str = "r_", b: str = "s_") -> Column:
    dx, dy = F.col(f"{a}x") - F.col(f"{b}x"), F.col(f"{a}y") - F.col(f"{b}y")
    near = dx * dx + dy * dy <= d * d
    return near if dt is None else near & (F.abs(F.col(f"{a}us") - F.col(f"{b}us")) <= dt)


def _floor(v: Column, w) -> Column:
    return F.floor(v / w)


def _prefixed(df: DataFrame, p: str) -> DataFrame:
    return df.select(*[F.col(f"`{c}`").alias(f"{p}{c}") for c in df.columns], t_us(F.col("t")).alias(f"{p}us"))


def spread(df: DataFrame, p: str, d: float, dt: int | None, wx: float, wt: int | None) -> DataFrame:
    """df (columns prefixed p) once for each bucket (bx, by, bt) that its neighbourhood meets."""
    def span(c):
        eps = F.greatest(F.abs(F.col(c)), F.lit(max(1.0, d))) * 1e-9  # x - d and x + d may round inwards
        return F.sequence(_floor(F.col(c) - d - eps, wx), _floor(F.col(c) + d + eps, wx))

    out = df.withColumn("bx", F.explode(span(f"{p}x"))).withColumn("by", F.explode(span(f"{p}y")))
    if wt is None:
        return out.withColumn("bt", F.lit(0).cast("long"))
    return out.withColumn("bt", F.explode(F.sequence(_floor(F.col(f"{p}us") - dt, wt), _floor(F.col(f"{p}us") + dt, wt))))


def place(df: DataFrame, p: str, wx: float, wt: int | None) -> DataFrame:
    """df (columns prefixed p) with the one bucket that holds it."""
    bt = F.lit(0).cast("long") if wt is None else _floor(F.col(f"{p}us"), wt)
    return df.withColumns({"bx": _floor(F.col(f"{p}x"), wx), "by": _floor(F.col(f"{p}y"), wx), "bt": bt})


def hash_left(r: DataFrame, d: float, dt: int | None, wx: float, wt: int | None) -> DataFrame:
    return spread(r, "r_", d, dt, wx, wt)


def hash_right(s: DataFrame, wx: float, wt: int | None) -> DataFrame:
    return place(s, "s_", wx, wt)


def sweep(left: pd.DataFrame, right: pd.DataFrame, d: float, dt: int | None, axes: tuple[str, ...] = ("x", "y")) -> tuple[np.ndarray, np.ndarray]:
    """Positions of matching rows: both sides in order of the first axis, a window of width d over the right one.

    Further axes are tested on what the window holds; the time test, on whole numbers, comes first.
    """
    lo = np.argsort(left[f"r_{axes[0]}"].to_numpy(), kind="stable")
    ro = np.argsort(right[f"s_{axes[0]}"].to_numpy(), kind="stable")
    lv = [left[f"r_{a}"].to_numpy()[lo] for a in axes]
    rv = [right[f"s_{a}"].to_numpy()[ro] for a in axes]
    lt, rt = (left["r_us"].to_numpy()[lo], right["s_us"].to_numpy()[ro]) if dt is not None else (None, None)
    slack = 1e-9 * max(1.0, d, float(np.abs(lv[0]).max(initial=0.0)))
    begin = np.searchsorted(rv[0], lv[0] - d - slack, side="left")
    many = np.searchsorted(rv[0], lv[0] + d + slack, side="right") - begin
    run = np.cumsum(many)
    out_l, out_r, at = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)], 0
    while at < len(lo):  # windows of consecutive rows, opened out together as far as WINDOW pairs
        to = max(at + 1, int(np.searchsorted(run, (run[at - 1] if at else 0) + WINDOW, side="right")))
        n = many[at:to]
        i = np.repeat(np.arange(at, to), n)
        j = np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begin[at:to], n)
        if dt is not None:
            near = np.abs(rt[j] - lt[i]) <= dt
            i, j = i[near], j[near]
        d2 = sum((a[i] - b[j]) * (a[i] - b[j]) for a, b in zip(lv, rv))
        near = d2 <= d * d
        out_l.append(lo[i[near]])
        out_r.append(ro[j[near]])
        at = to
    return np.concatenate(out_l), np.concatenate(out_r)


def _split_hot(left: DataFrame, right: DataFrame, cap: int) -> tuple[DataFrame, DataFrame]:
    """Columns ls and rs for both: a bucket with more than `cap` rows of a side is cut into parts of that side, every part of
    one side meeting every part of the other."""
    key = ["bx", "by", "bt"]
    sizes = [df.groupBy(*key).agg(F.ceil(F.count(F.lit(1)) / cap).cast("int").alias(name)) for df, name in ((left, "lp"), (right, "rp"))]
    hot = sizes[0].join(sizes[1], key).where("lp > 1 or rp > 1")
    own = lambda df, p, parts: F.pmod(F.xxhash64(*[c for c in df.columns if c.startswith(p)]), F.coalesce(F.col(parts), F.lit(1))).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.coalesce(F.col(parts), F.lit(1)) - 1))
    l = left.join(hot, key, "left").withColumn("ls", own(left, "r_", "lp")).withColumn("rs", every("rp"))  # noqa: E741
    r = right.join(hot, key, "left").withColumn("rs", own(right, "s_", "rp")).withColumn("ls", every("lp"))
    return l.drop("lp", "rp"), r.drop("lp", "rp")


def st_join(r: DataFrame, s: DataFrame, d: float, dt: int | None = None, rect: Rect | None = None, interval: Interval | None = None, local: str = "native",
            how: str = "inner", key: list[str] | None = None, window_on: str = "both", wx: float | None = None, wt: int | None = None,
            where: Column | None = None, cap: int = 50_000, replicate: str = "left") -> DataFrame:
    """Pairs (r_*, s_*) with distance <= d and time difference <= dt microseconds (None: no bound).

    rect and interval bind both sides, or only the one named by window_on; then the other is cut to the window's
    neighbourhood. where is a further test on r_* and s_*. how: inner, left, semi or anti; the last two return rows
    of r and need `key`, the columns that name them. replicate: the side that is copied, left or right; auto counts both
    and copies the smaller one.
    """
    def side(df, which):
        if window_on in ("both", which):
            return df.where(overlaps("x", "y", "t", rect, interval))
        return df.where(overlaps("x", "y", "t", rect.grown(d) if rect else None, interval.grown(dt) if interval and dt is not None else None))

    if how not in ("inner", "left", "semi", "anti"):
        raise ValueError(f"unknown join {how!r}")
    inner_left = side(r, "left")
    a, b = _prefixed(inner_left, "r_"), _prefixed(side(s, "right"), "s_")
    w, v = widths(d, dt, wx, wt, 16 if local == "sweep" else 4)
    if replicate == "auto":
        replicate = "left" if a.count() <= b.count() else "right"
    if replicate not in ("left", "right"):
        raise ValueError(f"unknown side {replicate!r}")
    left, right = (hash_left(a, d, dt, w, v), hash_right(b, w, v)) if replicate == "left" else (place(a, "r_", w, v), spread(b, "s_", d, dt, w, v))
    columns = [c for c in a.columns if c != "r_us"] + [c for c in b.columns if c != "s_us"]
    if local == "native":
        pairs = left.join(right, ["bx", "by", "bt"]).where(theta(d, dt))
    elif local == "sweep":
        ship_package(r.sparkSession)
        left, right = _split_hot(left, right, cap)
        kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in [*a.schema.fields, *b.schema.fields])
        names = [*a.columns, *b.columns]

        def run(x, y):
            i, j = sweep(x, y, d, dt)
            return pd.concat([x.iloc[i][a_names].reset_index(drop=True), y.iloc[j][b_names].reset_index(drop=True)], axis=1)[names]

        a_names, b_names = list(a.columns), list(b.columns)
        grouped = [df.groupBy("bx", "by", "bt", "ls", "rs") for df in (left, right)]
        pairs = grouped[0].cogroup(grouped[1]).applyInPandas(run, kinds)
    else:
        raise ValueError(f"unknown local join {local!r}")
    if where is not None:
        pairs = pairs.where(where)
    pairs = pairs.select(*columns)
    if how == "inner":
        return pairs
    if not key:
        raise ValueError(f"{how} joins need the key of the left side")
    if how == "left":
        only_s = [c for c in columns if c.startswith("s_")]
        match = pairs.select(*[F.col(f"r_{k}").alias(f"_k_{k}") for k in key], *only_s)
        base = inner_left.select(*[F.col(c).alias(f"r_{c}") for c in inner_left.columns])
        on = [F.col(f"r_{k}") == F.col(f"_k_{k}") for k in key]
        return base.join(match, on, "left").select(*columns)
    found = pairs.select(*[F.col(f"r_{k}").alias(k) for k in key]).distinct()
    return inner_left.join(found, key, "left_semi" if how == "semi" else "left_anti")


def st_self_join(df: DataFrame, d: float, dt: int | None = None, id: str = "id", **kw) -> DataFrame:
    """Each close pair once: the lesser id on the left."""
    return st_join(df, df, d, dt, where=F.col(f"r_{id}") < F.col(f"s_{id}"), **kw)


def indexed_join(r_index, s_index, d: float, dt: int | None, rect: Rect | None = None, interval: Interval | None = None, strategy: str = "greedy",
                 buckets: str = "grid", replicate: str = "auto", **kw) -> DataFrame:
    """The join of two indexed datasets: each side reads only the partitions that meet its window.

    buckets: grid (squares and spans of fixed side) or index (the cells of the right side's finest layer). replicate: left,
    right or auto, which copies the side of which the manifests list fewer rows; cells of the index leave only the left.
    """
    from .range_query import execute, plan_range

    window_on = kw.get("window_on", "both")
    sides, rows = {}, {}
    for name, index in (("left", r_index), ("right", s_index)):
        bound = window_on in ("both", name)
        window = (rect if bound or rect is None else rect.grown(d),
                  interval if bound or interval is None else (interval.grown(dt) if interval and dt is not None else None))
        plan = plan_range(index, *window, strategy)
        rows[name] = plan.stats()["rows"]
        sides[name] = (index, plan, window)
    if replicate == "auto":
        replicate = "left" if rows["left"] <= rows["right"] or buckets == "index" else "right"
    left = execute(sides["left"][0], sides["left"][1], *sides["left"][2])
    if buckets == "index":
        if replicate != "left":
            raise ValueError("buckets of the right side's index copy the left side")
        return index_bucket_join(left, s_index, d, dt, *sides["right"][2], window=(rect, interval) if window_on in ("both", "left") else (None, None), where=kw.get("where"))
    if buckets != "grid":
        raise ValueError(f"unknown buckets {buckets!r}")
    right = execute(sides["right"][0], sides["right"][1], *sides["right"][2])
    return st_join(left, right, d, dt, rect, interval, replicate=replicate, **kw)


def index_bucket_join(r: DataFrame, s_index, d: float, dt: int | None, rect: Rect | None = None, interval: Interval | None = None,
                      window: tuple = (None, None), where: Column | None = None, broadcast_cells: int = 500_000) -> DataFrame:
    """Pairs (r_*, s_*) of r with the indexed s inside rect and interval, the buckets being the cells of s's finest layer.

    A cell holds about a block of s wherever s is dense, so buckets are balanced without salting. s comes with its bucket
    as its partition; each row of r goes to the slices within dt, and in them to the cells within d. window binds r.
    """
    from .range_query import range_query_pruned

    if dt is None:
        raise ValueError("buckets of an index need a bound on time")
    layer = s_index.holder(-(1 << 61) if interval is None else interval.half_open[0])
    b = _prefixed(range_query_pruned(s_index, rect, interval, layer, keep=True), "s_")
    a = _prefixed(r.where(overlaps("x", "y", "t", *window)), "r_")
    slices = s_index.slices.get(layer)
    moment = lambda us: F.timestamp_micros(F.col("r_us") + us).cast("timestamp_ntz")
    if slices is not None:
        cuts = F.array(*[F.lit(x.lo) for x in slices[1:]]).cast("array<bigint>")
        at = lambda us: F.size(F.filter(cuts, lambda c: c <= F.col("r_us") + us)).cast("long")
        near = F.sequence(at(-dt), at(dt))
    else:
        first, last = (F.to_date(F.date_trunc(layer, moment(us))) for us in (-dt, dt))
        near = F.transform(F.sequence(first, last, F.expr(f"interval 1 {layer}")), lambda x: F.unix_date(x).cast("long"))
    tiles = s_index.cells(layer).select("slice_id", "cell_id", "x_lo", "x_hi", "y_lo", "y_hi")
    listed = s_index.manifest.where(F.col("layer") == layer).select("slice_id").distinct()
    bare = listed.join(tiles.select("slice_id").distinct(), "slice_id", "left_anti").select(
        "slice_id", F.lit(0).alias("cell_id"), *[F.lit(v).alias(c) for c, v in (("x_lo", -math.inf), ("x_hi", math.inf), ("y_lo", -math.inf), ("y_hi", math.inf))])
    tiles = tiles.union(bare)  # slices that came after the build have one cell
    few = tiles.limit(broadcast_cells + 1).count() <= broadcast_cells
    eps = lambda c: F.greatest(F.abs(F.col(c)), F.lit(max(1.0, d))) * 1e-9
    inside = ((F.col("r_x") + d + eps("r_x") >= F.col("x_lo")) & (F.col("r_x") - d - eps("r_x") < F.col("x_hi"))
              & (F.col("r_y") + d + eps("r_y") >= F.col("y_lo")) & (F.col("r_y") - d - eps("r_y") < F.col("y_hi")))
    left = a.withColumn("slice_id", F.explode(near)).join(F.broadcast(tiles) if few else tiles, "slice_id").where(inside)
    left = left.select(*a.columns, F.col("slice_id").alias("s_slice_id"), F.col("cell_id").alias("s_cell_id"))
    pairs = left.join(b, ["s_slice_id", "s_cell_id"]).where(theta(d, dt))
    pairs = pairs.where(where) if where is not None else pairs
    return pairs.drop("r_us", "s_us", "s_slice_id", "s_cell_id", "s_batch")


def replication(r: DataFrame, d: float, dt: int | None, wx: float | None = None, wt: int | None = None) -> float:
    """Rows after the hash step for each row of the left side."""
    w, v = widths(d, dt, wx, wt)
    n = r.count()
    return hash_left(_prefixed(r, "r_"), d, dt, w, v).count() / n if n else math.nan


def brute_join(r: DataFrame, s: DataFrame, d: float, dt: int | None = None, rect=None, interval=None) -> DataFrame:
    """Baseline: every pair is tested."""
    a, b = (_prefixed(df.where(overlaps("x", "y", "t", rect, interval)), p) for df, p in ((r, "r_"), (s, "s_")))
    return a.join(b, theta(d, dt)).drop("r_us", "s_us")


def dup_join(r: DataFrame, s: DataFrame, d: float, dt: int, rect=None, interval=None) -> DataFrame:
    """Baseline: both sides copied by half the reach, so that pairs meet in several buckets and need `distinct`."""
    a, b = (_prefixed(df.where(overlaps("x", "y", "t", rect, interval)), p) for df, p in ((r, "r_"), (s, "s_")))
    w, v = widths(d, dt)
    right = b.select(*[F.col(c).alias("r_" + c[2:]) for c in b.columns])
    right = hash_left(right, d / 2, -(-dt // 2), w, v).select(*[F.col("r_" + c[2:]).alias(c) for c in b.columns], "bx", "by", "bt")
    return hash_left(a, d / 2, -(-dt // 2), w, v).join(right, ["bx", "by", "bt"]).where(theta(d, dt)).drop("bx", "by", "bt", "r_us", "s_us").distinct()


def st_join_boxes(a: DataFrame, b: DataFrame, w: float, wt: int) -> DataFrame:
    """Pairs (r_*, s_*) of overlapping space-time boxes (x1..y2, t1, t2): both sides are copied, and a pair counts only in
    the bucket of the low corner of its intersection."""
    def spread(df, p):
        us = lambda c: t_us(F.col(c))
        out = df.select(*[F.col(c).alias(p + c) for c in df.columns], us("t1").alias(f"{p}u1"), us("t2").alias(f"{p}u2"))
        for axis, lo, hi, width in (("bx", "x1", "x2", w), ("by", "y1", "y2", w), ("bt", "u1", "u2", wt)):
            out = out.withColumn(axis, F.explode(F.sequence(_floor(F.col(p + lo), width), _floor(F.col(p + hi), width))))
        return out

    meets = F.lit(True)
    for lo, hi in (("x1", "x2"), ("y1", "y2"), ("u1", "u2")):
        meets = meets & (F.col(f"r_{lo}") <= F.col(f"s_{hi}")) & (F.col(f"s_{lo}") <= F.col(f"r_{hi}"))
    corner = F.lit(True)
    for axis, lo, width in (("bx", "x1", w), ("by", "y1", w), ("bt", "u1", wt)):
        corner = corner & (F.col(axis) == _floor(F.greatest(f"r_{lo}", f"s_{lo}"), width))
    pairs = spread(a, "r_").join(spread(b, "s_"), ["bx", "by", "bt"]).where(meets & corner)
    return pairs.drop("bx", "by", "bt", "r_u1", "r_u2", "s_u1", "s_u2")
