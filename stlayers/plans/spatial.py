"""Spatial bulk loading: tiles of one slice's sample. All loaders keep one contract.

Tiles are half-open, disjoint and cover the plane (those at the rim run to infinity), so that every point has exactly
one tile in any slice, whether or not the sample saw its neighbourhood.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shipping import ship_package

INF = float("inf")
TILE = "x_lo double, x_hi double, y_lo double, y_hi double"


def _cuts(values: np.ndarray, parts: int) -> list[float]:
    """Inner cut values at equal counts; equal cuts collapse."""
    if parts < 2 or not len(values):
        return []
    v = np.sort(values)
    at = [v[min(len(v) - 1, math.ceil(j * len(v) / parts))] for j in range(1, parts)]
    return sorted({float(c) for c in at if c > v[0]})


def _strips(cuts: list[float]) -> list[tuple[float, float]]:
    edges = [-INF, *cuts, INF]
    return list(zip(edges, edges[1:]))


def grid_tiles(x: np.ndarray, y: np.ndarray, cells: int) -> list[tuple]:
    g = max(1, math.ceil(math.sqrt(cells)))
    axes = []
    for v in (x, y):
        lo, hi = (v.min(), v.max()) if len(v) else (0.0, 0.0)
        axes.append([lo + j * (hi - lo) / g for j in range(1, g)] if hi > lo else [])
    return [(a, b, c, d) for a, b in _strips(axes[0]) for c, d in _strips(axes[1])]


def str_tiles(x: np.ndarray, y: np.ndarray, cells: int) -> list[tuple]:
    """Vertical strips of equal counts, each cut into tiles of equal counts."""
    s = max(1, math.ceil(math.sqrt(cells)))
    out = []
    for a, b in _strips(_cuts(x, s)):
        inside = (x >= a) & (x < b)
        out += [(a, b, c, d) for c, d in _strips(_cuts(y[inside], max(1, math.ceil(cells / s))))]
    return out


def kd_tiles(x: np.ndarray, y: np.ndarray, cells: int, side: tuple[float, float] = (0.0, 0.0)) -> list[tuple]:
    """Halving at the median value of the relatively longer axis until there are `cells` tiles or nothing to split; no tile
    gets narrower than `side`."""
    spread = [max(v.max() - v.min(), 1e-300) if len(v) else 1.0 for v in (x, y)]
    capacity = max(1, math.ceil(len(x) / max(1, cells)))
    out, stack = [], [((-INF, INF, -INF, INF), x, y)]
    while stack:
        tile, px, py = stack.pop()
        axes = sorted((0, 1), key=lambda k: -((px, py)[k].max() - (px, py)[k].min()) / spread[k]) if len(px) > capacity else []
        for k in axes:
            v = (px, py)[k]
            m = float(np.sort(v)[len(v) // 2])
            if m <= v.min():  # the lower half is one value: cut above it instead
                above = v[v > m]
                m = float(above.min()) if len(above) else None
            if m is not None and min(m - tile[2 * k], tile[2 * k + 1] - m) >= side[k]:
                low = v < m
                lo, hi = list(tile), list(tile)
                lo[2 * k + 1] = hi[2 * k] = m
                stack += [(tuple(hi), px[~low], py[~low]), (tuple(lo), px[low], py[low])]
                break
        else:
            out.append(tile)
    return out


def quad_tiles(x: np.ndarray, y: np.ndarray, cells: int, max_depth: int = 12) -> list[tuple]:
    """Quartering at midpoints while a quadrant holds more than its share. An axis without a midpoint is not cut; the
    sides of the whole are open."""
    if not len(x):
        return [(-INF, INF, -INF, INF)]
    capacity = max(1, math.ceil(len(x) / max(1, cells)))
    box = (float(x.min()), float(x.max()), float(y.min()), float(y.max()))

    def halves(lo: float, hi: float, v: np.ndarray):
        middle = (lo + hi) / 2
        return [(lo, middle, v < middle), (middle, hi, v >= middle)] if lo < middle < hi else [(lo, hi, np.ones(len(v), dtype=bool))]

    out, stack = [], [(box, x, y, 0)]
    while stack:
        (a, b, c, d), px, py, depth = stack.pop()
        parts = [(*h, *v) for h in halves(a, b, px) for v in halves(c, d, py)]
        if len(px) <= capacity or depth >= max_depth or len(parts) == 1:
            out.append(tuple(side if value == box[i] else value for i, (value, side) in enumerate(zip((a, b, c, d), (-INF, INF, -INF, INF)))))
            continue
        for lo_x, hi_x, in_x, lo_y, hi_y, in_y in parts:
            inside = in_x & in_y
            stack.append(((lo_x, hi_x, lo_y, hi_y), px[inside], py[inside], depth + 1))
    return out


def tiles(x: np.ndarray, y: np.ndarray, cells: int, method: str, max_depth: int = 12, side: tuple[float, float] = (0.0, 0.0)) -> list[tuple]:
    """The tiles of one slice. With a side, none is narrower: kd cuts where it may, the others get fewer cells until all fit."""
    if method == "kd" and cells > 1 and len(x):
        return kd_tiles(x, y, cells, side)
    if max(side) > 0 and cells > 1:
        found = tiles(x, y, cells, method, max_depth)
        return found if all(b - a >= side[0] and d - c >= side[1] for a, b, c, d in found) else tiles(x, y, cells // 2, method, max_depth, side)
    if method == "none" or cells <= 1 or not len(x):
        return [(-INF, INF, -INF, INF)]
    return {"grid": grid_tiles, "str": str_tiles, "kd": kd_tiles}[method](x, y, cells) if method != "quad" else quad_tiles(x, y, cells, max_depth)


def bulk_load(sample: DataFrame, method: str, block: float, max_depth: int = 12, side=None) -> DataFrame:
    """(slice_id, cell_id, tile) from a sample (slice_id, x, y, w); a slice gets as many cells as its weight fills blocks.

    Slices are loaded by as many tasks; a slice's sample is bounded by the sample's cap. side, where given, tells for a
    slice_id how narrow its tiles may get in x and y.
    """
    ship_package(sample.sparkSession)

    def load(key, pdf):
        cells = max(1, math.ceil(pdf["w"].sum() / block))
        found = tiles(pdf["x"].to_numpy(), pdf["y"].to_numpy(), cells, method, max_depth, side(int(key[0])) if side else (0.0, 0.0))
        return pd.DataFrame([(key[0], i, *map(float, t)) for i, t in enumerate(found)], columns=["slice_id", "cell_id", "x_lo", "x_hi", "y_lo", "y_hi"])

    return sample.groupBy("slice_id").applyInPandas(load, f"slice_id long, cell_id int, {TILE}")


def assign_cells(df: DataFrame, cells: DataFrame, broadcast_rows: int = 500_000, bounds: bool = False) -> DataFrame:
    """df (slice_id, x, y, ...) with the cell_id of each point, and its tile's bounds if asked for; slices without tiles have
    the one cell 0.

    A slice's tiles are hung into a coarse board over its inner cuts, so a point meets a few tiles only, by an
    equi-join on (slice, board square). The tile table is broadcast up to a checked number of rows.
    """
    inner = lambda c: F.when(F.abs(c) != INF, F.col(c))
    ends = cells.groupBy("slice_id").agg(
        F.count(F.lit(1)).alias("m"),
        F.least(F.min(inner("x_lo")), F.min(inner("x_hi"))).alias("x0"), F.greatest(F.max(inner("x_lo")), F.max(inner("x_hi"))).alias("x1"),
        F.least(F.min(inner("y_lo")), F.min(inner("y_hi"))).alias("y0"), F.greatest(F.max(inner("y_lo")), F.max(inner("y_hi"))).alias("y1"))
    g = F.least(F.lit(256), F.ceil(F.sqrt("m")).cast("int"))
    board = ends.select(
        "slice_id", g.alias("g"), F.coalesce("x0", F.lit(0.0)).alias("x0"), F.coalesce("y0", F.lit(0.0)).alias("y0"),
        F.greatest((F.col("x1") - F.col("x0")) / g, F.lit(0.0)).alias("dx"), F.greatest((F.col("y1") - F.col("y0")) / g, F.lit(0.0)).alias("dy"))
    board = board.withColumns({c: F.when(F.col(c) > 0, F.col(c)).otherwise(1.0) for c in ("dx", "dy")})
    square = lambda v, o, d: F.least(F.greatest(F.floor((v - F.col(o)) / F.col(d)), F.lit(0).cast("long")), F.col("g").cast("long") - 1)
    clamp = lambda c: F.greatest(F.lit(-1e300), F.least(F.lit(1e300), F.col(c)))
    hung = cells.join(board, "slice_id").withColumn("gx", F.explode(F.sequence(square(clamp("x_lo"), "x0", "dx"), square(clamp("x_hi"), "x0", "dx")))).withColumn(
        "gy", F.explode(F.sequence(square(clamp("y_lo"), "y0", "dy"), square(clamp("y_hi"), "y0", "dy"))))
    hung = hung.select("slice_id", "gx", "gy", "cell_id", "x_lo", "x_hi", "y_lo", "y_hi")
    small = hung.limit(broadcast_rows + 1).count() <= broadcast_rows
    send = F.broadcast if small else (lambda d: d)
    placed = df.join(send(board.withColumnRenamed("slice_id", "_s")), F.col("slice_id") == F.col("_s"), "left")
    placed = placed.withColumn("_gx", square(F.col("x"), "x0", "dx")).withColumn("_gy", square(F.col("y"), "y0", "dy"))
    t = hung.select(F.col("slice_id").alias("_t"), "gx", "gy", F.col("cell_id").alias("_c"), "x_lo", "x_hi", "y_lo", "y_hi")
    inside = (F.col("x") >= F.col("x_lo")) & (F.col("x") < F.col("x_hi")) & (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi"))
    met = placed.join(send(t), (F.col("slice_id") == F.col("_t")) & (F.col("_gx") == F.col("gx")) & (F.col("_gy") == F.col("gy")) & inside, "left")
    ends = [F.coalesce(k, F.lit(-INF if k.endswith("lo") else INF)).alias(k) for k in ("x_lo", "x_hi", "y_lo", "y_hi")] if bounds else []
    return met.select(*df.columns, F.coalesce("_c", F.lit(0)).alias("cell_id"), *ends)
