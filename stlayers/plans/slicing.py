"""Temporal slices: calendar units, equal spans, or equal sizes. A slice is [lo, hi) in microseconds."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.types import micros, moment, t_us

FAR = 1 << 61


@dataclass(frozen=True)
class Slice:
    layer: str
    slice_id: int
    lo: int
    hi: int
    n_hat: float = 0.0


def calendar_id(unit: str, t: Column | str = "t") -> Column:
    """The slice of a calendar layer that an instant lies in: days from 1970 to the first day of its unit."""
    start = F.date_trunc(unit, F.col(t) if isinstance(t, str) else t)
    return F.unix_date(F.to_date(start)).cast("long")


def calendar_span(unit: str, slice_id: int) -> tuple[int, int]:
    from datetime import timedelta

    lo = moment(0) + timedelta(days=int(slice_id))
    if unit == "year":
        hi = lo.replace(year=lo.year + 1)
    elif unit == "month":
        hi = lo.replace(year=lo.year + lo.month // 12, month=lo.month % 12 + 1)
    else:
        hi = lo + timedelta(days={"day": 1, "week": 7}[unit])
    return micros(lo), micros(hi)


def retained_from(unit: str, slices: list[Slice] | None, before: int) -> int:
    """Where a layer begins once its slices that end by `before` are gone; -FAR where none ends by then."""
    if slices is not None:
        return max((s.hi for s in slices if s.hi <= before), default=-FAR)
    from datetime import timedelta

    day = moment(before).replace(hour=0, minute=0, second=0, microsecond=0)
    if unit == "week":
        return micros(day - timedelta(days=day.weekday()))
    return micros(day.replace(day=1 if unit in ("month", "year") else day.day, month=1 if unit == "year" else day.month))


def slice_by_time(histogram: DataFrame, every: str | None = None, n_slices: int | None = None) -> list[Slice]:
    """Equal spans: a calendar unit, or n equal parts from the first to the last instant (whose rims are open)."""
    if every:
        rows = histogram.groupBy(calendar_id(every).alias("s")).agg(F.sum("n_hat").alias("n")).orderBy("s").collect()
        return [Slice(every, r["s"], *calendar_span(every, r["s"]), r["n"]) for r in rows]
    ends = histogram.agg(F.min(t_us()).alias("a"), F.max(t_us()).alias("b")).first()
    if ends["a"] is None:
        return []
    step = max(1, -(-(ends["b"] - ends["a"] + 1) // n_slices))
    rows = histogram.groupBy(F.floor((t_us() - F.lit(ends["a"])) / step).cast("long").alias("s")).agg(F.sum("n_hat").alias("n")).collect()
    sizes = {r["s"]: r["n"] for r in rows}
    last = n_slices - 1
    return [Slice(f"span{n_slices}", i, -FAR if i == 0 else ends["a"] + i * step, FAR if i == last else ends["a"] + (i + 1) * step, sizes.get(i, 0.0))
            for i in range(n_slices)]


def slice_by_data(histogram: DataFrame, n_slices: int, layer: str = "data") -> list[Slice]:
    """Equal sizes: cut before the first instant whose running weight passes the next share; instants are never split.

    The histogram comes to the driver in a bounded form: beyond two million instants cuts fall between equal spans of time.
    """
    from .sampling import bounded_histogram

    rows = bounded_histogram(histogram).select(t_us().alias("t"), "n_hat").orderBy("t").collect()
    if not rows:
        return [Slice(layer, 0, -FAR, FAR)]
    t = np.array([r["t"] for r in rows])
    w = np.array([r["n_hat"] for r in rows])
    run = np.cumsum(w)
    cuts = []
    for j in range(1, n_slices):
        at = int(np.searchsorted(run, j * run[-1] / n_slices, side="right"))
        if 0 < at < len(t):
            cuts.append(int(t[at]))
    cuts = sorted(set(cuts))
    edges = [-FAR, *cuts, FAR]
    return [Slice(layer, i, a, b, float(w[(t >= a) & (t < b)].sum())) for i, (a, b) in enumerate(zip(edges, edges[1:]))]


def merge_slices(slices: list[Slice], fanout: int, layer: str) -> list[Slice]:
    """Each `fanout` consecutive slices become one of the layer above."""
    out = []
    for i in range(0, len(slices), fanout):
        part = slices[i : i + fanout]
        out.append(Slice(layer, i // fanout, part[0].lo, part[-1].hi, sum(s.n_hat for s in part)))
    return out


def slice_id_of(slices: list[Slice], t: Column | str = "t") -> Column:
    """The slice of an instant among disjoint slices in order, by their cuts."""
    cuts = [s.lo for s in slices[1:]]
    us = t_us(t)
    if not cuts:
        return F.lit(slices[0].slice_id if slices else 0).cast("long")
    # A binary search: how many cuts are at or before the instant, in falling powers of two. get() is null beyond the last.
    listed = F.expr(f"array({', '.join(f'{c}L' for c in cuts)})")
    steps = F.expr(f"array({', '.join(str(1 << k) for k in reversed(range(len(cuts).bit_length())))})")
    found = F.transform(F.array(us), lambda u: F.aggregate(steps, F.lit(0), lambda at, s: F.when(F.get(listed, at + s - 1) <= u, at + s).otherwise(at)))
    return F.get(found, F.lit(0)).cast("long")
