"""Rectangles, intervals and box queries: small immutable values that turn into predicates."""

from __future__ import annotations

from dataclasses import dataclass, replace
from datetime import datetime, timedelta

from pyspark.sql import Column
from pyspark.sql import functions as F

EPOCH = datetime(1970, 1, 1)
MICROS = {"second": 1_000_000, "minute": 60_000_000, "hour": 3_600_000_000, "day": 86_400_000_000, "week": 604_800_000_000}


def micros(t: datetime | str | int) -> int:
    """Microseconds since 1970 of a zone-less time; numbers are taken as such."""
    if isinstance(t, int):
        return t
    t = datetime.fromisoformat(t) if isinstance(t, str) else t
    return (t - EPOCH) // timedelta(microseconds=1)


def moment(us: int) -> datetime:
    return EPOCH + timedelta(microseconds=int(us))


def ntz(us: int) -> Column:
    """A zone-less timestamp literal."""
    return F.lit(moment(us).strftime("%Y-%m-%d %H:%M:%S.%f")).cast("timestamp_ntz")


def t_us(t: Column | str = "t") -> Column:
    """Microseconds since 1970 of a timestamp_ntz column."""
    name = t if isinstance(t, Column) else F.col(t)
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), name)


@dataclass(frozen=True)
class Rect:
    """A closed rectangle by two corners, in any order."""

    x1: float
    y1: float
    x2: float
    y2: float

    def __post_init__(self):
        a, b, c, d = min(self.x1, self.x2), min(self.y1, self.y2), max(self.x1, self.x2), max(self.y1, self.y2)
        for k, v in zip(("x1", "y1", "x2", "y2"), (a, b, c, d)):
            object.__setattr__(self, k, float(v))

    def grown(self, d: float) -> "Rect":
        return Rect(self.x1 - d, self.y1 - d, self.x2 + d, self.y2 + d)

    def contains(self, x: Column | str = "x", y: Column | str = "y") -> Column:
        x, y = (F.col(c) if isinstance(c, str) else c for c in (x, y))
        return (x >= self.x1) & (x <= self.x2) & (y >= self.y1) & (y <= self.y2)

    def meets(self, x1: str, y1: str, x2: str, y2: str) -> Column:
        """Overlap with a rectangle held in four columns."""
        return (F.col(x2) >= self.x1) & (F.col(x1) <= self.x2) & (F.col(y2) >= self.y1) & (F.col(y1) <= self.y2)


@dataclass(frozen=True)
class Interval:
    """A time interval; bounds says which ends belong to it."""

    t1: int
    t2: int
    bounds: str = "[)"

    def __post_init__(self):
        if self.bounds not in ("[)", "[]", "()"):
            raise ValueError(f"unknown bounds {self.bounds!r}")
        object.__setattr__(self, "t1", micros(self.t1))
        object.__setattr__(self, "t2", micros(self.t2))
        if self.t2 < self.t1:
            raise ValueError("an interval must not end before it begins")

    @property
    def half_open(self) -> tuple[int, int]:
        """The same instants as [lo, hi) in whole microseconds."""
        return self.t1 + (self.bounds == "()"), self.t2 + (self.bounds == "[]")

    def grown(self, dt: int) -> "Interval":
        return replace(self, t1=self.t1 - dt, t2=self.t2 + dt)

    def contains(self, t: Column | str = "t") -> Column:
        t = F.col(t) if isinstance(t, str) else t
        low = t > ntz(self.t1) if self.bounds == "()" else t >= ntz(self.t1)
        return low & (t <= ntz(self.t2) if self.bounds == "[]" else t < ntz(self.t2))

    def meets(self, a: str, b: str) -> Column:
        """Overlap with a closed interval held in two columns."""
        t1, t2 = F.col(a), F.col(b)
        low = t2 > ntz(self.t1) if self.bounds == "()" else t2 >= ntz(self.t1)
        return low & (t1 <= ntz(self.t2) if self.bounds == "[]" else t1 < ntz(self.t2))


def overlaps(x, y, t, rect: Rect | None, interval: Interval | None) -> Column:
    """A space-time point lies in the rectangle and in the interval; None leaves an axis free."""
    tests = ([rect.contains(x, y)] if rect else []) + ([interval.contains(t)] if interval else [])
    out = F.lit(True)
    for test in tests:
        out = out & test
    return out


def last(period: str, anchor: datetime | int) -> Interval:
    """The period before an anchor, closed at it: last('3 months', t)."""
    n, unit = period.split()
    unit = unit.rstrip("s")
    end = moment(micros(anchor))
    if unit in ("month", "year"):
        months = int(n) * (12 if unit == "year" else 1)
        total = end.year * 12 + end.month - 1 - months
        year, month = divmod(total, 12)
        days = [31, 29 if year % 4 == 0 and (year % 100 or year % 400 == 0) else 28, 31, 30, 31, 30, 31, 31, 30, 31, 30, 31]
        begin = end.replace(year=year, month=month + 1, day=min(end.day, days[month]))
    else:
        begin = end - timedelta(microseconds=int(n) * MICROS[unit])
    return Interval(micros(begin), micros(end), "[]")
