"""Streams: index maintenance, windowed counts, standing queries."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shipping import ship_package
from ..functions.types import Rect, t_us
from ..operators.index import StIndex, append_batch


def stream_into(index: StIndex, stream: DataFrame, checkpoint: str, first: int = 1):
    """Appends each micro-batch under its own number, so that a batch run again replaces itself. Late rows are kept."""
    def fold(df: DataFrame, number: int) -> None:
        if df.limit(1).count():
            append_batch(index, df, first + number)

    return stream.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def with_event_time(stream: DataFrame, column: str = "t") -> DataFrame:
    """Watermarks need a TIMESTAMP: the zone-less column is read in the session's zone (UTC)."""
    return stream.withColumn("event_time", F.col(column).cast("timestamp"))


def dedup_stream(stream: DataFrame, id: str = "id", delay: str = "1 hour") -> DataFrame:
    return with_event_time(stream).withWatermark("event_time", delay).dropDuplicatesWithinWatermark([id])


def tumbling_counts(stream: DataFrame, size: str = "1 day", delay: str = "1 hour", by: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """(window start, by, n); in append mode once the watermark has passed the window. Works on batches as well."""
    timed = with_event_time(stream)
    timed = timed.withWatermark("event_time", delay) if stream.isStreaming else timed
    return timed.groupBy(F.window("event_time", size).alias("w"), *by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *by, "n")


def sliding_counts(stream: DataFrame, size: str = "1 day", step: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    timed = with_event_time(stream)
    timed = timed.withWatermark("event_time", delay) if stream.isStreaming else timed
    return timed.groupBy(F.window("event_time", size, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def session_counts(stream: DataFrame, gap: str = "6 hours", delay: str = "1 hour", oid: str = "oid") -> DataFrame:
    timed = with_event_time(stream)
    timed = timed.withWatermark("event_time", delay) if stream.isStreaming else timed
    return timed.groupBy(F.session_window("event_time", gap).alias("w"), oid).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), oid, "n")


def standing_ranges(stream: DataFrame, queries: DataFrame, limit: int = 100_000, square: float | None = None) -> DataFrame:
    """A stream against a table of standing rectangles (query_id, x1, y1, x2, y2).

    Up to `limit` of them are sent to the executors. More are hung into squares of the mean side (or `square`), of which a
    point meets its own, by an equi-join.
    """
    x, y = F.col("x"), F.col("y")
    on = (x >= F.col("x1")) & (x <= F.col("x2")) & (y >= F.col("y1")) & (y <= F.col("y2"))
    if queries.limit(limit + 1).count() <= limit:
        return stream.join(F.broadcast(queries), on).drop("x1", "y1", "x2", "y2")
    if square is None:
        square = queries.agg(F.avg((F.col("x2") - F.col("x1") + F.col("y2") - F.col("y1")) / 2)).first()[0] or 1.0
    of = lambda v: F.floor(v / float(square))
    hung = queries.withColumn("_gx", F.explode(F.sequence(of(F.col("x1")), of(F.col("x2"))))).withColumn("_gy", F.explode(F.sequence(of(F.col("y1")), of(F.col("y2")))))
    placed = stream.withColumns({"_px": of(x), "_py": of(y)})
    return placed.join(hung, (F.col("_px") == F.col("_gx")) & (F.col("_py") == F.col("_gy")) & on).drop("x1", "y1", "x2", "y2", "_px", "_py", "_gx", "_gy")


def stream_join(a: DataFrame, b: DataFrame, d: float, dt: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """Close pairs of two streams: the left one is copied to neighbouring squares, state is bounded by both watermarks."""
    w = 4 * d if d > 0 else 1.0
    square = lambda v: F.floor(v / w)
    left = with_event_time(a).withWatermark("event_time", delay).select(*[F.col(c).alias(f"r_{c}") for c in a.columns], F.col("event_time").alias("r_time"))
    left = left.withColumn("bx", F.explode(F.sequence(square(F.col("r_x") - d), square(F.col("r_x") + d)))).withColumn(
        "by", F.explode(F.sequence(square(F.col("r_y") - d), square(F.col("r_y") + d))))
    right = with_event_time(b).withWatermark("event_time", delay).select(*[F.col(c).alias(f"s_{c}") for c in b.columns], F.col("event_time").alias("s_time"))
    right = right.withColumns({"sx": square(F.col("s_x")), "sy": square(F.col("s_y"))})
    dx, dy = F.col("r_x") - F.col("s_x"), F.col("r_y") - F.col("s_y")
    on = (F.col("bx") == F.col("sx")) & (F.col("by") == F.col("sy")) & (dx * dx + dy * dy <= d * d)
    on = on & (F.col("s_time") >= F.col("r_time") - F.expr(f"interval {dt}")) & (F.col("s_time") <= F.col("r_time") + F.expr(f"interval {dt}"))
    return left.join(right, on).drop("bx", "by", "sx", "sy")


def area_crossings(stream: DataFrame, rect: Rect, oid: str = "oid", delay: str = "1 hour", ttl: str = "1 day") -> DataFrame:
    """(oid, t, event): when an object enters or leaves an area. Each object's state is one flag, dropped once the watermark
    has passed its last point by `ttl`; a timeout by the clock would keep a bounded run from ending."""
    ship_package(stream.sparkSession)
    keep_ms = int(pd.Timedelta(ttl).total_seconds() * 1000)

    def step(key, frames: Iterator[pd.DataFrame], state):
        if state.hasTimedOut:
            state.remove()
            return
        inside = state.get[0] if state.exists else False
        rows = pd.concat(list(frames)).sort_values("t")
        out = []
        for x, y, t in zip(rows["x"], rows["y"], rows["t"]):
            now = rect.x1 <= x <= rect.x2 and rect.y1 <= y <= rect.y2
            if now != inside:
                out.append((key[0], t, "enter" if now else "leave"))
                inside = now
        state.update((inside,))
        last_ms = int(rows["us"].max()) // 1000
        state.setTimeoutTimestamp(max(last_ms, state.getCurrentWatermarkMs()) + keep_ms)
        yield pd.DataFrame(out, columns=[oid, "t", "event"])

    timed = with_event_time(stream).withColumn("us", t_us()).withWatermark("event_time", delay)
    return timed.groupBy(oid).applyInPandasWithState(step, f"{oid} long, t timestamp_ntz, event string", "inside boolean", "append", "EventTimeTimeout")


def late_rows(df: DataFrame, watermark_ms: int, column: str = "t") -> DataFrame:
    """(in_time, late): how many rows of a micro-batch the watermark still admits to windows, and how many only the index
    keeps."""
    late = F.unix_millis(F.col(column).cast("timestamp")) < watermark_ms
    return df.agg(F.sum((~late).cast("long")).alias("in_time"), F.sum(late.cast("long")).alias("late")).na.fill(0)


def stream_into_counted(index: StIndex, stream: DataFrame, checkpoint: str, delay: str = "1 hour", first: int = 1) -> tuple:
    """stream_into that also counts: (query, list of (batch, in_time, late)). The index keeps late rows; windowed counts
    under the same delay would drop those that come after the watermark, the latest instant seen before less the delay."""
    seen = {"max": None}
    numbers: list[tuple[int, int, int]] = []
    delay_ms = int(pd.Timedelta(delay).total_seconds() * 1000)

    def fold(df: DataFrame, number: int) -> None:
        stats = df.agg(F.max(F.unix_millis(F.col("t").cast("timestamp"))).alias("m"), F.count(F.lit(1)).alias("n")).first()
        if not stats["n"]:
            return
        mark = -(1 << 62) if seen["max"] is None else seen["max"] - delay_ms
        row = late_rows(df, mark).first()
        numbers.append((number, row["in_time"], row["late"]))
        append_batch(index, df, first + number)
        if stats["m"] is not None:
            seen["max"] = stats["m"] if seen["max"] is None else max(seen["max"], stats["m"])

    query = stream.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return query, numbers
