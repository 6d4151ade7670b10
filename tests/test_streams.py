"""Streams against batches, each with a time limit."""

from pyspark.sql import functions as F

from stlayers.functions.types import Interval, Rect
from stlayers.operators.index import build_index
from stlayers.plans.config import IndexConfig
from stlayers.sources import carriers as C
from stlayers.streaming import maintenance as live

LIMIT = 120


def points(spark, rows, name="id"):
    return spark.createDataFrame(rows, f"{name} long, x double, y double, t string").withColumn("t", F.col("t").cast("timestamp_ntz"))


def stream_of(spark, parts, tmp_path, name="in"):
    for part in parts:
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / name))
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / name))


def run(df, name, tmp_path, mode="append"):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp-{name}")).trigger(availableNow=True).start()
    try:
        assert query.awaitTermination(LIMIT), f"{name} did not end"
    finally:
        query.stop()
    return df.sparkSession.table(name)


def parts_of(df, chunks=3):
    from pyspark.sql import Window

    cut = df.withColumn("part", F.ntile(chunks).over(Window.orderBy("t")))
    return [cut.where(F.col("part") == k + 1).drop("part") for k in range(chunks)]


def test_area_crossings(spark, tmp_path):
    rows = [(1, 0.0, 0.0, "2024-01-01 00:00:00"), (1, 5.0, 5.0, "2024-01-01 01:00:00"), (1, 9.0, 9.0, "2024-01-01 02:00:00"), (2, 5.0, 5.0, "2024-01-01 00:30:00")]
    later = [(1, 5.0, 5.0, "2024-01-01 03:00:00"), (2, 5.5, 5.0, "2024-01-01 03:30:00")]
    stream = stream_of(spark, [points(spark, rows, "oid"), points(spark, later, "oid")], tmp_path)
    got = run(live.area_crossings(stream, Rect(4, 4, 6, 6)), "crossings", tmp_path)
    assert sorted((r["oid"], r["t"].hour, r["event"]) for r in got.collect()) == [(1, 1, "enter"), (1, 2, "leave"), (1, 3, "enter"), (2, 0, "enter")]


def test_repeated_events_count_once(spark, tmp_path):
    a = points(spark, [(1, 0.0, 0.0, "2024-01-01 00:00:00"), (2, 1.0, 0.0, "2024-01-01 00:10:00"), (1, 0.0, 0.0, "2024-01-01 00:05:00")])
    b = points(spark, [(2, 1.0, 0.0, "2024-01-01 00:20:00"), (3, 1.0, 0.0, "2024-01-01 00:30:00")])
    got = run(live.dedup_stream(stream_of(spark, [a, b], tmp_path)), "dedup", tmp_path)
    assert sorted(r["id"] for r in got.collect()) == [1, 2, 3]


def test_standing_ranges(spark, sf, tmp_path):
    ev = C.ev(spark, sf)
    queries = spark.createDataFrame([(1, 20.0, 25.0, 60.0, 75.0), (2, 0.0, 0.0, 5.0, 5.0)], "query_id long, x1 double, y1 double, x2 double, y2 double")
    want = {(q, r["id"]) for q, x1, y1, x2, y2 in queries.collect() for r in ev.collect() if x1 <= r["x"] <= x2 and y1 <= r["y"] <= y2}
    for limit in (100, 1):
        got = run(live.standing_ranges(stream_of(spark, parts_of(ev), tmp_path, f"in{limit}"), queries, limit), f"standing{limit}", tmp_path)
        assert {(r["query_id"], r["id"]) for r in got.collect()} == want and got.count() == len(want)


def test_two_streams_meet(spark, sf, tmp_path):
    from stlayers.operators import st_join as sj

    ev = C.ev(spark, sf)
    a, b = ev.where("event_type = 'error'"), ev.where("event_type = 'purchase'")
    left, right = stream_of(spark, parts_of(a, 2), tmp_path, "a"), stream_of(spark, parts_of(b, 2), tmp_path, "b")
    got = run(live.stream_join(left, right, 5.0, "1 hour", "40 days").select("r_id", "s_id"), "met", tmp_path)
    want = sj.brute_join(a, b, 5.0, 3_600_000_000)
    assert sorted(map(tuple, got.collect())) == sorted((r["r_id"], r["s_id"]) for r in want.collect())


def test_windows_equal_batch(spark, sf, tmp_path):
    ev = C.ev(spark, sf)
    for name, fn in (("tumbling", live.tumbling_counts), ("sliding", live.sliding_counts), ("session", live.session_counts)):
        got = {tuple(r) for r in run(fn(stream_of(spark, parts_of(ev), tmp_path, name)), name, tmp_path).collect()}
        want = {tuple(r) for r in fn(ev).collect()}
        assert got and got <= want and len(got) >= 0.9 * len(want), name  # the last windows stay open


def test_late_rows_are_counted_and_kept(spark, tmp_path):
    first = points(spark, [(1, 0.0, 0.0, "2024-01-01 00:00:00"), (2, 1.0, 0.0, "2024-01-03 00:00:00")])
    second = points(spark, [(3, 1.0, 0.0, "2024-01-01 05:00:00"), (4, 1.0, 0.0, "2024-01-02 23:30:00")])
    index = build_index(first.limit(0), str(tmp_path / "ix"), IndexConfig(block_rows=10, sample_ratio=1.0, resolutions=("day",)))
    query, numbers = live.stream_into_counted(index, stream_of(spark, [first, second], tmp_path), str(tmp_path / "cp"), "1 hour")
    assert query.awaitTermination(LIMIT)
    assert [x[1:] for x in numbers] == [(2, 0), (1, 1)]
    assert index.filter_overlaps(None, Interval("2024-01-01", "2024-01-04")).count() == 4
