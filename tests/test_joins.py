"""Joins, neighbours, boxes and streams against brute force."""

import pytest
from pyspark.sql import functions as F

from stlayers.operators import box_index, named_ops, st_join as sj
from stlayers.functions.types import Interval, Rect
from stlayers.operators.index import append_batch, build_index
from stlayers.plans.config import IndexConfig
from stlayers.sources import carriers as C
from stlayers.sources.loader import load_points
from stlayers.streaming import maintenance as live

DAY = 86_400_000_000


def points(spark, rows):
    return spark.createDataFrame(rows, "id long, x double, y double, t string").withColumn("t", F.col("t").cast("timestamp_ntz"))


def pairs(df):
    return sorted((r["r_id"], r["s_id"]) for r in df.select("r_id", "s_id").collect())


@pytest.fixture(scope="module")
def sides(spark, sf):
    ev = C.ev(spark, sf)
    return ev.where("event_type = 'error'").cache(), ev.where("event_type = 'purchase'").cache()


@pytest.mark.parametrize("d,dt,wx,wt", [(5.0, DAY, None, None), (5.0, DAY, 5.0, DAY), (20.0, 3 * DAY, 1000.0, 100 * DAY), (3.0, None, None, None), (0.0, 0, None, None)])
def test_local_joins_agree_without_duplicates(sides, d, dt, wx, wt):
    want = pairs(sj.brute_join(*sides, d, dt))
    for local in ("native", "sweep"):
        got = pairs(sj.st_join(*sides, d, dt, local=local, wx=wx, wt=wt))
        assert got == want and len(set(got)) == len(got)


def test_hot_bucket_is_split(sides):
    assert pairs(sj.st_join(*sides, 20.0, 9 * DAY, local="sweep", cap=7)) == pairs(sj.brute_join(*sides, 20.0, 9 * DAY))


@pytest.mark.parametrize("replicate", ["left", "right", "auto"])
def test_either_side_may_be_copied(sides, replicate):
    want = pairs(sj.brute_join(*sides, 5.0, DAY))
    for local in ("native", "sweep"):
        assert pairs(sj.st_join(*sides, 5.0, DAY, local=local, replicate=replicate, cap=9)) == want
    with pytest.raises(ValueError):
        sj.st_join(*sides, 5.0, DAY, replicate="both")


def test_sweep_opens_windows_in_bounded_parts(sides, monkeypatch):
    monkeypatch.setattr(sj, "WINDOW", 3)
    assert pairs(sj.st_join(*sides, 20.0, 9 * DAY, local="sweep")) == pairs(sj.brute_join(*sides, 20.0, 9 * DAY))


@pytest.mark.parametrize("slicing", ["time", "data"])
def test_cells_of_the_index_as_buckets(spark, sides, tmp_path, slicing):
    a, b = sides
    config = IndexConfig(block_rows=15, sample_ratio=1.0, resolutions=("day", "month"), fanouts=(1, 4), slicing=slicing, spatial="kd")
    cut = F.lit("2024-01-20").cast("timestamp_ntz")
    left, right = build_index(a, str(tmp_path / "a"), config), build_index(b.where(F.col("t") < cut), str(tmp_path / "b"), config)
    append_batch(right, b.where(F.col("t") >= cut), 1)
    for rect, iv in ((None, None), (Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-25"))):
        want = pairs(sj.brute_join(a, b, 5.0, 2 * DAY, rect, iv))
        for kw in ({"buckets": "index"}, {"buckets": "grid", "replicate": "auto"}, {"replicate": "right"}):
            assert pairs(left.join(right, 5.0, 2 * DAY, rect=rect, interval=iv, **kw)) == want, kw
    with pytest.raises(ValueError):
        left.join(right, 5.0, None, buckets="index")


def test_exact_reach_counts(spark):
    r = points(spark, [(1, -0.3, 0.0, "2024-01-01"), (2, 7.0, 7.0, "2024-01-01")])
    s = points(spark, [(10, 2.7, 4.0, "2024-01-02"), (11, 7.0, 7.0, "2024-01-01"), (12, 7.0, 7.0, "2024-01-02 00:00:00.000001")])
    for local in ("native", "sweep"):
        assert pairs(sj.st_join(r, s, 5.0, DAY, local=local)) == [(1, 10), (2, 11)]


def test_empty_sides_and_kinds(spark, sides):
    none = sides[0].limit(0)
    assert sj.st_join(none, sides[1], 5.0, DAY).count() == 0 and sj.st_join(sides[0], none, 5.0, DAY, local="sweep").count() == 0
    semi, anti = (sj.st_join(*sides, 5.0, DAY, how=h, key=["id"]).count() for h in ("semi", "anti"))
    assert semi + anti == sides[0].count()
    assert sj.st_join(*sides, 5.0, DAY, how="left", key=["id"]).where("s_id IS NULL").count() == anti


def test_replication_is_bounded(sides):
    assert 1.0 <= sj.replication(sides[0], 5.0, DAY) <= 1.5**3 * 1.2


def test_window_on_one_side(sides):
    iv = Interval("2024-01-10", "2024-01-12")
    a, b = sides
    want = pairs(sj.brute_join(a.where(iv.contains()), b, 9.0, DAY))
    assert pairs(sj.st_join(a, b, 9.0, DAY, interval=iv, window_on="left")) == want


@pytest.fixture(scope="module")
def index(spark, sf, tmp_path_factory):
    return build_index(C.ev(spark, sf), str(tmp_path_factory.mktemp("ix")), IndexConfig(block_rows=60, sample_ratio=1.0, resolutions=("day", "week"), spatial="str", value="y"))


def test_knn_and_its_limits(index, spark, sf):
    iv = Interval("2024-01-10", "2024-01-17")
    d2 = (F.col("x") - 35) * (F.col("x") - 35) + (F.col("y") - 50) * (F.col("y") - 50)
    want = C.ev(spark, sf).where(iv.contains()).withColumn("d2", d2).orderBy("d2", "id")
    for k in (1, 10, 10_000):
        assert [r["id"] for r in named_ops.knn(index, 35, 50, k, iv).collect()] == [r["id"] for r in want.limit(k).collect()]
    assert named_ops.knn(index, 35, 50, 0, iv).count() == 0


def test_neighbour_joins_reach_everything(spark):
    """Far and few partners: the last rows meet all of the right side; too few rounds are an error."""
    r = points(spark, [(i, float(i * 1000), 0.0, "2024-01-01") for i in range(8)])
    s = points(spark, [(100 + i, float(i * 900), 50.0, f"2024-01-0{1 + i % 5}") for i in range(6)])
    plain = [(a.id, (a.x - b.x) ** 2 + (a.y - b.y) ** 2, b.id, abs((a.t - b.t).total_seconds())) for a in r.collect() for b in s.collect()]
    for k in (2, 9):
        for dt in (None, DAY):
            want = sorted((a, b, d2) for a in range(8) for d2, b in sorted((d2, b) for x, d2, b, gap in plain if x == a and (dt is None or gap <= 86400))[:k])
            for few in (500, 2, 1):
                got = named_ops.knn_join(r, s, k, dt, start=300.0, few=few)
                assert sorted((x["r_id"], x["s_id"], x["d2"]) for x in got.collect()) == want
    with pytest.raises(RuntimeError):
        named_ops.knn_join(r, s, 2, start=0.001, rounds=3, few=1)


def test_space_time_distance(index, spark, sf):
    at = 1_704_844_800_000_000
    rows = C.ev(spark, sf).collect()
    seconds = lambda r: (r["t"] - __import__("datetime").datetime(2024, 1, 10)).total_seconds()
    want = sorted(((r["x"] - 35) ** 2 + (r["y"] - 50) ** 2 + (1e-4 * seconds(r)) ** 2, r["id"]) for r in rows)[:10]
    got = [r["id"] for r in named_ops.knn(index, 35, 50, 10, time_weight=1e-4, at=at).collect()]
    assert got == [i for _, i in want]


def test_reverse_nn_with_rivals(spark):
    a = points(spark, [(1, 1.0, 0.0, "2024-01-01"), (2, 5.0, 0.0, "2024-01-01"), (3, 0.0, 0.0, "2024-01-01")])
    b = points(spark, [(7, 4.0, 0.0, "2024-01-01")])
    assert sorted(r["id"] for r in named_ops.reverse_nn(a, 0, 0, rivals=b).collect()) == [1, 3]
    assert sorted(r["id"] for r in named_ops.reverse_nn(a, 0, 0).collect()) == [1, 3]


def test_aggregates_use_the_manifest(index, spark, sf):
    for rect, iv in ((Rect(-1, -1, 1000, 1000), Interval("2024-01-08", "2024-01-22")), (Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17")), (Rect(900, 900, 901, 901), None)):
        rows = C.ev(spark, sf).where(rect.contains())
        rows = rows.where(iv.contains()) if iv else rows
        want = rows.agg(F.count("id"), F.sum("y"), F.min("y"), F.max("y")).first()
        assert tuple(named_ops.agg_range(index, rect, iv).first()) == tuple(want)


def test_boxes_answer_once(spark, sf, tmp_path):
    boxes = C.boxes(spark, sf)
    for layer in ("day", "week"):
        ix = box_index.build_box_index(boxes, str(tmp_path / layer), layer, "grid", 20)
        got = box_index.box_query(ix, Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17"))
        assert got.count() == 62 == got.distinct().count() and ix.copies.count() >= boxes.count()


def test_batches_of_queries_go_in_groups(index, spark, sf):
    from stlayers.operators.range_query import range_query_batch

    q = spark.createDataFrame([(i, float(i), 0.0, float(i + 9), 90.0) for i in range(40)], "query_id long, x1 double, y1 double, x2 double, y2 double")
    q = q.withColumn("t1", F.lit("2024-01-10").cast("timestamp_ntz")).withColumn("t2", F.lit("2024-01-17").cast("timestamp_ntz"))
    read = lambda n: sorted((r["query_id"], r["id"]) for r in range_query_batch(index, q, limit=n).collect())
    assert read(9) == read(100) and len(read(100)) > 40


def test_requests_and_registry(index):
    rect, iv = Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17")
    rows, cost = named_ops.run_request(index, rect, iv)
    assert rows.count() == 36 and cost["rows"] >= 36
    named_ops.register_operation("types", lambda ix, r, i: ix.filter_overlaps(r, i).select("event_type").distinct())
    assert named_ops.run_request(index, rect, iv, "types")[0].count() == 5
    with pytest.raises(KeyError):
        named_ops.run_request(index, rect, iv, "nothing")


def test_loading_text_files(spark, tmp_path):
    rows = points(spark, [(1, 1.5, 2.5, "2024-01-01 10:00:00"), (2, -1.0, 0.0, "2024-01-02 00:00:00")])
    raw = rows.select(F.col("id").alias("key"), F.col("x").alias("lon"), F.col("y").alias("lat"), F.date_format("t", "yyyy-MM-dd HH:mm:ss").alias("at"), F.lit("p").alias("tag"))
    for fmt in ("csv", "json"):
        raw.write.format(fmt).save(str(tmp_path / fmt))
        back = load_points(spark, str(tmp_path / fmt), fmt, ("lon", "lat"), "at", "key", "key long, lon double, lat double, at string, tag string")
        assert back.columns == ["id", "x", "y", "t", "tag"] and back.drop("tag").exceptAll(rows).count() == 0 and back.count() == 2
    with pytest.raises(ValueError):
        load_points(spark, str(tmp_path / "csv"), "csv")


def replay(spark, sf, tmp_path, chunks=3):
    ev = C.ev(spark, sf).withColumn("part", F.ntile(chunks).over(__import__("pyspark.sql.window", fromlist=["Window"]).Window.orderBy("t")))
    for k in range(chunks):
        ev.where(F.col("part") == k + 1).drop("part").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return spark.readStream.schema(C.ev(spark, sf).schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))


def test_stream_into_index(spark, sf, tmp_path):
    empty = C.ev(spark, sf).limit(0)
    index = build_index(empty, str(tmp_path / "ix"), IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "month")))
    live.stream_into(index, replay(spark, sf, tmp_path), str(tmp_path / "cp")).awaitTermination(120)
    rect, iv = Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17")
    assert index.filter_overlaps(rect, iv).count() == 36 and index.layer("month").count() == 1000


def test_registered_box_join_takes_every_day(spark, sf):
    from stlayers import workloads

    boxes = C.boxes(spark, sf).collect()
    want = sorted((a.oid, a.day, b.oid, b.day) for a in boxes for b in boxes if a.oid < b.oid and a.x1 <= b.x2 and b.x1 <= a.x2
                  and a.y1 <= b.y2 and b.y1 <= a.y2 and a.t1 <= b.t2 and b.t1 <= a.t2)
    assert sorted(map(tuple, workloads.QUERIES["join_boxes_all"](spark, sf).collect())) == want
    assert len({r[1] for r in want}) == 30


def test_registered_neighbour_join_takes_the_week(spark, sf):
    from stlayers import workloads

    week = C.ev(spark, sf).where(Interval("2024-01-10", "2024-01-17").contains()).collect()
    want = []
    for a in (e for e in week if e.event_type == "error"):
        near = sorted(((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y), b.id) for b in week if b.event_type == "purchase")
        want += [(a.id, i, d2) for d2, i in near[:3]]
    assert sorted(map(tuple, workloads.QUERIES["knn_join_week_ev"](spark, sf).collect())) == sorted(want)
