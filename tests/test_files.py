"""How many files builds write, and how many scans and jobs they take."""

from pyspark.sql import functions as F

from stlayers.functions.types import Interval, Rect
from stlayers.operators import baselines, measures
from stlayers.operators.index import append_batch, build_index, compact_layers, open_index
from stlayers.plans.config import IndexConfig
from stlayers.plans.sampling import draw_sample, draw_samples


def points(spark, n, tasks=4):
    part = lambda k: F.pmod(F.xxhash64("id", F.lit(k)), F.lit(1000)) / 10.0
    return spark.range(0, n, 1, tasks).select("id", part(1).alias("x"), part(2).alias("y"), (F.to_timestamp_ntz(F.lit("2024-01-01")) + F.make_dt_interval(F.col("id") % 30)).alias("t"))


def test_blocks_of_a_heap_share_files(spark, tmp_path):
    df = points(spark, 4010).cache()
    heap = baselines.build_heap(df, str(tmp_path / "h"), 20)
    assert len(heap.read().inputFiles()) == 1 and heap.read().exceptAll(df).count() == 0 and heap.read().count() == 4010
    layered = build_index(df, str(tmp_path / "l"), IndexConfig(block_rows=20, sample_ratio=1.0, resolutions=("day", "month")))
    spatial = baselines.build_spatial_index(df, str(tmp_path / "s"), block_rows=20, sample_ratio=1.0)
    rows = measures.engine_costs(heap, spatial, layered, Rect(20, 25, 60, 75), Interval("2024-01-02", "2024-01-04"))
    assert rows[0]["partitions_total"] == rows[0]["partitions_selected"] == 201 and rows[0]["scanned"] == 4010
    assert len({r["returned"] for r in rows}) == 1


def test_a_rebalance_splits_no_file_of_common_size(spark, tmp_path):
    key = "spark.sql.adaptive.advisoryPartitionSizeInBytes"
    before = spark.conf.get(key)
    spark.conf.set(key, "256k")
    try:
        index = build_index(points(spark, 40_000), str(tmp_path / "ix"), IndexConfig(block_rows=100, sample_ratio=0.5, resolutions=("day",), spatial="kd"))
    finally:
        spark.conf.set(key, before)
    listed = index.manifest.collect()
    assert sum(p["n_rows"] for p in listed) == 40_000 and all(len(p["paths"]) == 1 for p in listed)
    assert len({f for p in listed for f in p["paths"]}) == 30


def test_samples_of_all_layers_by_one_scan(spark):
    df = points(spark, 5000).cache()
    for ratio, least in ((0.2, 0), (1.0, 0), (0.01, 5)):
        day = F.to_date("t") if least else None
        drawn = draw_samples(df, ratio, 1 << 30, 42, 5000, 3, least, day)
        for rank in range(3):
            one = draw_sample(df, ratio, 1 << 30, 42 + rank, 5000, least if rank == 0 else 0, day)
            mine = drawn.where(F.col("rank") == rank).drop("rank")
            assert mine.exceptAll(one).count() == 0 and mine.count() == one.count() > 0


def test_layers_are_compacted_in_one_state(spark, tmp_path):
    df = points(spark, 3000).cache()
    index = build_index(df.where("id < 1000"), str(tmp_path / "ix"), IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "week", "month"), spatial="kd"))
    append_batch(index, df.where("id >= 1000"), 1)
    before = index.version
    loaded = compact_layers(index, ("week", "month"), 1.0, 50)
    assert index.version == before + 1 and loaded["week"] and loaded["month"]
    append_batch(index, df.where("id >= 2900").withColumn("id", F.col("id") + 100), 2)
    assert compact_layers(index, ("day",), 1000.0) == {"day": []}
    again = open_index(spark, index.dest)
    want = sorted([*range(3000), *range(3000, 3100)])
    for layer in index.layers:
        assert sorted(r["id"] for r in again.layer(layer).select("id").collect()) == want
        sizes = again.manifest.where(F.col("layer") == layer).groupBy("slice_id", "cell_id").agg(F.sum("n_rows").alias("n")).agg(F.sum("n")).first()[0]
        assert sizes == 3100


def test_tiles_and_manifests_are_read_and_written_by_few_jobs(spark, tmp_path):
    df = points(spark, 2000).cache()
    df.count()
    index = build_index(df, str(tmp_path / "ix"), IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "month"), spatial="kd"))
    sc = spark.sparkContext
    sc.setJobGroup("tiles", "tiles")
    try:
        index.cells("day")
        assert len(sc.statusTracker().getJobIdsForGroup("tiles")) == 0  # no job for the columns
    finally:
        sc._jsc.clearJobGroup()
