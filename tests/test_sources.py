"""The data source, table functions and access paths."""

from pyspark.sql import functions as F

from stlayers.functions.sqlfuncs import register_bucket_cover, register_mbr_agg
from stlayers.operators.index import build_index
from stlayers.plans.config import IndexConfig
from stlayers.sources import carriers as C
from stlayers.sources.datasource import register_source


def test_plain_select_on_an_index(spark, sf, tmp_path):
    index = build_index(C.ev(spark, sf), str(tmp_path / "ix"), IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "month")))
    register_source(spark)
    test = "x >= 20 AND x <= 60 AND y >= 25 AND y <= 75 AND t >= timestamp_ntz'2024-01-10' AND t < timestamp_ntz'2024-01-17'"
    before = spark.conf.get("spark.sql.python.filterPushdown.enabled")
    try:
        for push in ("false", "true"):
            spark.conf.set("spark.sql.python.filterPushdown.enabled", push)
            assert spark.read.format("stlayers").option("pushdown", push).load(index.dest).where(test).count() == 36
    finally:
        spark.conf.set("spark.sql.python.filterPushdown.enabled", before)


def test_bucket_cover_equals_the_hash_step(spark):
    register_bucket_cover(spark)
    rows = spark.sql("SELECT q.id, c.bx, c.by FROM VALUES (1, 0.5D, 0.5D, 4.5D, 2.0D) AS q(id, x1, y1, x2, y2), LATERAL bucket_cover(x1, y1, x2, y2, 2D) c")
    assert sorted((r["bx"], r["by"]) for r in rows.collect()) == [(x, y) for x in range(3) for y in range(2)]


def test_bounding_box_function(spark, sf):
    C.ev(spark, sf).createOrReplaceTempView("mbr_points")
    register_mbr_agg(spark, "mbr_points")
    got = spark.sql("SELECT * FROM mbr_of()").first()
    want = C.ev(spark, sf).agg(F.min("x"), F.min("y"), F.max("x"), F.max("y"), F.min("t"), F.max("t")).first()
    assert tuple(got) == tuple(want)
