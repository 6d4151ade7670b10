"""Layers of boxes: copies stay bounded however many cells there are."""

from pyspark.sql import functions as F

from stlayers.functions.types import Interval, Rect
from stlayers.operators import box_index


def test_copies_stay_bounded_and_answers_whole(spark, tmp_path):
    part = lambda k: F.pmod(F.xxhash64("oid", F.lit(k)), F.lit(1000)) / 10.0
    day = F.to_timestamp_ntz(F.lit("2024-01-01")) + F.make_dt_interval(F.col("oid") % 3)
    boxes = spark.range(3000).withColumnRenamed("id", "oid").select(
        "oid", part(1).alias("x1"), (part(1) + F.when(F.col("oid") % 2 == 0, part(2)).otherwise(0.0)).alias("x2"),
        part(3).alias("y1"), (part(3) + F.when(F.col("oid") % 4 == 0, part(4)).otherwise(0.0)).alias("y2"), day.alias("t1"), day.alias("t2")).cache()
    rect, iv = Rect(20, 25, 60, 75), Interval("2024-01-02", "2024-01-04")
    want = sorted(map(tuple, boxes.where(rect.meets("x1", "y1", "x2", "y2") & iv.meets("t1", "t2")).collect()))
    for spatial in ("kd", "str"):
        ix = box_index.build_box_layers(boxes, str(tmp_path / spatial), ("day", "month"), spatial, 5)
        for layer in ("day", "month"):
            assert sorted(map(tuple, box_index.box_layers_query(ix, rect, iv, layer).collect())) == want and want
            copies = ix.copies(layer).groupBy("oid").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n"), F.count(F.lit(1))).first()
            assert copies[0] <= 4 and copies[1] == 3000
