"""Small cells share files; answers, partials and lists of partitions stay those of the cells."""

from pyspark.sql import functions as F

from stlayers.functions.types import Interval, Rect, ntz
from stlayers.operators import named_ops
from stlayers.operators.index import build_index
from stlayers.operators.range_query import range_query
from stlayers.plans.config import IndexConfig
from stlayers.plans.slicing import FAR, Slice, slice_id_of


def test_small_cells_share_files(spark, tmp_path):
    part = lambda k: F.pmod(F.xxhash64("id", F.lit(k)), F.lit(1000)) / 10.0
    points = spark.range(4000).select("id", part(1).alias("x"), part(2).alias("y"), (F.to_timestamp_ntz(F.lit("2024-01-01")) + F.make_dt_interval(F.col("id") % 5)).alias("t")).cache()
    index = build_index(points, str(tmp_path / "ix"), IndexConfig(block_rows=20, sample_ratio=1.0, resolutions=("day", "month"), spatial="kd"))
    listed = index.manifest.collect()
    assert len(listed) > 300 and len({f for p in listed for f in p["paths"]}) <= 12 and sum(p["n_rows"] for p in listed) == 8000
    rect, iv = Rect(20, 25, 60, 75), Interval("2024-01-02", "2024-01-04")
    inside = points.where(rect.contains() & iv.contains())
    want = sorted(r["id"] for r in inside.collect())
    for strategy in ("level:day", "level:month", "optimal"):
        assert sorted(r["id"] for r in range_query(index, rect, iv, strategy).collect()) == want
    total = inside.agg(F.count(F.lit(1)), F.sum("x")).first()
    got = named_ops.agg_range(index, rect, iv, "x").first()
    assert got["n"] == total[0] and abs(got["v_sum"] - total[1]) < 1e-6
    near = sorted((r["x"] - 50) ** 2 + (r["y"] - 50) ** 2 for r in points.collect())[:10]
    assert [r["d2"] for r in named_ops.knn(index, 50, 50, 10).collect()] == near


def test_slices_of_many_cuts(spark):
    cuts = [-FAR, *(1000 * i for i in range(1, 3000)), FAR]
    slices = [Slice("x", i, a, b) for i, (a, b) in enumerate(zip(cuts, cuts[1:]))]
    for n in (1, 2, 3, 8, 2999):
        some = [*slices[: n - 1], Slice("x", n - 1, slices[n - 1].lo, FAR)]
        for us in (-5, 0, 999, 1000, 1001, 1_500_000, 2_998_999, 2_999_000, 9_000_000):
            got = spark.range(1).select(slice_id_of(some, ntz(us)).alias("s")).first()["s"]
            assert got == next(s.slice_id for s in some if s.lo <= us < s.hi), (n, us)
