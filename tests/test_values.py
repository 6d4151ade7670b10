"""Rectangles, intervals, relative windows and SQL functions."""

import pytest

from stlayers.functions.sqlfuncs import register_functions
from stlayers.functions.types import Interval, Rect, last, micros, moment
from stlayers.sources import carriers as C


def test_rect_is_normalised_and_closed(spark):
    r = Rect(3, 4, 1, 2)
    assert (r.x1, r.y1, r.x2, r.y2) == (1, 2, 3, 4)
    pts = spark.createDataFrame([(1.0, 2.0), (3.0, 4.0), (3.1, 4.0), (-1.0, 2.0)], "x double, y double")
    assert pts.where(r.contains()).count() == 2


@pytest.mark.parametrize("bounds,n", [("[)", 2), ("[]", 3), ("()", 1)])
def test_interval_ends(spark, bounds, n):
    rows = spark.sql("SELECT cast(v AS timestamp_ntz) AS t FROM VALUES ('2024-01-01'), ('2024-01-02'), ('2024-01-03') AS a(v)")
    assert rows.where(Interval("2024-01-01", "2024-01-03", bounds).contains()).count() == n


def test_interval_rejects_reversed_ends():
    with pytest.raises(ValueError):
        Interval("2024-01-02", "2024-01-01")


def test_last_months_clamps_the_day():
    assert moment(last("3 months", micros("2024-05-31")).t1).isoformat() == "2024-02-29T00:00:00"
    assert moment(last("1 year", micros("2024-02-29")).t1).isoformat() == "2023-02-28T00:00:00"


def test_sql_overlap_is_inlined_and_pushed(spark, sf):
    register_functions(spark)
    C.read(spark, sf, "events").createOrReplaceTempView("raw_events")
    df = spark.sql("SELECT event_id FROM raw_events WHERE st_overlaps(st_point(value, value, ts), st_rectangle(20D, 0D, 60D, 90D), "
                   "st_interval(timestamp_ntz'2024-01-10', timestamp_ntz'2024-01-17'))")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "GreaterThanOrEqual(value,20.0)" in plan and "named_struct" not in plan


def test_scalar_functions(spark):
    register_functions(spark)
    row = spark.sql("""SELECT rect_mindist2(st_rectangle(0D,0D,2D,2D), 5D, 6D) AS d, rect_area(st_rectangle(2D,2D,0D,0D)) AS a,
        rect_intersection(st_rectangle(0D,0D,1D,1D), st_rectangle(2D,2D,3D,3D)) AS none,
        iv_length(st_interval(timestamp_ntz'2024-01-01', timestamp_ntz'2024-01-02')) AS n""").first()
    assert (row["d"], row["a"], row["none"], row["n"]) == (25.0, 4.0, None, 86_400_000_000)
