"""SQL functions on space-time values. They are plain expressions, so Catalyst inlines them and pushes them down."""

from __future__ import annotations

from pyspark.sql import SparkSession

POINT = "struct<x:double, y:double, t:timestamp_ntz>"
RECT = "struct<x1:double, y1:double, x2:double, y2:double>"
IV = "struct<t1:timestamp_ntz, t2:timestamp_ntz>"

#: name -> (parameters, return type, body)
FUNCTIONS = {
    "st_point": ("x double, y double, t timestamp_ntz", POINT, "named_struct('x', x, 'y', y, 't', t)"),
    "st_interval": ("t1 timestamp_ntz, t2 timestamp_ntz", IV, "named_struct('t1', t1, 't2', t2)"),
    "st_rectangle": ("x1 double, y1 double, x2 double, y2 double", RECT,
                     "named_struct('x1', least(x1, x2), 'y1', least(y1, y2), 'x2', greatest(x1, x2), 'y2', greatest(y1, y2))"),
    "st_contains": (f"r {RECT}, x double, y double", "boolean", "x >= r.x1 AND x <= r.x2 AND y >= r.y1 AND y <= r.y2"),
    "st_overlaps": (f"p {POINT}, r {RECT}, i {IV}", "boolean",
                    "p.x >= r.x1 AND p.x <= r.x2 AND p.y >= r.y1 AND p.y <= r.y2 AND p.t >= i.t1 AND p.t < i.t2"),
    "rect_overlaps": (f"a {RECT}, b {RECT}", "boolean", "a.x2 >= b.x1 AND a.x1 <= b.x2 AND a.y2 >= b.y1 AND a.y1 <= b.y2"),
    "iv_overlaps": (f"a {IV}, b {IV}", "boolean", "a.t2 >= b.t1 AND a.t1 <= b.t2"),
    "box_overlaps": (f"a {RECT}, ai {IV}, b {RECT}, bi {IV}", "boolean",
                     "a.x2 >= b.x1 AND a.x1 <= b.x2 AND a.y2 >= b.y1 AND a.y1 <= b.y2 AND ai.t2 >= bi.t1 AND ai.t1 <= bi.t2"),
    "st_dist2": (f"p {POINT}, q {POINT}", "double", "(p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y)"),
    "st_within": (f"p {POINT}, q {POINT}, d double, dt_us bigint", "boolean",
                  "(p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) <= d * d AND abs(timestampdiff(MICROSECOND, p.t, q.t)) <= dt_us"),
    "rect_area": (f"r {RECT}", "double", "(r.x2 - r.x1) * (r.y2 - r.y1)"),
    "rect_mindist2": (f"r {RECT}, x double, y double", "double",
                      "pow(greatest(r.x1 - x, 0D, x - r.x2), 2) + pow(greatest(r.y1 - y, 0D, y - r.y2), 2)"),
    "rect_intersection": (f"a {RECT}, b {RECT}", RECT,
                          "IF(a.x2 >= b.x1 AND a.x1 <= b.x2 AND a.y2 >= b.y1 AND a.y1 <= b.y2, named_struct('x1', greatest(a.x1, b.x1), "
                          "'y1', greatest(a.y1, b.y1), 'x2', least(a.x2, b.x2), 'y2', least(a.y2, b.y2)), NULL)"),
    "iv_length": (f"i {IV}", "bigint", "timestampdiff(MICROSECOND, i.t1, i.t2)"),
    "iv_intersection": (f"a {IV}, b {IV}", IV,
                        "IF(a.t2 >= b.t1 AND a.t1 <= b.t2, named_struct('t1', greatest(a.t1, b.t1), 't2', least(a.t2, b.t2)), NULL)"),
    "mbr_expand": (f"r {RECT}, d double", RECT, "named_struct('x1', r.x1 - d, 'y1', r.y1 - d, 'x2', r.x2 + d, 'y2', r.y2 + d)"),
}


def register_functions(spark: SparkSession) -> list[str]:
    for name, (parameters, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {kind} RETURN {body}")
    return sorted(FUNCTIONS)


def register_range_function(spark: SparkSession, view: str, name: str = "st_range") -> None:
    """A table function over a view with x, y and t: SELECT * FROM st_range(x1, y1, x2, y2, t1, t2)."""
    columns = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in spark.table(view).schema.fields)
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(rx1 double, ry1 double, rx2 double, ry2 double, rt1 timestamp_ntz, rt2 timestamp_ntz) "
        f"RETURNS TABLE ({columns}) RETURN SELECT * FROM {view} WHERE x >= rx1 AND x <= rx2 AND y >= ry1 AND y <= ry2 AND t >= rt1 AND t < rt2"
    )


def register_bucket_cover(spark: SparkSession, name: str = "bucket_cover") -> None:
    """A Python table function, for cross-checks and lateral joins: the squares (bx, by) of side w that a rectangle meets."""
    import math

    from pyspark.sql.functions import udtf

    @udtf(returnType="bx: long, by: long")
    class BucketCover:
        def eval(self, x1: float, y1: float, x2: float, y2: float, w: float):
            for bx in range(math.floor(x1 / w), math.floor(x2 / w) + 1):
                for by in range(math.floor(y1 / w), math.floor(y2 / w) + 1):
                    yield bx, by

    spark.udtf.register(name, BucketCover)


def register_mbr_agg(spark: SparkSession, view: str, name: str = "mbr_of") -> None:
    """A table function with the bounding box of a view's points, made of native aggregates."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}() RETURNS TABLE (x1 double, y1 double, x2 double, y2 double, t1 timestamp_ntz, t2 timestamp_ntz) "
              f"RETURN SELECT min(x), min(y), max(x), max(y), min(t), max(t) FROM {view}")


def register_index_function(spark: SparkSession, index, name: str = "st_range_indexed", layer: str | None = None) -> None:
    """A table function over an index: SELECT * FROM st_range_indexed(x1, y1, x2, y2, t1, t2).

    Its body joins one layer with the manifest rows that meet the query, which prunes the layer's partitions at run time.
    """
    from pyspark.sql import functions as F

    layer = layer or index.holder()
    data, listed = f"{name}_records", f"{name}_partitions"
    index.layer(layer).createOrReplaceTempView(data)
    index.manifest.where(F.col("layer") == layer).createOrReplaceTempView(listed)
    columns = index.columns
    names = ", ".join(f"`{f.name}`" for f in spark.createDataFrame([], columns).schema.fields)
    us = "timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01', {})".format
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(rx1 double, ry1 double, rx2 double, ry2 double, rt1 timestamp_ntz, rt2 timestamp_ntz) RETURNS TABLE ({columns}) "
        f"RETURN SELECT {names} FROM {data} d LEFT SEMI JOIN (SELECT slice_id, cell_id, batch FROM {listed} WHERE x_max >= rx1 AND x_min <= rx2 AND y_max >= ry1 AND y_min <= ry2 "
        f"AND t_max >= {us('rt1')} AND t_min < {us('rt2')}) m ON d.slice_id = m.slice_id AND d.cell_id = m.cell_id AND d.batch = m.batch "
        "WHERE x >= rx1 AND x <= rx2 AND y >= ry1 AND y <= ry2 AND t >= rt1 AND t < rt2")
