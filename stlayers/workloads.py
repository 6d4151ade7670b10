"""The experiment workloads on the given tables, as queries with the SQL they are held against."""

from __future__ import annotations

import hashlib
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.shipping import ship_package
from .functions.sqlfuncs import register_functions, register_range_function
from .functions.types import Interval, Rect, last, ntz
from .operators import baselines, box_index, measures, named_ops, range_query as rq, st_join as sj
from .operators.index import StIndex, append_batch, build_index, exists, open_index
from .plans.config import IndexConfig, derived_folder
from .plans.sampling import block_slots, draw_sample, time_histogram
from .plans.slicing import slice_by_data, slice_by_time, slice_id_of
from .plans.spatial import bulk_load
from .sources import carriers as C
from .streaming import maintenance as live

HOUR, DAY = 3_600_000_000, 86_400_000_000
SHAPES = {
    "ev": IndexConfig(block_rows=1000, sample_ratio=0.2, resolutions=("day", "week", "month"), spatial="kd"),
    "li": IndexConfig(block_rows=2000, sample_ratio=0.1, resolutions=("week", "month", "year"), spatial="str"),
    "li_drift": IndexConfig(block_rows=2000, sample_ratio=0.1, resolutions=("week", "month", "year"), spatial="quad"),
    "od": IndexConfig(block_rows=2000, sample_ratio=0.2, spatial="grid"),
    "geo_docs": IndexConfig(block_rows=1000, sample_ratio=0.2, resolutions=("day", "month"), spatial="str"),
}
#: Named queries: carrier, rectangle, interval.
W = {
    "W1": ("ev", Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17")),
    "W2a": ("li", Rect(20, 10, 40, 30), Interval("1998-08-25", "1998-09-07")),
    "W2b": ("od", Rect(20, 20, 60, 60), Interval("1998-08-25", "1998-09-07")),
    "W2c": ("li_drift", Rect(35, 5, 50, 25), Interval("1998-08-25", "1998-09-07")),
}
W5 = Interval("2024-01-24", "2024-01-31")
W6 = Interval("1997-06-01", "1997-10-01")
LEVELS = Interval("2001-05-01", "2001-08-02")
_BUILT: dict[tuple, str] = {}
AT_ONCE = 4  # builds


def folder(spark: SparkSession, sf_dir: str, name: str) -> str:
    tag = hashlib.sha256(f"{spark.sparkContext.applicationId}|{sf_dir}|{name}".encode()).hexdigest()[:16]
    return f"{derived_folder(spark)}/{name}-{tag}"


def index_of(spark: SparkSession, sf_dir: str, carrier: str, config: IndexConfig | None = None) -> StIndex:
    """The carrier's index under the shared folder, built at its first use in this application."""
    config = config or SHAPES[carrier]
    dest = folder(spark, sf_dir, f"{carrier}-{config.key()}")
    key = (spark.sparkContext.applicationId, dest)
    if key not in _BUILT or not exists(spark, dest):
        _BUILT[key] = build_index(C.CARRIERS[carrier](spark, sf_dir), dest, config).dest
    return open_index(spark, dest)


def at_once(spark: SparkSession, make, items: list) -> list:
    """make of each item, in order, a few at a time: the short jobs of one build fill the gaps of another."""
    ship_package(spark)
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return list(pool.map(make, items))


def where_sql(rect: Rect, iv: Interval) -> str:
    lo = {"()": ">"}.get(iv.bounds, ">=")
    hi = {"[]": "<="}.get(iv.bounds, "<")
    from .functions.types import moment

    return (f"x >= {rect.x1} AND x <= {rect.x2} AND y >= {rect.y1} AND y <= {rect.y2} AND t {lo} TIMESTAMP '{moment(iv.t1)}' AND t {hi} TIMESTAMP '{moment(iv.t2)}'")


SQL_OF = {"ev": C.EV_SQL, "li": C.LI_SQL, "li_drift": C.LI_DRIFT_SQL, "od": C.OD_SQL}
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if oracle is not None:
            ORACLES[name] = oracle
        return fn

    return keep


def _register_range(name: str, w: str, **kw) -> None:
    carrier, rect, iv = W[w]
    query(name, f"SELECT * FROM {SQL_OF[carrier]} WHERE {where_sql(rect, iv)}")(
        lambda spark, sf: rq.range_query(index_of(spark, sf, carrier), rect, iv, **kw))


_register_range("range_week_ev", "W1")
_register_range("range_generic_ev", "W1", strategy="optimal")
_register_range("range_fair_li", "W2a")
_register_range("range_fair_od", "W2b")
_register_range("range_fair_drift", "W2c")

QUARTER = {"li": (Rect(20, 10, 60, 40), "3 months", "AND"), "od": (Rect(10, 10, 60, 60), "3 months", "AND")}


def _quarter(carrier: str, strategy: str = "greedy"):
    rect, period, _ = QUARTER[carrier]

    def run(spark, sf):
        index = index_of(spark, sf, carrier)
        return rq.range_query(index, rect, last(period, index.max_time()), strategy)

    return run


def _quarter_sql(carrier: str) -> str:
    rect, _, _ = QUARTER[carrier]
    v = SQL_OF[carrier]
    return (f"SELECT * FROM {v} WHERE x >= {rect.x1} AND x <= {rect.x2} AND y >= {rect.y1} AND y <= {rect.y2} "
            f"AND t >= (SELECT max(t) FROM {v}) - INTERVAL '3 months'")


for _c in ("li", "od"):
    query(f"range_quarter_{_c}", _quarter_sql(_c))(_quarter(_c))
for _l in ("day", "week", "month", "year"):
    query(f"range_quarter_by_level_{_l}", _quarter_sql("od"))(_quarter("od", f"level:{_l}"))
query("range_mixed_greedy", _quarter_sql("od"))(_quarter("od", "greedy"))
query("range_mixed_optimal", _quarter_sql("od"))(_quarter("od", "optimal"))
query("range_single_level", _quarter_sql("od"))(_quarter("od", "single"))

OPEN = Interval("2024-01-10", "2024-01-17", "()")


@query("range_open_bounds", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(W['W1'][1], OPEN)}")
def range_open_bounds(spark, sf):
    return rq.range_query(index_of(spark, sf, "ev"), W["W1"][1], OPEN)


W4R = Rect(0, 40, 50, 80)


@query("range_last_week", f"SELECT * FROM {C.EV_SQL} WHERE x >= 0 AND x <= 50 AND y >= 40 AND y <= 80 AND t >= (SELECT max(t) FROM events AS e(a, t, b, c, d, f)) - INTERVAL '7 days'".replace(
    "(SELECT max(t) FROM events AS e(a, t, b, c, d, f))", "(SELECT max(ts) FROM events)"))
def range_last_week(spark, sf):
    index = index_of(spark, sf, "ev")
    return rq.range_query(index, W4R, last("7 days", index.max_time()))


@query("range_place", f"SELECT e.* FROM {C.EV_SQL} e, {C.PLACES_SQL} p WHERE place = (SELECT n_name FROM nation WHERE n_nationkey = 7) "
       f"AND x >= x1 AND x < x2 AND y >= y1 AND y < y2 AND t >= TIMESTAMP '2024-01-10' AND t < TIMESTAMP '2024-01-17'")
def range_place(spark, sf):
    places = C.places(spark, sf).cache()
    name = C.read(spark, sf, "nation").where("n_nationkey = 7").first()["n_name"]
    rect, inside = rq.in_place(places, name)
    return rq.range_query(index_of(spark, sf, "ev"), rect, W["W1"][2], where=inside)


@query("range_geo_docs", f"SELECT id, oid, event_type, x, y, t, doc_id, lang, source FROM {C.EV_SQL} e JOIN documents d ON d.doc_id = e.id % (SELECT count(*) FROM documents) "
       "WHERE lang = 'en' AND x >= 20 AND x <= 60 AND y >= 10 AND y <= 60 AND t >= (SELECT max(ts) FROM events) - INTERVAL '10 days'")
def range_geo_docs(spark, sf):
    index = index_of(spark, sf, "geo_docs")
    return rq.range_query(index, Rect(20, 10, 60, 60), last("10 days", index.max_time()), where=F.col("lang") == "en",
                          columns=["id", "oid", "event_type", "x", "y", "t", "doc_id", "lang", "source"])


def _box_index(spark, sf) -> box_index.BoxIndex:
    dest = folder(spark, sf, "boxes")
    boxes = C.boxes(spark, sf)
    if (key := (spark.sparkContext.applicationId, dest)) not in _BUILT:
        box_index.build_box_index(boxes, dest)
        _BUILT[key] = dest
    return box_index.BoxIndex(spark, dest, "day", boxes.columns)


@query("range_boxes", f"SELECT * FROM {C.BOXES_SQL} WHERE x2 >= 20 AND x1 <= 60 AND y2 >= 25 AND y1 <= 75 AND t2 >= TIMESTAMP '2024-01-10' AND t1 < TIMESTAMP '2024-01-17'")
def range_boxes(spark, sf):
    return box_index.box_query(_box_index(spark, sf), W["W1"][1], W["W1"][2])


@query("range_batch_places", f"SELECT place, count(*) AS n FROM {C.EV_SQL} e JOIN {C.PLACES_SQL} p ON x >= x1 AND x <= x2 AND y >= y1 AND y <= y2 "
       "WHERE t >= TIMESTAMP '2024-01-10' AND t < TIMESTAMP '2024-01-17' GROUP BY place")
def range_batch_places(spark, sf):
    q = C.places(spark, sf).select(F.col("place").alias("query_id"), "x1", "y1", "x2", "y2", ntz(W["W1"][2].t1).alias("t1"), ntz(W["W1"][2].t2).alias("t2"))
    return rq.range_query_batch(index_of(spark, sf, "ev"), q).groupBy(F.col("query_id").alias("place")).agg(F.count(F.lit(1)).alias("n"))


@query("range_pruned_join", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def range_pruned_join(spark, sf):
    return rq.range_query_pruned(index_of(spark, sf, "ev"), *W["W1"][1:])


@query("range_data_slices", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def range_data_slices(spark, sf):
    config = IndexConfig(block_rows=1000, sample_ratio=0.2, slicing="data", fanouts=(1, 4, 16), spatial="str")
    return rq.range_query(index_of(spark, sf, "ev", config), *W["W1"][1:], strategy="optimal")


SPATIAL = IndexConfig(slicing="all", spatial="str", block_rows=1000, sample_ratio=0.2)


@query("range_spatial_only", f"SELECT * FROM {C.LI_DRIFT_SQL} WHERE {where_sql(*W['W2c'][1:])}")
def range_spatial_only(spark, sf):
    return baselines.spatial_range(index_of(spark, sf, "li_drift", SPATIAL), *W["W2c"][1:])


def _heap(spark, sf, carrier: str) -> baselines.Heap:
    dest, rows = folder(spark, sf, f"heap-{carrier}"), 1000 if carrier == "ev" else 2000
    df = C.CARRIERS[carrier](spark, sf)
    if (key := (spark.sparkContext.applicationId, dest)) not in _BUILT:
        baselines.build_heap(df, dest, rows)
        _BUILT[key] = dest
    return baselines.open_heap(df, dest, rows)


@query("range_heap", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def range_heap(spark, sf):
    return baselines.heap_range(_heap(spark, sf, "ev"), *W["W1"][1:])


@query("range_sql_function", f"SELECT id, x, y, t FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def range_sql_function(spark, sf):
    register_functions(spark)
    C.ev(spark, sf).createOrReplaceTempView("st_ev")
    return spark.sql("SELECT id, x, y, t FROM st_ev WHERE st_overlaps(st_point(x, y, t), st_rectangle(20D, 25D, 60D, 75D), "
                     "st_interval(timestamp_ntz'2024-01-10', timestamp_ntz'2024-01-17'))")


@query("range_table_function", f"SELECT id, x, y, t FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def range_table_function(spark, sf):
    C.ev(spark, sf).createOrReplaceTempView("st_ev")
    register_range_function(spark, "st_ev")
    return spark.sql("SELECT id, x, y, t FROM st_range(20D, 25D, 60D, 75D, timestamp_ntz'2024-01-10', timestamp_ntz'2024-01-17')")


# Joins. Pairs are named by their ids.
def _pair_sql(a: str, b: str, d: float, dt: int | None, extra: str, ids: str = "a.id AS r_id, b.id AS s_id") -> str:
    near = f"(a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {d} * {d}"
    gap = "" if dt is None else f" AND abs(epoch_us(a.t) - epoch_us(b.t)) <= {dt}"
    return f"SELECT {ids} FROM {a} a, {b} b WHERE {near}{gap} AND {extra}"


W5_SQL = _pair_sql(C.EV_SQL, C.EV_SQL, 5.0, DAY, "a.event_type = 'error' AND b.event_type = 'purchase' AND a.t >= TIMESTAMP '2024-01-24' AND a.t < TIMESTAMP '2024-01-31' "
                   "AND b.t >= TIMESTAMP '2024-01-24' AND b.t < TIMESTAMP '2024-01-31'")


def _w5(spark, sf):
    week = rq.range_query(index_of(spark, sf, "ev"), None, W5)
    return week.where("event_type = 'error'"), week.where("event_type = 'purchase'")


@query("join_proximity_ev", W5_SQL)
def join_proximity_ev(spark, sf):
    return sj.st_join(*_w5(spark, sf), 5.0, DAY).select("r_id", "s_id")


@query("join_sweep_ev", W5_SQL)
def join_sweep_ev(spark, sf):
    return sj.st_join(*_w5(spark, sf), 5.0, DAY, local="sweep").select("r_id", "s_id")


@query("join_brute", W5_SQL)
def join_brute(spark, sf):
    return sj.brute_join(*_w5(spark, sf), 5.0, DAY).select("r_id", "s_id")


@query("join_duplicates_removed", W5_SQL)
def join_duplicates_removed(spark, sf):
    return sj.dup_join(*_w5(spark, sf), 5.0, DAY).select("r_id", "s_id")


@query("join_spatial_only", W5_SQL)
def join_spatial_only(spark, sf):
    return baselines.spatial_join(*_w5(spark, sf), 5.0, DAY).select("r_id", "s_id")


@query("join_heap", W5_SQL)
def join_heap(spark, sf):
    rows = _heap(spark, sf, "ev").read()
    return baselines.heap_join(rows.where("event_type = 'error'"), rows.where("event_type = 'purchase'"), 5.0, DAY, None, W5).select("r_id", "s_id")


@query("join_pairs_od", _pair_sql(C.OD_SQL, C.OD_SQL, 1.0, None, "a.id < b.id AND " + " AND ".join(
    f"{p}.x >= 20 AND {p}.x <= 60 AND {p}.y >= 20 AND {p}.y <= 60 AND {p}.t >= TIMESTAMP '1997-06-01' AND {p}.t < TIMESTAMP '1997-10-01'" for p in "ab")))
def join_pairs_od(spark, sf):
    rows = rq.range_query(index_of(spark, sf, "od"), Rect(20, 20, 60, 60), W6)
    return sj.st_self_join(rows, 1.0).select("r_id", "s_id")


_LI_KEY = ", ".join(f"b.{c} AS s_{c}" for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"))


@query("join_two_sets", _pair_sql(C.OD_SQL, C.LI_SQL, 2.0, 7 * DAY, " AND ".join(f"{p}.t >= TIMESTAMP '1997-06-01' AND {p}.t < TIMESTAMP '1997-10-01'" for p in "ab"), f"a.id AS r_id, {_LI_KEY}"))
def join_two_sets(spark, sf):
    pairs = index_of(spark, sf, "od").join(index_of(spark, sf, "li"), 2.0, 7 * DAY, interval=W6)
    return pairs.select("r_id", *[f"s_{c}" for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")])


_SEMI = f"SELECT id FROM {C.EV_SQL} WHERE event_type = 'error' AND t >= TIMESTAMP '2024-01-24' AND t < TIMESTAMP '2024-01-31' AND id {{}} (SELECT r_id FROM ({W5_SQL}))"


@query("join_semi", _SEMI.format("IN"))
def join_semi(spark, sf):
    return sj.st_join(*_w5(spark, sf), 5.0, DAY, how="semi", key=["id"]).select("id")


@query("join_anti", _SEMI.format("NOT IN"))
def join_anti(spark, sf):
    return sj.st_join(*_w5(spark, sf), 5.0, DAY, how="anti", key=["id"]).select("id")


@query("join_left", f"SELECT e.id AS r_id, p.s_id FROM {C.EV_SQL} e LEFT JOIN ({W5_SQL}) p ON e.id = p.r_id WHERE event_type = 'error' AND t >= TIMESTAMP '2024-01-24' AND t < TIMESTAMP '2024-01-31'")
def join_left(spark, sf):
    return sj.st_join(*_w5(spark, sf), 5.0, DAY, how="left", key=["id"]).select("r_id", "s_id")


@query("join_boxes", f"SELECT a.oid AS r_oid, a.day AS r_day, b.oid AS s_oid, b.day AS s_day FROM {C.BOXES_SQL} a, {C.BOXES_SQL} b WHERE a.day = DATE '2024-01-10' "
       "AND b.day = DATE '2024-01-10' AND a.oid < b.oid AND a.x1 <= b.x2 AND b.x1 <= a.x2 AND a.y1 <= b.y2 AND b.y1 <= a.y2 AND a.t1 <= b.t2 AND b.t1 <= a.t2")
def join_boxes(spark, sf):
    day = C.boxes(spark, sf).where("day = DATE'2024-01-10'")
    return sj.st_join_boxes(day, day, 50.0, DAY // 4).where("r_oid < s_oid").select("r_oid", "r_day", "s_oid", "s_day")


@query("join_boxes_all", f"SELECT a.oid AS r_oid, a.day AS r_day, b.oid AS s_oid, b.day AS s_day FROM {C.BOXES_SQL} a, {C.BOXES_SQL} b "
       "WHERE a.oid < b.oid AND a.x1 <= b.x2 AND b.x1 <= a.x2 AND a.y1 <= b.y2 AND b.y1 <= a.y2 AND a.t1 <= b.t2 AND b.t1 <= a.t2")
def join_boxes_all(spark, sf):
    """Every day's boxes; join_boxes is the same join of one day."""
    boxes = C.boxes(spark, sf)
    return sj.st_join_boxes(boxes, boxes, 50.0, DAY // 4).where("r_oid < s_oid").select("r_oid", "r_day", "s_oid", "s_day")


@query("join_three_axes", "SELECT a.vec_id AS r_id, b.vec_id AS s_id FROM embeddings a, embeddings b WHERE a.vec_id < b.vec_id AND "
       + " + ".join(f"(CAST(a.embedding[{i}] AS DOUBLE) - CAST(b.embedding[{i}] AS DOUBLE)) * (CAST(a.embedding[{i}] AS DOUBLE) - CAST(b.embedding[{i}] AS DOUBLE))" for i in (1, 2, 3)) + " <= 0.05 * 0.05")
def join_three_axes(spark, sf):
    """The sweep over three coordinates: strips of the first axis are the buckets, the others are tested in the window."""
    import pandas as pd

    from .functions.shipping import ship_package

    ship_package(spark)
    d, w = 0.05, 0.2
    e = C.emb3(spark, sf).select("id", "a", "b", "c")
    right = e.select(*[F.col(c).alias(f"s_{c}") for c in e.columns]).withColumn("strip", F.floor(F.col("s_a") / w))
    left = e.select(*[F.col(c).alias(f"r_{c}") for c in e.columns])
    left = left.withColumn("strip", F.explode(F.sequence(F.floor((F.col("r_a") - d - 1e-9) / w), F.floor((F.col("r_a") + d + 1e-9) / w))))

    def run(x, y):
        i, j = sj.sweep(x, y, d, None, ("a", "b", "c"))
        return pd.DataFrame({"r_id": x["r_id"].to_numpy()[i], "s_id": y["s_id"].to_numpy()[j]})

    return left.groupBy("strip").cogroup(right.groupBy("strip")).applyInPandas(run, "r_id long, s_id long").where("r_id < s_id")


# Named operations.
WEEK_SQL = "t >= TIMESTAMP '2024-01-10' AND t < TIMESTAMP '2024-01-17'"


@query("knn_ev", f"SELECT id, (x - 35.0::DOUBLE) * (x - 35.0::DOUBLE) + (y - 50.0::DOUBLE) * (y - 50.0::DOUBLE) AS d2 FROM {C.EV_SQL} WHERE {WEEK_SQL} ORDER BY d2, id LIMIT 10")
def knn_ev(spark, sf):
    return named_ops.knn(index_of(spark, sf, "ev"), 35, 50, 10, W["W1"][2]).select("id", "d2")


KJ = "t >= TIMESTAMP '2024-01-10' AND t < TIMESTAMP '2024-01-12'"


@query("knn_join_ev", f"""SELECT a.id AS r_id, b.id AS s_id, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2
 FROM {C.EV_SQL} a, {C.EV_SQL} b WHERE a.event_type = 'error' AND b.event_type = 'purchase' AND {KJ.replace('t >', 'a.t >').replace('t <', 'a.t <')} AND {KJ.replace('t >', 'b.t >').replace('t <', 'b.t <')}
 QUALIFY row_number() OVER (PARTITION BY a.id ORDER BY d2, b.id) <= 3""")
def knn_join_ev(spark, sf):
    days = rq.range_query(index_of(spark, sf, "ev"), None, Interval("2024-01-10", "2024-01-12"))
    return named_ops.knn_join(days.where("event_type = 'error'"), days.where("event_type = 'purchase'"), 3, start=4.0).select("r_id", "s_id", "d2")


@query("knn_join_week_ev", f"""SELECT a.id AS r_id, b.id AS s_id, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2
 FROM {C.EV_SQL} a, {C.EV_SQL} b WHERE a.event_type = 'error' AND b.event_type = 'purchase' AND {WEEK_SQL.replace('t >', 'a.t >').replace('t <', 'a.t <')} AND {WEEK_SQL.replace('t >', 'b.t >').replace('t <', 'b.t <')}
 QUALIFY row_number() OVER (PARTITION BY a.id ORDER BY d2, b.id) <= 3""")
def knn_join_week_ev(spark, sf):
    """The week of knn_ev and rnn_ev; knn_join_ev is the same join of two days."""
    week = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    return named_ops.knn_join(week.where("event_type = 'error'"), week.where("event_type = 'purchase'"), 3, start=4.0).select("r_id", "s_id", "d2")


@query("rnn_ev", f"""WITH p AS (SELECT id, x, y, (x - 35.0::DOUBLE) * (x - 35.0::DOUBLE) + (y - 50.0::DOUBLE) * (y - 50.0::DOUBLE) AS d2 FROM {C.EV_SQL} WHERE {WEEK_SQL})
 SELECT id, d2 FROM p WHERE NOT EXISTS (SELECT 1 FROM p o WHERE o.id <> p.id AND (p.x - o.x) * (p.x - o.x) + (p.y - o.y) * (p.y - o.y) < p.d2)""")
def rnn_ev(spark, sf):
    return named_ops.reverse_nn(rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2]), 35, 50).select("id", "d2")


AGG = IndexConfig(block_rows=1000, sample_ratio=0.2, resolutions=("day", "week", "month"), spatial="kd", value="y")


@query("agg_box", f"SELECT count(*) AS n, CAST(sum(y) AS DOUBLE) AS v_sum, min(y) AS v_min, max(y) AS v_max FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}")
def agg_box(spark, sf):
    return named_ops.agg_range(index_of(spark, sf, "ev", AGG), *W["W1"][1:])


@query("agg_rollup_time", f"SELECT month(t) AS m, day(t) AS d, count(*) AS n FROM {C.EV_SQL} WHERE {WEEK_SQL} GROUP BY ROLLUP (month(t), day(t))")
def agg_rollup_time(spark, sf):
    rows = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    return named_ops.agg_groups(rows, [F.month("t").cast("long").alias("m"), F.dayofmonth("t").cast("long").alias("d")], [F.count(F.lit(1)).alias("n")], "rollup")


@query("agg_cube_place_type", f"SELECT place, event_type, count(*) AS n, count(DISTINCT oid) AS objects FROM {C.EV_SQL} e JOIN {C.PLACES_SQL} p "
       f"ON x >= x1 AND x < x2 AND y >= y1 AND y < y2 WHERE {WEEK_SQL} GROUP BY CUBE (place, event_type)")
def agg_cube_place_type(spark, sf):
    rows = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    x, y = F.col("x"), F.col("y")
    met = rows.join(F.broadcast(C.places(spark, sf)), (x >= F.col("x1")) & (x < F.col("x2")) & (y >= F.col("y1")) & (y < F.col("y2")))
    return named_ops.agg_groups(met, ["place", "event_type"], [F.count(F.lit(1)).alias("n"), F.countDistinct("oid").alias("objects")], "cube")


@query("area_series_ev", f"SELECT slice_lo, count(id) AS n FROM (SELECT unnest(generate_series(TIMESTAMP '2024-01-10', TIMESTAMP '2024-01-16', INTERVAL '1 day')) AS slice_lo) s "
       f"LEFT JOIN (SELECT * FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}) e ON date_trunc('day', t) = slice_lo GROUP BY slice_lo")
def area_series_ev(spark, sf):
    return named_ops.area_series(index_of(spark, sf, "ev"), W["W1"][1], "day", W["W1"][2])


@query("pixel_map_ev", f"SELECT least(floor((x - 20.0) * 8 / 40.0), 7)::INT AS px, least(floor((y - 25.0) * 10 / 50.0), 9)::INT AS py, count(*) AS n FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])} GROUP BY ALL")
def pixel_map_ev(spark, sf):
    return named_ops.pixel_map(rq.range_query(index_of(spark, sf, "ev"), *W["W1"][1:]), W["W1"][1], 8, 10)


@query("trajectory_steps", f"""SELECT id, oid, (x - lag(x) OVER w) * (x - lag(x) OVER w) + (y - lag(y) OVER w) * (y - lag(y) OVER w) AS step2,
 epoch_us(t) - epoch_us(lag(t) OVER w) AS wait_us FROM {C.EV_SQL} WINDOW w AS (PARTITION BY oid ORDER BY t, id)""")
def trajectory_steps(spark, sf):
    return named_ops.trajectory_steps(C.ev(spark, sf)).select("id", "oid", "step2", "wait_us")


@query("sessions", f"""WITH g AS (SELECT oid, t, CASE WHEN epoch_us(t) - epoch_us(lag(t) OVER (PARTITION BY oid ORDER BY t)) < {6 * HOUR} THEN 0 ELSE 1 END AS new FROM {C.EV_SQL}),
 s AS (SELECT oid, t, sum(new) OVER (PARTITION BY oid ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT oid, count(*) AS n, min(t) AS begin, max(t) AS "end" FROM s GROUP BY oid, k""")
def sessions(spark, sf):
    return named_ops.trajectory_sessions(C.ev(spark, sf))


@query("asof_last_event", f"""SELECT id, oid, last_value(CASE WHEN event_type = 'click' THEN id END IGNORE NULLS) OVER w AS last_id FROM {C.EV_SQL}
 WINDOW w AS (PARTITION BY oid ORDER BY t, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) QUALIFY event_type = 'purchase'""")
def asof_last_event(spark, sf):
    return named_ops.asof_last(C.ev(spark, sf), F.col("event_type") == "purchase", F.col("event_type") == "click").select("id", "oid", "last_id")


@query("tumbling_counts", f"SELECT date_trunc('day', t) AS start, event_type, count(*) AS n FROM {C.EV_SQL} GROUP BY ALL")
def tumbling_counts(spark, sf):
    return live.tumbling_counts(C.ev(spark, sf)).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("sliding_counts", f"SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL '6 hours', t) - k * INTERVAL '6 hours' FOR k IN [0, 1, 2, 3]]) AS start FROM {C.EV_SQL}) GROUP BY start")
def sliding_counts(spark, sf):
    return live.sliding_counts(C.ev(spark, sf)).withColumn("start", F.col("start").cast("timestamp_ntz"))


# Index construction.
for _u in ("day", "week", "month", "year"):
    @query(f"slices_time_{_u}", f"SELECT CAST(date_diff('day', DATE '1970-01-01', CAST(date_trunc('{_u}', t) AS DATE)) AS BIGINT) AS slice_id, CAST(count(*) AS DOUBLE) AS n FROM {C.LI_SQL} GROUP BY 1")
    def _slices(spark, sf, unit=_u):
        hist = time_histogram(draw_sample(C.li(spark, sf), 1.0))
        return spark.createDataFrame([(s.slice_id, float(s.n_hat)) for s in slice_by_time(hist, unit)], "slice_id long, n double")


@query("time_histogram", f"SELECT t, CAST(count(*) AS DOUBLE) AS n_hat FROM {C.LI_SQL} GROUP BY t")
def time_histogram_li(spark, sf):
    return time_histogram(draw_sample(C.li(spark, sf), 1.0)).select("t", "n_hat")


@query("slices_data_exact", f"""WITH h AS (SELECT t, count(*) AS n FROM {C.LI_SQL} GROUP BY t), r AS (SELECT t, n, sum(n) OVER (ORDER BY t) AS c, sum(n) OVER () AS total FROM h),
 cuts AS (SELECT DISTINCT (SELECT min(t) FROM r WHERE c > j * total / 10.0) AS cut FROM (SELECT DISTINCT total FROM r), (SELECT unnest(range(1, 10)) AS j))
 SELECT CAST((SELECT count(*) FROM cuts WHERE cut <= t AND cut > (SELECT min(t) FROM h)) AS BIGINT) AS slice_id, CAST(sum(n) AS DOUBLE) AS n FROM h GROUP BY 1""")
def slices_data_exact(spark, sf):
    slices = slice_by_data(time_histogram(draw_sample(C.li(spark, sf), 1.0)), 10)
    return spark.createDataFrame([(s.slice_id, float(s.n_hat)) for s in slices], "slice_id long, n double")


@query("block_slots", f"""WITH h AS (SELECT t, count(*) AS n FROM {C.LI_SQL} GROUP BY t)
 SELECT t, CAST(least(floor(coalesce(sum(n) OVER (ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 16.0 / sum(n) OVER ()), 15) AS INT) AS slot FROM h""")
def block_slots_li(spark, sf):
    return block_slots(time_histogram(draw_sample(C.li(spark, sf), 1.0)), 16).select("t", "slot")


@query("grid_cells_exact", f"""WITH p AS (SELECT *, min(x) OVER () AS xa, max(x) OVER () AS xb, min(y) OVER () AS ya, max(y) OVER () AS yb FROM {C.OD_SQL}),
 c AS (SELECT CASE WHEN x >= xa + 3 * (xb - xa) / 4 THEN 3 WHEN x >= xa + 2 * (xb - xa) / 4 THEN 2 WHEN x >= xa + 1 * (xb - xa) / 4 THEN 1 ELSE 0 END AS i,
        CASE WHEN y >= ya + 3 * (yb - ya) / 4 THEN 3 WHEN y >= ya + 2 * (yb - ya) / 4 THEN 2 WHEN y >= ya + 1 * (yb - ya) / 4 THEN 1 ELSE 0 END AS j FROM p)
 SELECT CAST(i * 4 + j AS INT) AS cell_id, count(*) AS n FROM c GROUP BY ALL""")
def grid_cells_exact(spark, sf):
    return _exact_cells(spark, sf, "grid")


def _exact_cells(spark, sf, method: str):
    from .plans.spatial import assign_cells

    points = C.od(spark, sf).withColumn("slice_id", F.lit(0).cast("long"))
    cells = bulk_load(points.select("slice_id", "x", "y", F.lit(1.0).alias("w")), method, points.count() / 16)
    return assign_cells(points, cells).groupBy("cell_id").agg(F.count(F.lit(1)).alias("n"))


@query("str_cells_exact", f"""WITH p AS (SELECT x, y, row_number() OVER (ORDER BY x) - 1 AS r, count(*) OVER () AS n FROM {C.OD_SQL}),
 xc AS (SELECT DISTINCT x AS cut FROM p, (SELECT unnest([1, 2, 3]) AS j) WHERE r = least(n - 1, CAST(ceil(j * n / 4.0) AS BIGINT))),
 s AS (SELECT x, y, (SELECT count(*) FROM xc WHERE cut <= p.x) AS i FROM p),
 q AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY y) - 1 AS r, count(*) OVER (PARTITION BY i) AS n FROM s),
 yc AS (SELECT DISTINCT i, y AS cut FROM q, (SELECT unnest([1, 2, 3]) AS j) WHERE r = least(n - 1, CAST(ceil(j * n / 4.0) AS BIGINT)))
 SELECT CAST(i * 4 + (SELECT count(*) FROM yc WHERE yc.i = q.i AND cut <= q.y) AS INT) AS cell_id, count(*) AS n FROM q GROUP BY 1""")
def str_cells_exact(spark, sf):
    return _exact_cells(spark, sf, "str")


@query("layer_completeness", f"SELECT unnest(['day', 'month', 'week']) AS layer, n, ids FROM (SELECT count(*) AS n, CAST(sum(id) AS BIGINT) AS ids FROM {C.EV_SQL})")
def layer_completeness(spark, sf):
    index = index_of(spark, sf, "ev")
    parts = [index.layer(k).agg(F.lit(k).alias("layer"), F.count(F.lit(1)).alias("n"), F.sum("id").alias("ids")) for k in index.layers]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


@query("refresh_append", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(Rect(20, 25, 60, 75), Interval('2024-01-18', '2024-01-26'))}")
def refresh_append(spark, sf):
    dest = folder(spark, sf, "refresh")
    events = C.ev(spark, sf)
    if (key := (spark.sparkContext.applicationId, dest)) not in _BUILT:
        cut = ntz(Interval("2024-01-21", "2024-01-21").t1)
        index = build_index(events.where(F.col("t") < cut), dest, SHAPES["ev"])
        for day in range(10):
            lo = Interval("2024-01-21", "2024-01-22").t1 + day * DAY
            append_batch(index, events.where((F.col("t") >= ntz(lo)) & (F.col("t") < ntz(lo + DAY))), day + 1)
        _BUILT[key] = dest
    return rq.range_query(open_index(spark, dest), Rect(20, 25, 60, 75), Interval("2024-01-18", "2024-01-26"))


@query("compare_engines")
def compare_engines(spark, sf):
    """Partitions, objects, refinement and seconds of the three engines on the drifting carrier. Seconds vary, so no SQL."""
    makers = [lambda: index_of(spark, sf, "li_drift"), lambda: index_of(spark, sf, "li_drift", SPATIAL), lambda: _heap(spark, sf, "li_drift")]
    layered, spatial, heap = at_once(spark, lambda make: make(), makers)
    return measures.compare(heap, spatial, layered, *W["W2c"][1:], runs=1)


@query("manifest_balance")
def manifest_balance(spark, sf):
    """Skew of slices and cells per layer; tiles rest on a sample, so no SQL."""
    return measures.balance(index_of(spark, sf, "li"))


@query("level_costs")
def level_costs(spark, sf):
    """What each level and each mixed strategy would read for one quarter: slices, partitions, rows."""
    index = index_of(spark, sf, "od")
    rows = []
    for strategy in (*[f"level:{x}" for x in index.layers], "single", "greedy", "optimal"):
        s = rq.plan_range(index, None, LEVELS, strategy).stats()
        rows.append((strategy, s["slices"], s["partitions"], s["rows"], float(s["mean_used"])))
    return spark.createDataFrame(rows, "strategy string, slices long, partitions long, rows_read long, mean_used double")


# What users need around the methods.
@query("trailing_hour_count", f"""SELECT id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(t) RANGE BETWEEN {HOUR} PRECEDING AND CURRENT ROW) AS n FROM {C.EV_SQL}""")
def trailing_hour_count(spark, sf):
    from pyspark.sql import Window

    from .functions.types import t_us

    by = Window.partitionBy("event_type").orderBy("us").rangeBetween(-HOUR, 0)
    return C.ev(spark, sf).withColumn("us", t_us()).select("id", F.count(F.lit(1)).over(by).alias("n"))


@query("top_values_per_day", f"SELECT CAST(t AS DATE) AS day, id, x, rank FROM (SELECT *, row_number() OVER (PARTITION BY CAST(t AS DATE) ORDER BY x DESC, id) AS rank FROM {C.EV_SQL}) WHERE rank <= 3")
def top_values_per_day(spark, sf):
    from pyspark.sql import Window

    day = F.to_date("t")
    ranked = C.ev(spark, sf).withColumn("day", day).withColumn("rank", F.row_number().over(Window.partitionBy("day").orderBy(F.desc("x"), "id")))
    return ranked.where("rank <= 3").select("day", "id", "x", F.col("rank").cast("long").alias("rank"))


@query("pivot_types_per_day", "SELECT CAST(t AS DATE) AS day, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS {k}" for k in ("click", "error", "purchase", "signup", "view"))
       + f" FROM {C.EV_SQL} GROUP BY 1")
def pivot_types_per_day(spark, sf):
    kinds = ["click", "error", "purchase", "signup", "view"]
    return C.ev(spark, sf).groupBy(F.to_date("t").alias("day")).pivot("event_type", kinds).agg(F.count(F.lit(1))).na.fill(0, kinds)


@query("grouping_sets_place", f"SELECT region, event_type, CAST(GROUPING(region, event_type) AS BIGINT) AS g, count(*) AS n FROM {C.EV_SQL} e JOIN {C.PLACES_SQL} p ON x >= x1 AND x < x2 AND y >= y1 AND y < y2 "
       "GROUP BY GROUPING SETS ((region), (event_type), ())")
def grouping_sets_place(spark, sf):
    C.ev(spark, sf).createOrReplaceTempView("st_ev")
    C.places(spark, sf).createOrReplaceTempView("st_places")
    return spark.sql("SELECT region, event_type, grouping_id(region, event_type) AS g, count(*) AS n FROM st_ev JOIN st_places ON x >= x1 AND x < x2 AND y >= y1 AND y < y2 "
                     "GROUP BY GROUPING SETS ((region), (event_type), ())")


@query("objects_without_errors", f"SELECT DISTINCT oid FROM {C.EV_SQL} e WHERE {WEEK_SQL} AND NOT EXISTS (SELECT 1 FROM {C.EV_SQL} o WHERE o.oid = e.oid AND o.event_type = 'error' AND o.t >= TIMESTAMP '2024-01-10' AND o.t < TIMESTAMP '2024-01-17')")
def objects_without_errors(spark, sf):
    week = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    return week.select("oid").distinct().join(week.where("event_type = 'error'").select("oid").distinct(), "oid", "left_anti")


@query("levels_differ", "SELECT 'day' AS layer, CAST(0 AS BIGINT) AS n UNION ALL SELECT 'week', 0 UNION ALL SELECT 'month', 0")
def levels_differ(spark, sf):
    """Rows by which each level's answer differs from the heap's, as multisets."""
    heap = baselines.heap_range(_heap(spark, sf, "ev"), *W["W1"][1:])
    index = index_of(spark, sf, "ev")
    out = None
    for layer in index.layers:
        mine = rq.range_query(index, *W["W1"][1:], strategy=f"level:{layer}")
        n = mine.exceptAll(heap).union(heap.exceptAll(mine)).agg(F.lit(layer).alias("layer"), F.count(F.lit(1)).alias("n"))
        out = n if out is None else out.union(n)
    return out


@query("trajectory_boxes", f"SELECT oid, day, x1, x2, y1, y2, t1, t2, n FROM {C.BOXES_SQL}")
def trajectory_boxes(spark, sf):
    return C.boxes(spark, sf)
