"""Further experiment workloads: generated queries, the matrix of builds, engine reports, ablations, and functions around them."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.sqlfuncs import register_functions, register_index_function
from .functions.types import Interval, Rect, last, ntz
from .operators import baselines, box_index, measures, named_ops, range_query as rq, st_join as sj
from .operators.index import append_batch, build_index, compact, compact_layers, open_index
from .plans.config import IndexConfig
from .plans.sampling import draw_sample, time_histogram
from .plans.slicing import slice_by_data, slice_id_of
from .plans.spatial import assign_cells, bulk_load
from .sources import carriers as C
from .sources.loader import load_points
from .streaming import maintenance as live
from .workloads import _BUILT, DAY, ORACLES, OPEN, QUERIES, SHAPES, SPATIAL, SQL_OF, W, W5, W5_SQL, WEEK_SQL, _heap, at_once, folder, index_of, query, where_sql

W1_SQL = f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])}"


def built(spark: SparkSession, sf: str, name: str, make) -> str:
    """The folder of a derived table or index, made at its first use in this application."""
    dest = folder(spark, sf, name)
    if (key := (spark.sparkContext.applicationId, dest)) not in _BUILT:
        make(dest)
        _BUILT[key] = dest
    return dest


# Ways to ask for a range.


@query("range_index_function", f"SELECT id, x, y, t FROM ({W1_SQL})")
def range_index_function(spark, sf):
    """The SQL table function over the index: the manifest prunes the layer's partitions."""
    register_index_function(spark, index_of(spark, sf, "ev"), "st_range_indexed")
    return spark.sql("SELECT id, x, y, t FROM st_range_indexed(20D, 25D, 60D, 75D, timestamp_ntz'2024-01-10', timestamp_ntz'2024-01-17')")


@query("range_scalar_times", f"SELECT id, x, y, t FROM {C.EV_SQL} WHERE {where_sql(W['W1'][1], OPEN)}")
def range_scalar_times(spark, sf):
    """A rectangle test and two comparisons of time, as an engine without space-time types spells it."""
    register_functions(spark)
    C.ev(spark, sf).createOrReplaceTempView("st_ev")
    return spark.sql("SELECT id, x, y, t FROM st_ev WHERE st_contains(st_rectangle(20D, 25D, 60D, 75D), x, y) AND t > timestamp_ntz'2024-01-10' AND t < timestamp_ntz'2024-01-17'")


@query("range_geometry_kinds", f"SELECT oid, day, x2 >= 20 AND x1 <= 60 AND y2 >= 25 AND y1 <= 75 AS in_place, t2 >= TIMESTAMP '2024-01-10' AND t1 <= TIMESTAMP '2024-01-17' AS in_time, "
       f"x2 >= 20 AND x1 <= 60 AND y2 >= 25 AND y1 <= 75 AND t2 >= TIMESTAMP '2024-01-10' AND t1 <= TIMESTAMP '2024-01-17' AS in_both FROM {C.BOXES_SQL}")
def range_geometry_kinds(spark, sf):
    register_functions(spark)
    C.boxes(spark, sf).createOrReplaceTempView("st_boxes")
    rect, iv = "st_rectangle(20D, 25D, 60D, 75D)", "st_interval(timestamp_ntz'2024-01-10', timestamp_ntz'2024-01-17')"
    own, when = "st_rectangle(x1, y1, x2, y2)", "st_interval(t1, t2)"
    return spark.sql(f"SELECT oid, day, rect_overlaps({own}, {rect}) AS in_place, iv_overlaps({when}, {iv}) AS in_time, box_overlaps({own}, {when}, {rect}, {iv}) AS in_both FROM st_boxes")


for _name, _config in (("range_time_only", IndexConfig(block_rows=1000, sample_ratio=0.2, resolutions=("day",), spatial="none")),
                       ("range_flat", IndexConfig(block_rows=1000, sample_ratio=0.2, resolutions=("month",), spatial="kd"))):
    query(_name, W1_SQL)(lambda spark, sf, config=_config: rq.range_query(index_of(spark, sf, "ev", config), *W["W1"][1:]))


def _box_layers(spark, sf) -> box_index.BoxLayers:
    dest = built(spark, sf, "box-layers", lambda d: box_index.build_box_layers(C.boxes(spark, sf), d, ("day", "week", "month"), "kd", 200))
    return box_index.BoxLayers(spark, dest)


for _s in ("auto", "day", "week", "month"):
    query(f"range_boxes_{_s}", f"SELECT * FROM {C.BOXES_SQL} WHERE x2 >= 20 AND x1 <= 60 AND y2 >= 25 AND y1 <= 75 AND t2 >= TIMESTAMP '2024-01-10' AND t1 < TIMESTAMP '2024-01-17'")(
        lambda spark, sf, layer=_s: box_index.box_layers_query(_box_layers(spark, sf), *W["W1"][1:], layer=None if layer == "auto" else layer))


# Joins.


def _indexed_w5(spark, sf, **kw) -> DataFrame:
    index = index_of(spark, sf, "ev")
    kinds = (F.col("r_event_type") == "error") & (F.col("s_event_type") == "purchase")
    return index.join(index, 5.0, DAY, interval=W5, where=kinds, **kw).select("r_id", "s_id")


query("join_index_buckets", W5_SQL)(lambda spark, sf: _indexed_w5(spark, sf, buckets="index"))
query("join_side_choice", W5_SQL)(lambda spark, sf: _indexed_w5(spark, sf, replicate="auto"))
query("join_copied_right", W5_SQL)(lambda spark, sf: _indexed_w5(spark, sf, replicate="right"))


@query("join_spatial_index", W5_SQL)
def join_spatial_index(spark, sf):
    """The spatial-only join on the spatial-only index: nothing is pruned by time, pairs are tested for it at the end."""
    rows = index_of(spark, sf, "ev", SPATIAL).filter_overlaps(None, None, strategy="level:all")
    return baselines.spatial_join(rows.where("event_type = 'error'"), rows.where("event_type = 'purchase'"), 5.0, DAY, None, W5).select("r_id", "s_id")


for _hint in ("merge", "shuffle_hash"):
    @query(f"join_by_{_hint}", W5_SQL)
    def _hinted(spark, sf, hint=_hint):
        week = rq.range_query(index_of(spark, sf, "ev"), None, W5)
        a, b = (sj._prefixed(week.where(f"event_type = '{kind}'"), p) for kind, p in (("error", "r_"), ("purchase", "s_")))
        w, wt = sj.widths(5.0, DAY)
        pairs = sj.spread(a, "r_", 5.0, DAY, w, wt).join(sj.place(b, "s_", w, wt).hint(hint), ["bx", "by", "bt"])
        return pairs.where(sj.theta(5.0, DAY)).select("r_id", "s_id")


# Generated queries: spans and selectivities, drawn with a seed as fractions of the data's extent.
SPANS, SELECTIVITIES = (1, 7, 30, 90, 365), (0.001, 0.01, 0.1)


def generated(seed: int = 42, each: int = 1) -> list[tuple]:
    """(query_id, side, place in x, place in y, place in time, span in days): side and places as fractions of the extent. A
    square of the side holds the selectivity's share of the area."""
    rng = random.Random(seed)
    out = []
    for span in SPANS:
        for share in SELECTIVITIES:
            for _ in range(each):
                out.append((len(out), round(share**0.5, 6), *(round(rng.random(), 6) for _ in range(3)), span))
    return out


def windows(extent, queries: list[tuple]) -> list[tuple[int, Rect, Interval]]:
    """Rectangles and intervals within an extent (x_lo, x_hi, y_lo, y_hi, t_lo, t_hi in microseconds)."""
    x_lo, x_hi, y_lo, y_hi, t_lo, t_hi = extent
    out = []
    for i, side, px, py, pt, span in queries:
        w, h = (x_hi - x_lo) * side, (y_hi - y_lo) * side
        x1, y1 = x_lo + (x_hi - x_lo - w) * px, y_lo + (y_hi - y_lo - h) * py
        t1 = t_lo + int((t_hi - t_lo) * pt)
        out.append((i, Rect(x1, y1, x1 + w, y1 + h), Interval(t1, t1 + span * DAY)))
    return out


def _generated_sql(carrier: str) -> str:
    rows = ", ".join(f"({i}, {side}::DOUBLE, {px}::DOUBLE, {py}::DOUBLE, {pt}::DOUBLE, {span})" for i, side, px, py, pt, span in generated())
    return f"""WITH p AS (SELECT x::DOUBLE AS x, y::DOUBLE AS y, epoch_us(t) AS us FROM {SQL_OF[carrier]}),
 e AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, min(us) AS t0, max(us) AS t1 FROM p),
 q AS (SELECT * FROM (VALUES {rows}) AS v(query_id, side, px, py, pt, span)),
 b AS (SELECT query_id, (x1 - x0) * side AS w, (y1 - y0) * side AS h, x0 + (x1 - x0 - (x1 - x0) * side) * px AS xa, y0 + (y1 - y0 - (y1 - y0) * side) * py AS ya,
   t0 + CAST(trunc(CAST(t1 - t0 AS DOUBLE) * pt) AS BIGINT) AS ta, span FROM q, e)
 SELECT query_id::BIGINT AS query_id, count(us) AS n FROM b LEFT JOIN p ON x >= xa AND x <= xa + w AND y >= ya AND y <= ya + h AND us >= ta AND us < ta + span * {DAY}::BIGINT GROUP BY query_id"""


def run_generated(index, seed: int = 42) -> DataFrame:
    """(query_id, n) of the generated queries on an index; the extent comes from the manifest."""
    ends = index.manifest.where(F.col("layer") == index.holder()).agg(*[f(c) for f, c in ((F.min, "x_min"), (F.max, "x_max"), (F.min, "y_min"), (F.max, "y_max"), (F.min, "t_min"), (F.max, "t_max"))]).first()
    out = None
    for i, rect, iv in windows(tuple(ends), generated(seed)):
        one = rq.range_query(index, rect, iv, "optimal").agg(F.lit(i).cast("long").alias("query_id"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.union(one)
    return out


for _c in ("ev", "li", "od"):
    query(f"workload_generated_{_c}", _generated_sql(_c))(lambda spark, sf, carrier=_c: run_generated(index_of(spark, sf, carrier)))


# Builds and engines.
def _matrix(carrier: str):
    def run(spark, sf):
        def one(kind):
            slicing, loader = kind
            config = IndexConfig(block_rows=2000, sample_ratio=0.2, slicing=slicing, spatial=loader, resolutions=("month", "year"), fanouts=(2, 8))
            index = index_of(spark, sf, carrier, config)
            sizes = {r["layer"]: r["n"] for r in index.manifest.groupBy("layer").agg(F.sum("n_rows").alias("n")).collect()}
            out = rq.range_query(index, *MATRIX[carrier], strategy="optimal").count()
            return [(slicing, loader, rank, sizes.get(layer, 0), out) for rank, layer in enumerate(index.layers)]

        rows = sum(at_once(spark, one, [(s, loader) for s in ("time", "data") for loader in ("grid", "str", "quad", "kd")]), [])
        return spark.createDataFrame(rows, "slicing string, loader string, layer_rank long, n_rows long, returned long")

    return run


MATRIX = {"ev": W["W1"][1:], "li": W["W2a"][1:], "li_drift": W["W2c"][1:]}
for _c in MATRIX:
    query(f"build_matrix_{_c}", f"SELECT slicing, loader, layer_rank::BIGINT AS layer_rank, (SELECT count(*) FROM {SQL_OF[_c]}) AS n_rows, "
          f"(SELECT count(*) FROM {SQL_OF[_c]} WHERE {where_sql(*MATRIX[_c])}) AS returned FROM (SELECT unnest(['time', 'data']) AS slicing), "
          "(SELECT unnest(['grid', 'str', 'quad', 'kd']) AS loader), (SELECT unnest([0, 1]) AS layer_rank)")(_matrix(_c))


@query("tiles_hold_their_points", f"SELECT loader, n, 0::BIGINT AS outside, n AS placed FROM (SELECT unnest(['grid', 'str', 'quad', 'kd', 'none']) AS loader), (SELECT count(*) AS n FROM {C.OD_SQL})")
def tiles_hold_their_points(spark, sf):
    """For each loader: points, points outside the tile of their cell, and points placed once."""
    points = C.od(spark, sf).withColumn("slice_id", F.lit(0).cast("long"))
    block, out = points.count() / 16, None
    for loader in ("grid", "str", "quad", "kd", "none"):
        cells = bulk_load(points.select("slice_id", "x", "y", F.lit(1.0).alias("w")), loader, block)
        met = assign_cells(points, cells).join(F.broadcast(cells), ["slice_id", "cell_id"])
        inside = (F.col("x") >= F.col("x_lo")) & (F.col("x") < F.col("x_hi")) & (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi"))
        one = met.agg(F.lit(loader).alias("loader"), F.count(F.lit(1)).alias("n"), F.sum((~inside).cast("long")).alias("outside"), F.countDistinct("id").alias("placed"))
        out = one if out is None else out.union(one)
    return out


def engine_rows(spark, sf) -> list[tuple]:
    """(workload, engine, partitions_total, partitions_selected, scanned, returned, refinement_pct) of the three engines."""
    rows = []
    wanted = {**W, "W3": ("od", Rect(10, 10, 60, 60), "3 months"), "W4": ("ev", Rect(0, 40, 50, 80), "7 days")}
    carriers = sorted({carrier for carrier, _, _ in wanted.values()})
    plain = {c: SPATIAL if c in ("li_drift", "ev") else IndexConfig(slicing="all", spatial="str", block_rows=2000, sample_ratio=0.2) for c in carriers}
    needed = [(c, config) for c in carriers for config in (SHAPES[c], plain[c], None)]  # None: the heap
    engines = dict(zip(needed, at_once(spark, lambda n: index_of(spark, sf, *n) if n[1] else _heap(spark, sf, n[0]), needed)))
    for name, (carrier, rect, iv) in sorted(wanted.items()):
        layered, spatial = engines[carrier, SHAPES[carrier]], engines[carrier, plain[carrier]]
        interval = last(iv, layered.max_time()) if isinstance(iv, str) else iv
        for r in measures.engine_costs(engines[carrier, None], spatial, layered, rect, interval):
            rows.append((name, r["engine"], r["partitions_total"], r["partitions_selected"], r["scanned"], r["returned"], float(r["refinement_pct"])))
    return rows


_COUNTS = {**{k: f"(SELECT count(*) FROM {SQL_OF[c]} WHERE {where_sql(r, i)})" for k, (c, r, i) in W.items()},
           "W3": f"(SELECT count(*) FROM {C.OD_SQL} WHERE x >= 10 AND x <= 60 AND y >= 10 AND y <= 60 AND t >= (SELECT max(t) FROM {C.OD_SQL}) - INTERVAL '3 months')",
           "W4": f"(SELECT count(*) FROM {C.EV_SQL} WHERE x >= 0 AND x <= 50 AND y >= 40 AND y <= 80 AND t >= (SELECT max(ts) FROM events) - INTERVAL '7 days')"}
_SIZES = {"W1": "ev", "W2a": "li", "W2b": "od", "W2c": "li_drift", "W3": "od", "W4": "ev"}


@query("engine_report", " UNION ALL ".join(
    f"SELECT '{k}' AS workload, engine, {c} AS returned, CASE WHEN engine = 'heap' THEN (SELECT count(*) FROM {SQL_OF[_SIZES[k]]}) END AS scanned_by_heap, true AS in_order "
    "FROM (SELECT unnest(['heap', 'spatial_only', 'layered']) AS engine)" for k, c in sorted(_COUNTS.items())))
def engine_report(spark, sf):
    """Answers of the three engines, and whether what they select and scan falls from heap to spatial-only to layered."""
    rows = engine_rows(spark, sf)
    by = {}
    for r in rows:
        by.setdefault(r[0], {})[r[1]] = r
    order = {k: v["heap"][4] >= v["spatial_only"][4] >= v["layered"][4] for k, v in by.items()}
    return spark.createDataFrame([(r[0], r[1], r[5], r[4] if r[1] == "heap" else None, order[r[0]]) for r in rows],
                                 "workload string, engine string, returned long, scanned_by_heap long, in_order boolean")


@query("engine_costs")
def engine_costs(spark, sf):
    """What each engine selects and scans for each workload; partitions rest on samples, so no SQL."""
    return spark.createDataFrame(engine_rows(spark, sf), "workload string, engine string, partitions_total long, partitions_selected long, scanned long, returned long, refinement_pct double")


@query("refresh_compact_append", f"SELECT * FROM {C.EV_SQL} WHERE {where_sql(Rect(20, 25, 60, 75), Interval('2024-01-18', '2024-01-26'))}")
def refresh_compact_append(spark, sf):
    """Build, append, compact, append, the same batch once more, compact again."""
    def make(dest):
        events, at = C.ev(spark, sf), lambda day: ntz(Interval("2024-01-01", "2024-01-02").t1 + day * DAY)
        index = build_index(events.where(F.col("t") < at(18)), dest, IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "week", "month"), spatial="kd"))
        cut = lambda lo, hi: events.where((F.col("t") >= at(lo)) & (F.col("t") < at(hi)))
        append_batch(index, cut(18, 22), 1)
        compact(index, "month", 1.0, 50)
        append_batch(index, cut(22, 25), 2)
        append_batch(index, cut(22, 60), 2)
        compact_layers(index, ("week", "month"), 1.0, 50)

    return rq.range_query(open_index(spark, built(spark, sf, "refresh-compact", make)), Rect(20, 25, 60, 75), Interval("2024-01-18", "2024-01-26"))


@query("load_trajectory_file", f"SELECT id, x, y, t FROM ({W1_SQL})")
def load_trajectory_file(spark, sf):
    """Positions written as text, loaded with named place and time columns, indexed, queried."""
    def make(dest):
        C.ev(spark, sf).select(F.col("id").alias("trip"), F.col("x").alias("lon"), F.col("y").alias("lat"), F.date_format("t", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS").alias("at")).write.csv(f"{dest}/csv", header=True)
        points = load_points(spark, f"{dest}/csv", "csv", ("lon", "lat"), "at", "trip", "trip long, lon double, lat double, at string", header=True)
        build_index(points, f"{dest}/index", SHAPES["ev"])

    return rq.range_query(open_index(spark, f"{built(spark, sf, 'trajectory-file', make)}/index"), *W["W1"][1:]).select("id", "x", "y", "t")


@query("wide_and_narrow", f"SELECT 'wide' AS dataset, count(*) AS n FROM {C.EV_SQL} WHERE {where_sql(*W['W1'][1:])} UNION ALL SELECT 'narrow', count(*) FROM {C.LI_SQL} WHERE {where_sql(*W['W2a'][1:])}")
def wide_and_narrow(spark, sf):
    """The same kind of query on records that carry documents and on narrow ones; only the columns asked for are read."""
    wide = rq.range_query(index_of(spark, sf, "geo_docs"), *W["W1"][1:], columns=["id"]).agg(F.lit("wide").alias("dataset"), F.count(F.lit(1)).alias("n"))
    narrow = rq.range_query(index_of(spark, sf, "li"), *W["W2a"][1:], columns=["l_orderkey"]).agg(F.lit("narrow").alias("dataset"), F.count(F.lit(1)).alias("n"))
    return wide.union(narrow)


# Named operations.


@query("agg_place_day", f"SELECT place, CAST(t AS DATE) AS day, count(*) AS n, round(sum(x), 6) AS total FROM {C.EV_SQL} e JOIN {C.PLACES_SQL} p ON x >= x1 AND x < x2 AND y >= y1 AND y < y2 WHERE {WEEK_SQL} GROUP BY ALL")
def agg_place_day(spark, sf):
    rows = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    x, y = F.col("x"), F.col("y")
    met = rows.join(F.broadcast(C.places(spark, sf)), (x >= F.col("x1")) & (x < F.col("x2")) & (y >= F.col("y1")) & (y < F.col("y2")))
    return named_ops.agg_groups(met, ["place", F.to_date("t").alias("day")], [F.count(F.lit(1)).alias("n"), F.round(F.sum("x"), 6).alias("total")])


RNN_AT = [(10, 10), (50, 50), (90, 10), (30, 70), (70, 90), (95, 95), (2, 50)]
_RNN_SET = f"(SELECT id, x, y FROM {C.EV_SQL} WHERE event_type = 'error' AND t >= TIMESTAMP '2024-01-10' AND t < TIMESTAMP '2024-01-12')"


@query("rnn_sparse", " UNION ALL ".join(
    f"SELECT {k} AS query_id, id FROM {_RNN_SET} p WHERE NOT EXISTS (SELECT 1 FROM {_RNN_SET} o WHERE o.id <> p.id AND (p.x - o.x) * (p.x - o.x) + (p.y - o.y) * (p.y - o.y) "
    f"< (p.x - {x}.0::DOUBLE) * (p.x - {x}.0::DOUBLE) + (p.y - {y}.0::DOUBLE) * (p.y - {y}.0::DOUBLE))" for k, (x, y) in enumerate(RNN_AT)))
def rnn_sparse(spark, sf):
    """Reverse neighbours among few points, where there are some."""
    two = rq.range_query(index_of(spark, sf, "ev"), None, Interval("2024-01-10", "2024-01-12")).where("event_type = 'error'")
    out = None
    for k, (x, y) in enumerate(RNN_AT):
        one = named_ops.reverse_nn(two, x, y).select(F.lit(k).alias("query_id"), "id")
        out = one if out is None else out.union(one)
    return out


@query("rnn_rivals", f"""WITH p AS (SELECT id, event_type, x, y, (x - 35.0::DOUBLE) * (x - 35.0::DOUBLE) + (y - 50.0::DOUBLE) * (y - 50.0::DOUBLE) AS d2 FROM {C.EV_SQL} WHERE {WEEK_SQL})
 SELECT id FROM p WHERE event_type = 'error' AND NOT EXISTS (SELECT 1 FROM p o WHERE o.event_type = 'signup' AND (p.x - o.x) * (p.x - o.x) + (p.y - o.y) * (p.y - o.y) < p.d2)""")
def rnn_rivals(spark, sf):
    week = rq.range_query(index_of(spark, sf, "ev"), None, W["W1"][2])
    return named_ops.reverse_nn(week.where("event_type = 'error'"), 35, 50, rivals=week.where("event_type = 'signup'")).select("id")


@query("knn_space_time", f"SELECT id FROM {C.EV_SQL} WHERE {WEEK_SQL} ORDER BY (x - 35.0::DOUBLE) * (x - 35.0::DOUBLE) + (y - 50.0::DOUBLE) * (y - 50.0::DOUBLE) "
       "+ pow(CAST(epoch_us(t) - 1705104000000000 AS DOUBLE) / 1000000.0 * 0.0001, 2), id LIMIT 10")
def knn_space_time(spark, sf):
    return named_ops.knn(index_of(spark, sf, "ev"), 35, 50, 10, W["W1"][2], time_weight=0.0001, at=1_705_104_000_000_000).select("id")


@query("sample_error_exact", f"WITH n AS (SELECT count(*) AS n FROM {C.LI_SQL}) SELECT 0.0::DOUBLE AS worst, n AS total FROM n")
def sample_error_exact(spark, sf):
    """The error of slice sizes estimated from a sample of everything is nought; a smaller sample's is a measure without SQL."""
    points = C.li(spark, sf)
    slices = slice_by_data(time_histogram(draw_sample(points, 1.0)), 10)
    true = points.groupBy(slice_id_of(slices).alias("slice_id")).agg(F.count(F.lit(1)).alias("n"))
    estimated = spark.createDataFrame([(s.slice_id, float(s.n_hat)) for s in slices], "slice_id long, n_hat double")
    return measures.sample_error(estimated, true).agg(F.max("error").alias("worst"), F.sum("n").alias("total"))


# Functions around the methods.


@query("late_rows_ev", f"SELECT count(*) FILTER (WHERE t >= TIMESTAMP '2024-01-20') AS in_time, count(*) FILTER (WHERE t < TIMESTAMP '2024-01-20') AS late FROM {C.EV_SQL}")
def late_rows_ev(spark, sf):
    return live.late_rows(C.ev(spark, sf), 1_705_708_800_000)


@query("approximate_objects", f"SELECT event_type, count(DISTINCT oid) AS objects, true AS near, quantile_cont(x, 0.5) AS median FROM {C.EV_SQL} GROUP BY event_type")
def approximate_objects(spark, sf):
    """Sketched against exact: distinct objects within five standard errors, percentiles within their rank's error."""
    exact, rough = F.countDistinct("oid"), F.approx_count_distinct("oid", 0.02)
    rank = lambda v: F.avg((F.col("x") <= v).cast("double"))
    ev = C.ev(spark, sf)
    both = ev.groupBy("event_type").agg(exact.alias("objects"), rough.alias("rough"), F.percentile("x", F.lit(0.5)).alias("median"), F.approx_percentile("x", F.lit(0.5), F.lit(100)).alias("about"))
    ranks = ev.join(F.broadcast(both.select("event_type", "about")), "event_type").groupBy("event_type").agg(rank(F.col("about")).alias("rank"))
    near = (F.abs(F.col("rough") - F.col("objects")) <= F.greatest(F.lit(1.0), 0.1 * F.col("objects"))) & (F.abs(F.col("rank") - 0.5) <= 0.03)
    return both.join(ranks, "event_type").select("event_type", "objects", near.alias("near"), "median")


@query("text_filters", "SELECT doc_id, lower(substr(text, 1, 12)) AS head, length(text) AS n, regexp_extract(text, '([A-Z][a-z]+)', 1) AS name, text LIKE '%the%' AS has_the, "
       "regexp_matches(text, '[0-9]{3}') AS digits, len(string_split(source, '_')) AS parts, concat_ws('/', lang, source) AS path, printf('%05d-%s', doc_id, lang) AS label "
       "FROM documents WHERE text IS NOT NULL AND lang IS NOT NULL AND source IS NOT NULL")
def text_filters(spark, sf):
    d = C.read(spark, sf, "documents").where("text is not null and lang is not null and source is not null")
    return d.select("doc_id", F.lower(F.substring("text", 1, 12)).alias("head"), F.length("text").cast("long").alias("n"), F.regexp_extract("text", "([A-Z][a-z]+)", 1).alias("name"),
                    F.col("text").like("%the%").alias("has_the"), F.col("text").rlike("[0-9]{3}").alias("digits"), F.size(F.split("source", "_")).cast("long").alias("parts"),
                    F.concat_ws("/", "lang", "source").alias("path"), F.format_string("%05d-%s", "doc_id", "lang").alias("label"))


@query("type_count_maps", f"WITH c AS (SELECT CAST(t AS DATE) AS day, event_type AS k, count(*) AS n FROM {C.EV_SQL} GROUP BY ALL) SELECT day, string_agg(k, ',' ORDER BY k) AS kinds, "
       "max(n) FILTER (WHERE k = 'click') AS clicks, count(*) FILTER (WHERE n > 60) AS busy FROM c GROUP BY day")
def type_count_maps(spark, sf):
    counts = C.ev(spark, sf).groupBy(F.to_date("t").alias("day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("day").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("day", F.array_join(F.array_sort(F.map_keys("m")), ",").alias("kinds"), F.element_at("m", F.lit("click")).alias("clicks"),
                       F.size(F.map_filter("m", lambda _, n: n > 60)).cast("long").alias("busy"))


@query("type_report", f"SELECT event_type, count(*) FILTER (WHERE x > 50) AS high, arg_max(id, (x, id)) AS top, arg_min(id, (x, id)) AS low, round(stddev_samp(x), 6) AS spread, "
       f"round(corr(x, y), 6) AS together, bit_or(oid) AS bits FROM {C.EV_SQL} GROUP BY event_type")
def type_report(spark, sf):
    at = F.struct("x", "id")
    return C.ev(spark, sf).groupBy("event_type").agg(
        F.count_if(F.col("x") > 50).alias("high"), F.max_by("id", at).alias("top"), F.min_by("id", at).alias("low"), F.round(F.stddev("x"), 6).alias("spread"),
        F.round(F.corr("x", "y"), 6).alias("together"), F.bit_or("oid").alias("bits"))


@query("ranks_per_day", f"""SELECT id, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 9) AS p, ntile(4) OVER v AS quarter,
 lead(id) OVER v AS after, first_value(id) OVER (PARTITION BY CAST(t AS DATE) ORDER BY x, id) AS lowest, nth_value(id, 2) OVER (PARTITION BY CAST(t AS DATE) ORDER BY x, id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second
 FROM {C.EV_SQL} WINDOW w AS (PARTITION BY CAST(t AS DATE) ORDER BY floor(x)), v AS (PARTITION BY CAST(t AS DATE) ORDER BY x, id)""")
def ranks_per_day(spark, sf):
    day = F.to_date("t")
    w, v = Window.partitionBy(day).orderBy(F.floor("x")), Window.partitionBy(day).orderBy("x", "id")
    whole = v.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return C.ev(spark, sf).select(
        "id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.round(F.percent_rank().over(w), 9).alias("p"),
        F.ntile(4).over(v).cast("long").alias("quarter"), F.lead("id").over(v).alias("after"), F.first("id").over(v).alias("lowest"), F.nth_value("id", 2).over(whole).alias("second"))


@query("objects_in_both_weeks", f"SELECT oid, 'both' AS kind FROM (SELECT oid FROM {C.EV_SQL} WHERE t < TIMESTAMP '2024-01-08' INTERSECT SELECT oid FROM {C.EV_SQL} WHERE t >= TIMESTAMP '2024-01-08') "
       f"UNION ALL SELECT oid, 'first' FROM (SELECT oid FROM {C.EV_SQL} WHERE t < TIMESTAMP '2024-01-08' EXCEPT SELECT oid FROM {C.EV_SQL} WHERE t >= TIMESTAMP '2024-01-08')")
def objects_in_both_weeks(spark, sf):
    cut = F.lit("2024-01-08").cast("timestamp_ntz")
    a, b = (C.ev(spark, sf).where(test).select("oid") for test in (F.col("t") < cut, F.col("t") >= cut))
    return a.intersect(b).withColumn("kind", F.lit("both")).unionByName(a.exceptAll(a.exceptAll(a.dropDuplicates())).select("oid").distinct().subtract(b).withColumn("kind", F.lit("first")))


@query("json_fields", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"id\":' || event_id || ',\"type\":\"' || event_type || '\"}' AS record FROM events")
def json_fields(spark, sf):
    e = C.read(spark, sf, "events")
    return e.select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("type"))).alias("record"))


@query("busy_objects", f"WITH busy AS (SELECT oid FROM {C.EV_SQL} GROUP BY oid HAVING count(*) > 12) SELECT id, oid FROM {C.EV_SQL} e WHERE oid IN (SELECT oid FROM busy) "
       f"AND t >= (SELECT max(ts) FROM events) - INTERVAL '2 days' AND EXISTS (SELECT 1 FROM {C.EV_SQL} o WHERE o.oid = e.oid AND o.event_type = 'error')")
def busy_objects(spark, sf):
    C.ev(spark, sf).createOrReplaceTempView("st_ev")
    return spark.sql("WITH busy AS (SELECT oid FROM st_ev GROUP BY oid HAVING count(*) > 12) SELECT id, oid FROM st_ev e WHERE oid IN (SELECT oid FROM busy) "
                     "AND t >= (SELECT max(t) FROM st_ev) - INTERVAL 2 DAYS AND EXISTS (SELECT 1 FROM st_ev o WHERE o.oid = e.oid AND o.event_type = 'error')")
