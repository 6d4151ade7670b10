"""Invariants of the index, equality of all plans with brute force, maintenance."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from stlayers.functions.types import Interval, Rect, overlaps
from stlayers.operators import baselines, measures
from stlayers.operators.index import append_batch, build_index, compact, drop_layer, drop_slices, open_index
from stlayers.operators.range_query import explain_cover, plan_range, range_query, range_query_pruned
from stlayers.plans.config import IndexConfig
from stlayers.plans.planner import Candidate, cover
from stlayers.plans.sampling import block_budget, draw_sample
from stlayers.plans.spatial import tiles
from stlayers.sources import carriers as C

RECT, WEEK = Rect(20, 25, 60, 75), Interval("2024-01-10", "2024-01-17")


def ids(df):
    return sorted(r[0] for r in df.select("id").collect())


@pytest.fixture(scope="module")
def events(spark, sf):
    return C.ev(spark, sf).cache()


@pytest.fixture(scope="module")
def index(events, tmp_path_factory):
    return build_index(events, str(tmp_path_factory.mktemp("ix")), IndexConfig(block_rows=60, sample_ratio=1.0, resolutions=("day", "week", "month"), spatial="kd"))


def test_block_budget():
    assert [block_budget(z, 128) for z in (0, 1, 128, 129)] == [1, 1, 1, 2]


def test_every_layer_holds_every_record_once(index, events):
    for layer in index.layers:
        assert ids(index.layer(layer)) == ids(events)


def test_records_lie_inside_their_tiles(index):
    for layer in index.layers:
        met = index.layer(layer).join(index.cells(layer).drop("layer", "batch"), ["slice_id", "cell_id"])
        out = met.where(~((F.col("x") >= F.col("x_lo")) & (F.col("x") < F.col("x_hi")) & (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi"))))
        assert out.count() == 0


@pytest.mark.parametrize("strategy", ["level:day", "level:week", "level:month", "single", "greedy", "optimal"])
@pytest.mark.parametrize("rect,iv", [(RECT, WEEK), (None, WEEK), (RECT, None), (RECT, Interval("2024-01-29", "2024-02-03", "[]")),
                                     (Rect(5, 5, 5, 5), WEEK), (RECT, Interval("2030-01-01", "2030-02-01")), (None, Interval("2024-01-01", "2024-01-25", "()"))])
def test_all_plans_answer_alike(index, events, strategy, rect, iv):
    assert ids(range_query(index, rect, iv, strategy)) == ids(events.where(overlaps("x", "y", "t", rect, iv)))


@pytest.mark.parametrize("tau", [0.0, 0.5, 1.0])
def test_greedy_claims_are_disjoint_and_whole(index, tau):
    plan = plan_range(index, None, WEEK, "greedy", tau=tau)
    claims = sorted(w for c in plan.chosen for w in c.claims)
    assert all(a[1] <= b[0] for a, b in zip(claims, claims[1:]))
    assert claims[0][0] == plan.query[0] and claims[-1][1] == plan.query[1] and sum(b - a for a, b in claims) == plan.query[1] - plan.query[0]


def cost(plan, alpha=1.0, beta=0.001):
    return sum(alpha * c.slice.cells + beta * c.slice.rows for c in plan.chosen)


def test_optimal_is_cheapest(index):
    best = cost(plan_range(index, RECT, WEEK, "optimal"))
    for other in ("greedy", "single", "level:day", "level:week", "level:month"):
        assert best <= cost(plan_range(index, RECT, WEEK, other)) + 1e-9


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(1, 9), st.integers(0, 50)), min_size=6, max_size=24), st.integers(0, 10), st.integers(11, 24), st.floats(0, 1))
def test_covers_claim_the_query_once(slices, q1, q2, tau):
    """Layers of widths 1, 3 and 7 (which do not nest) over 24 units."""
    found, it = [], iter(slices * 8)
    for layer, width in (("a", 1), ("b", 3), ("c", 7)):
        for lo in range(0, 24, width):
            cells, rows = next(it)
            if lo < q2 and lo + width > q1:
                found.append(Candidate(layer, lo, lo, lo + width, cells, rows, rows))
    query = Interval(q1, q2)
    for strategy in ("greedy", "optimal", "single", "level:b"):
        plan = cover(found, ("a", "b", "c"), query, strategy, tau)
        hits = [0] * 24
        for c in plan.chosen:
            for a, b in c.claims:
                assert c.slice.lo <= a < b <= c.slice.hi
                for i in range(a, b):
                    hits[i] += 1
        assert hits == [1 if q1 <= i < q2 else 0 for i in range(24)], strategy


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(-5, 5), st.integers(-5, 5)), max_size=60), st.integers(1, 20), st.sampled_from(["grid", "str", "kd", "quad", "none"]))
def test_tiles_cover_the_plane_once(points, cells, method):
    x, y = (np.array([float(p[k]) for p in points]) for k in (0, 1))
    found = tiles(x, y, cells, method)
    for px in (-1e9, -5.0, -0.3, 0.0, 1.0, 2.5, 5.0, 1e9):
        for py in (-1e9, -5.0, 0.0, 0.7, 5.0, 1e9):
            assert sum(a <= px < b and c <= py < d for a, b, c, d in found) == 1, (px, py, found)


def test_kd_and_str_balance_distinct_values():
    rng = np.random.default_rng(1)
    x, y = rng.random(1024), rng.random(1024)
    for method in ("kd", "str"):
        sizes = [((x >= a) & (x < b) & (y >= c) & (y < d)).sum() for a, b, c, d in tiles(x, y, 16, method)]
        assert len(sizes) == 16 and max(sizes) - min(sizes) <= 2


@pytest.mark.parametrize("slicing,spatial", [("data", "str"), ("data", "quad"), ("time", "grid"), ("time", "quad"), ("all", "kd")])
def test_other_shapes_answer_alike(events, tmp_path, slicing, spatial):
    config = IndexConfig(block_rows=120, sample_ratio=0.5, slicing=slicing, spatial=spatial, resolutions=("week", "month"), fanouts=(1, 3))
    index = build_index(events, str(tmp_path / "i"), config)
    want = ids(events.where(overlaps("x", "y", "t", RECT, WEEK)))
    for strategy in ("greedy", "optimal"):
        assert ids(range_query(index, RECT, WEEK, strategy)) == want
    assert ids(range_query_pruned(index, RECT, WEEK)) == want


def test_bad_points_are_rejected(spark, tmp_path):
    rows = [(1, 1.0, 1.0, "2024-01-01"), (2, None, 1.0, "2024-01-01"), (3, math.nan, 1.0, "2024-01-01"), (4, math.inf, 1.0, "2024-01-01"), (5, 1.0, 1.0, None)]
    df = spark.createDataFrame(rows, "id long, x double, y double, t string").withColumn("t", F.col("t").cast("timestamp_ntz"))
    index = build_index(df, str(tmp_path / "i"), IndexConfig(block_rows=2, sample_ratio=1.0, resolutions=("day", "year")))
    assert ids(index.layer("day")) == [1] and sorted(r["id"] for r in index.rejects().collect()) == [2, 3, 4, 5]


def test_empty_input(spark, tmp_path):
    df = spark.createDataFrame([], "id long, x double, y double, t timestamp_ntz")
    index = build_index(df, str(tmp_path / "i"), IndexConfig(block_rows=2, sample_ratio=1.0, resolutions=("day",)))
    assert range_query(index, RECT, WEEK).count() == 0


def test_append_is_idempotent_and_equal_to_one_build(events, tmp_path):
    cut = F.lit("2024-01-21").cast("timestamp_ntz")
    config = IndexConfig(block_rows=200, sample_ratio=1.0, resolutions=("week", "month"))
    index = build_index(events.where(F.col("t") < cut), str(tmp_path / "i"), config)
    for _ in range(2):
        append_batch(index, events.where(F.col("t") >= cut), 1)
    for layer in index.layers:
        assert ids(index.layer(layer)) == ids(events)
    whole = Interval("2024-01-01", "2024-02-01")
    assert ids(range_query(index, RECT, whole)) == ids(events.where(overlaps("x", "y", "t", RECT, whole)))
    heavy = compact(index, "week", 1.0, 50)
    assert heavy and ids(index.layer("week")) == ids(events)
    assert ids(range_query(index, RECT, whole, "level:week")) == ids(events.where(overlaps("x", "y", "t", RECT, whole)))
    smaller = drop_layer(open_index(events.sparkSession, index.dest), "month")
    assert smaller.layers == ("week",) and ids(range_query(smaller, RECT, whole)) == ids(events.where(overlaps("x", "y", "t", RECT, whole)))
    assert drop_slices(smaller, "week", WEEK.t1) > 0


def test_dropped_slices_are_answered_by_other_layers(events, tmp_path):
    from stlayers.operators import named_ops

    config = IndexConfig(block_rows=200, sample_ratio=1.0, resolutions=("day", "week", "month"))
    index = build_index(events, str(tmp_path / "i"), config)
    spans = [(RECT, WEEK), (None, Interval("2024-01-03", "2024-01-25")), (RECT, None)]
    want = [ids(events.where(overlaps("x", "y", "t", r, i))) for r, i in spans]
    for layer, before in (("day", "2024-01-15"), ("week", "2024-01-12")):
        assert drop_slices(index, layer, Interval(before, before).t1) > 0
        for (rect, iv), rows in zip(spans, want):
            for strategy in ("greedy", "optimal", "single", "level:day", "level:week", "level:month"):
                assert ids(range_query(index, rect, iv, strategy)) == rows, (layer, strategy)
            assert ids(range_query_pruned(index, rect, iv)) == rows
            assert named_ops.agg_range(index, rect, iv).first()["n"] == len(rows)
    assert len(named_ops.knn(index, 35, 50, 10_000, WEEK).collect()) == events.where(WEEK.contains()).count()


def test_sample_repeats_and_honours_the_cap(events):
    a, b = draw_sample(events, 0.3), draw_sample(events.repartition(7), 0.3)
    assert a.exceptAll(b).count() == 0 and abs(a.count() - 300) < 4 * math.sqrt(300 * 0.7)
    assert draw_sample(events, 0.9, max_bytes=24 * 100).count() < 150


def test_engines_read_less_in_order(spark, sf, tmp_path):
    df = C.li_drift(spark, sf)
    heap = baselines.build_heap(df, str(tmp_path / "h"), 300)
    spatial = baselines.build_spatial_index(df, str(tmp_path / "s"), block_rows=300, sample_ratio=1.0)
    layered = build_index(df, str(tmp_path / "l"), IndexConfig(block_rows=300, sample_ratio=1.0, resolutions=("month", "year")))
    rect, iv = Rect(35, 5, 50, 25), Interval("1998-08-25", "1998-09-07")
    rows = measures.engine_costs(heap, spatial, layered, rect, iv)
    assert [r["returned"] for r in rows] == [8, 8, 8]
    assert rows[2]["scanned"] < rows[1]["scanned"] < rows[0]["scanned"]
    assert rows[2]["partitions_selected"] < rows[1]["partitions_selected"] < rows[0]["partitions_selected"]
    assert measures.storage_ratio(layered) == 2.0 and explain_cover(layered, plan_range(layered, rect, iv)).count() >= 1


def test_refinement_formula():
    assert measures.refinement(10, 4) == (60.0, 40.0) and measures.refinement(0, 0) == (0.0, 100.0)


def test_compaction_and_append_lose_nothing(events, tmp_path):
    """Compaction, then the batch number that came next before; the same batch again; a rebuild; a place with a space."""
    at = lambda day: F.lit(f"2024-01-{day:02d}").cast("timestamp_ntz")
    cut = lambda lo, hi: events.where((F.col("t") >= at(lo)) & (F.col("t") < at(hi)))
    config = IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "week"))
    dest = str(tmp_path / "a place with spaces")
    index = build_index(cut(1, 15), dest, config)
    assert compact(index, "week", 1.0, 40)
    append_batch(index, cut(15, 20), 1)
    assert compact(index, "week", 1.0, 40)
    append_batch(index, cut(20, 24), 2)
    append_batch(index, events.where(F.col("t") >= at(20)), 2)
    whole = Interval("2024-01-01", "2024-03-01")
    for handle in (index, open_index(events.sparkSession, dest)):
        for layer in handle.layers:
            assert ids(handle.layer(layer)) == ids(events)
        for strategy in ("level:day", "level:week", "optimal"):
            assert ids(range_query(handle, RECT, whole, strategy)) == ids(events.where(overlaps("x", "y", "t", RECT, whole)))
        assert ids(range_query_pruned(handle, RECT, whole, "week")) == ids(events.where(overlaps("x", "y", "t", RECT, whole)))
    with pytest.raises(ValueError):
        append_batch(index, events, 0)
    compact(index, "week", 1.0, 10)
    with pytest.raises(ValueError, match="compacted"):
        append_batch(index, events, 2)
    again = build_index(cut(1, 10), dest, config)
    assert ids(again.layer("day")) == ids(cut(1, 10)) == ids(range_query(again, None, whole))


def test_a_crash_shows_all_or_nothing(events, tmp_path, monkeypatch):
    from stlayers.operators import index as module

    config = IndexConfig(block_rows=100, sample_ratio=1.0, resolutions=("day", "week"))
    cut = F.lit("2024-01-15").cast("timestamp_ntz")
    first, second = events.where(F.col("t") < cut), events.where(F.col("t") >= cut)
    index = build_index(first, str(tmp_path / "i"), config)

    def crash(*args, **kw):
        raise OSError("gone")

    def state():
        fresh = open_index(events.sparkSession, index.dest)
        return [ids(fresh.layer(x)) for x in fresh.layers] + [ids(range_query(fresh, None, Interval("2024-01-01", "2024-03-01"), f"level:{x}")) for x in fresh.layers]

    for step, name, after in ((lambda i: append_batch(i, second, 1), "_publish", first), (lambda i: compact(i, "week", 1.0, 40), "_publish", first),
                              (lambda i: compact(i, "week", 1.0, 40), "_sweep_out", first)):
        with monkeypatch.context() as m:
            m.setattr(module, name, crash)
            with pytest.raises(OSError):
                step(open_index(events.sparkSession, index.dest))
        assert all(x == ids(after) for x in state()), name
    index = open_index(events.sparkSession, index.dest)
    append_batch(index, second, 1)
    assert all(x == ids(events) for x in state())
    behind = open_index(events.sparkSession, index.dest)
    compact(index, "week", 1.0, 40)
    with pytest.raises(RuntimeError):
        compact(behind, "day", 0.1, 10)
    assert all(x == ids(events) for x in state())


def test_large_manifests_stay_in_tables(events, tmp_path, monkeypatch):
    from stlayers.operators import index as module, named_ops, range_query as module2

    index = build_index(events, str(tmp_path / "i"), IndexConfig(block_rows=60, sample_ratio=1.0, resolutions=("day", "week", "month"), value="y"))
    want = [ids(range_query(index, RECT, WEEK, s)) for s in ("greedy", "optimal", "single")]
    total = tuple(named_ops.agg_range(index, RECT, WEEK).first())
    monkeypatch.setattr(module2, "DIRECT_FILES", 0)
    assert [ids(range_query(index, RECT, WEEK, s)) for s in ("greedy", "optimal", "single")] == want
    monkeypatch.setattr(module, "CACHED_PARTITIONS", 0)
    assert index.partitions() is None
    assert [ids(range_query(index, RECT, WEEK, s)) for s in ("greedy", "optimal", "single")] == want
    assert tuple(named_ops.agg_range(index, RECT, WEEK).first()) == total and index.max_time() == open_index(events.sparkSession, index.dest).max_time()


def test_each_slice_gets_its_least_sample(events):
    from stlayers.plans.slicing import calendar_id

    drawn = draw_sample(events, 0.01, per_slice_min=10, slice_of=calendar_id("day"))
    sizes = {r["s"]: (r["n"], r["w"]) for r in drawn.groupBy(calendar_id("day").alias("s")).agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w")).collect()}
    true = {r["s"]: r["n"] for r in events.groupBy(calendar_id("day").alias("s")).agg(F.count(F.lit(1)).alias("n")).collect()}
    assert all(sizes[s][0] >= min(10, n) and sizes[s][1] <= 4 * n for s, n in true.items())


def test_histograms_on_the_driver_are_bounded(events):
    from stlayers.plans.sampling import bounded_histogram, time_histogram

    hist = time_histogram(draw_sample(events, 1.0))
    small = bounded_histogram(hist, 50)
    assert small.count() <= 50 and small.agg(F.sum("n_hat")).first()[0] == events.count()
    assert bounded_histogram(hist, 10**6).count() == hist.count()


def test_sample_error_and_progress(spark, events):
    est, true = spark.createDataFrame([(1, 8.0), (2, 5.0)], "slice_id long, n_hat double"), spark.createDataFrame([(1, 10), (3, 4)], "slice_id long, n long")
    assert {r["slice_id"]: r["error"] for r in measures.sample_error(est, true).collect()} == {1: 0.2, 2: 5.0, 3: 1.0}
    events.count()
    jobs = measures.job_progress(spark)
    assert jobs and all(j["done"] <= j["tasks"] for j in jobs) and any(j["status"] == "SUCCEEDED" for j in jobs)


def test_derived_data_needs_a_shared_folder(spark, monkeypatch):
    from types import SimpleNamespace

    from stlayers.plans.config import derived_folder

    far = SimpleNamespace(conf=SimpleNamespace(get=lambda k, d=None: None), sparkContext=SimpleNamespace(master="spark://host:7077"))
    with pytest.raises(ValueError):
        derived_folder(far)
    assert derived_folder(spark)
