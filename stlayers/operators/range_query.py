"""Range queries over the index: plan, read the chosen partitions' files, refine by the exact predicate. No shuffle."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.types import Interval, Rect, ntz, overlaps
from ..plans.planner import CoverPlan, candidates, cover, meets, touching
from ..plans.slicing import FAR
from .index import StIndex

DIRECT_FILES = 32  # beyond it Spark lists files by a job


def plan_range(index: StIndex, rect: Rect | None, interval: Interval | None, strategy: str = "greedy", **kw) -> CoverPlan:
    c = index.config
    layers = index.layers
    begins = index.retained()
    only = (strategy.split(":", 1)[1],) if strategy.startswith("level:") and not begins else layers
    found = [s for s in candidates(index, rect, interval, only) if s.lo >= begins.get(s.layer, -FAR)]
    return cover(found, layers, interval, strategy, kw.get("tau", c.tau), kw.get("alpha", c.alpha), kw.get("beta", c.beta), begins)


def plan_parts(index: StIndex, plan: CoverPlan, rect: Rect | None, interval: Interval | None) -> dict[str, list]:
    """The plan's partitions per layer, as rows (layer, slice_id, cell_id, batch, paths): survivors only ever reach the
    driver, in one job for all layers."""
    chosen = {(c.slice.layer, c.slice.slice_id) for c in plan.chosen}
    out: dict[str, list] = {layer: [] for layer in plan.layers()}
    known = index.partitions()
    if known is not None:
        met = [p for p in known if (p["layer"], p["slice_id"]) in chosen and meets(p, rect, interval)]
    else:
        each = [(F.col("layer") == layer) & F.col("slice_id").isin([s for x, s in chosen if x == layer]) for layer in out]
        met = touching(index.manifest, rect, interval).where(reduce(lambda p, q: p | q, each, F.lit(False))).collect()
    for p in met:
        out[p["layer"]].append(p)
    return out


def plan_files(index: StIndex, plan: CoverPlan, rect: Rect | None, interval: Interval | None) -> dict[str, list[str]]:
    """Files per layer of the plan's partitions."""
    return {layer: sorted({f for p in parts for f in p["paths"]}) for layer, parts in plan_parts(index, plan, rect, interval).items()}


def read_parts(index: StIndex, layer: str, parts: list) -> DataFrame:
    """The records of chosen partitions and no others. Few files are listed by name. Of more, and where the manifest is small
    and the chosen ones are most of their slices' files, the layer's listing is made once and kept with it, and a test on
    partition columns prunes it; otherwise the files are listed."""
    files, known = {f for p in parts for f in p["paths"]}, index.partitions()
    tag = lambda *c: F.concat_ws("/", *c)
    folders = {(p["slice_id"], p["batch"]) for p in parts}
    if len(files) <= DIRECT_FILES or known is None or 2 * len(files) < len({f for p in known if p["layer"] == layer and (p["slice_id"], p["batch"]) in folders for f in p["paths"]}):
        rows = index.files(list(files), layer)
    else:
        rows = index.layer(layer).where(tag("slice_id", "batch").isin(sorted(f"{s}/{b}" for s, b in folders)))
    # Files of small cells hold others of their slice besides.
    names = sorted({f"{p['slice_id']}/{p['cell_id']}/{p['batch']}" for p in parts})
    return rows.where(tag("slice_id", "cell_id", "batch").isin(names)).drop("slice_id", "cell_id", "batch")


def _claimed(windows: list[tuple[int, int]]) -> Column:
    tests = []
    for a, b in windows:
        test = F.lit(True)
        if a > -FAR:
            test = test & (F.col("t") >= ntz(a))
        if b < FAR:
            test = test & (F.col("t") < ntz(b))
        tests.append(test)
    return reduce(lambda p, q: p | q, tests)


def execute(index: StIndex, plan: CoverPlan, rect: Rect | None, interval: Interval | None, where: Column | None = None,
            columns: list[str] | None = None) -> DataFrame:
    exact = overlaps("x", "y", "t", rect, interval)
    parts = []
    for layer, chosen in plan_parts(index, plan, rect, interval).items():
        part = read_parts(index, layer, chosen).where(exact)
        if len(plan.layers()) > 1:
            part = part.where(_claimed(plan.windows(layer)))
        parts.append(part)
    out = reduce(DataFrame.unionByName, parts) if parts else index.files([])
    if where is not None:
        out = out.where(where)
    return out.select(*columns) if columns else out


def range_query(index: StIndex, rect: Rect | None = None, interval: Interval | None = None, strategy: str = "greedy",
                where: Column | None = None, columns: list[str] | None = None, **kw) -> DataFrame:
    """Records in the rectangle and interval; None leaves an axis free. The rows do not depend on the strategy."""
    return execute(index, plan_range(index, rect, interval, strategy, **kw), rect, interval, where, columns)


def range_query_pruned(index: StIndex, rect: Rect | None, interval: Interval | None, layer: str | None = None, keep: bool = False) -> DataFrame:
    """The same rows without a driver trip: the layer joins its filtered manifest, which prunes partitions at run time.
    keep: with the columns slice_id, cell_id and batch."""
    layer = layer or index.holder(-FAR if interval is None else interval.half_open[0])
    met = touching(index.manifest.where(F.col("layer") == layer), rect, interval).select("slice_id", "cell_id", "batch").distinct()
    data = index.layer(layer)
    found = data.join(met, ["slice_id", "cell_id", "batch"], "left_semi").where(overlaps("x", "y", "t", rect, interval))
    return found if keep else found.drop("slice_id", "cell_id", "batch")


def range_query_batch(index: StIndex, queries: DataFrame, layer: str | None = None, limit: int = 100_000) -> DataFrame:
    """Many queries (query_id, x1, y1, x2, y2, t1, t2), half-open in time, at once: (query_id, records).

    Queries meet partitions first, then records meet their partition's queries by an equi-join. Queries are sent to the
    executors, at most about `limit` at once.
    """
    layer = layer or index.holder()
    m = index.manifest.where(F.col("layer") == layer).select("slice_id", "cell_id", "batch", "x_min", "x_max", "y_min", "y_max", "t_min", "t_max")
    q = queries.select("query_id", "x1", "y1", "x2", "y2", "t1", "t2",
                       F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), "t1").alias("u1"),
                       F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), "t2").alias("u2"))
    meets = (F.col("x_max") >= F.col("x1")) & (F.col("x_min") <= F.col("x2")) & (F.col("y_max") >= F.col("y1")) & (F.col("y_min") <= F.col("y2"))
    meets = meets & (F.col("t_max") >= F.col("u1")) & (F.col("t_min") < F.col("u2"))
    exact = (F.col("x") >= F.col("x1")) & (F.col("x") <= F.col("x2")) & (F.col("y") >= F.col("y1")) & (F.col("y") <= F.col("y2")) & (F.col("t") >= F.col("t1")) & (F.col("t") < F.col("t2"))

    def answer(part: DataFrame) -> DataFrame:
        met = m.join(F.broadcast(part), meets).drop("x_min", "x_max", "y_min", "y_max", "t_min", "t_max", "u1", "u2")
        found = index.layer(layer).join(met, ["slice_id", "cell_id", "batch"]).where(exact)
        return found.drop("slice_id", "cell_id", "batch", "x1", "y1", "x2", "y2", "t1", "t2")

    groups = -(-q.count() // limit)
    if groups <= 1:
        return answer(q)
    # More than are sent at once go in groups; a group is about half as large as may be sent.
    dealt = q.withColumn("g", F.pmod(F.xxhash64(*q.columns), F.lit(2 * groups)))
    return reduce(DataFrame.unionByName, [answer(dealt.where(F.col("g") == g).drop("g")) for g in range(2 * groups)])


def in_place(places: DataFrame, name: str, column: str = "place") -> tuple[Rect, Column]:
    """A named area's rectangle for planning, and its half-open predicate for refining."""
    p = places.where(F.col(column) == name).first()
    if p is None:
        raise KeyError(name)
    return Rect(p["x1"], p["y1"], p["x2"], p["y2"]), (F.col("x") < p["x2"]) & (F.col("y") < p["y2"])


def explain_cover(index: StIndex, plan: CoverPlan) -> DataFrame:
    """The plan as rows: layer, slice, claim, cells, rows."""
    rows = [(c.slice.layer, c.slice.slice_id, a, b, c.slice.cells, c.slice.rows) for c in plan.chosen for a, b in c.claims]
    return index.spark.createDataFrame(rows, "layer string, slice_id long, claim_lo long, claim_hi long, cells long, rows long")
