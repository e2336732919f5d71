"""Pivot cells, and the sweeps that skip whole cells before they look at an object.

A grid holds the objects with their distances to the pivots, a column each (pd0, pd1, ...). They are cut into bands by range of
(pd0, id), so that equal distances, however many, are split too; a band is sorted by the other pivots and cut into cells of equal
size. Cells and bands are boxes of pivot distances, kept as two small tables. A query walks from bands to cells to objects by
equi-joins, and each step drops what its box (then its own pivot distances) puts beyond the threshold:

 - heads (ranked kinds): each target pays for the most promising cells first; its k-th distance is a threshold that holds;
 - one wide sweep pays for what that threshold leaves, or
 - waves: cells in the order of their bounds, a few and then more, the threshold tightened in between (`growth`).

Bands (at most MAX_BANDS) are broadcast; everything else is joined by its key as adaptive execution sees fit."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trimatch.functions import bounds_expr as B
from trimatch.operators.kernel import SLACK, Spec
from trimatch.operators.known import choose_pivots, pivot_columns
from trimatch.operators.space import MetricSpace, row_in_partition
from trimatch.plans.storage import Workspace

#: Bands of a grid at most (their table is broadcast), cells at most, and objects of a cell at least.
MAX_BANDS, MAX_CELLS, ROWS = 4096, 1 << 22, 32
#: Cells that a target pays for first.
HEADS = 2


@dataclass(frozen=True)
class Grid:
    """objects (obj_id, payload..., pd0, pd1, ..., cell), cells (cell, band, n, low0, high0, ...), bands (band, n, low0, high0, ...)."""

    space: MetricSpace
    pivots: list
    objects: DataFrame
    cells: DataFrame
    bands: DataFrame
    #: The greatest number of a band.
    last: int

    @property
    def width(self) -> int:
        return len(self.pivots)

    def names(self, prefix: str) -> list[str]:
        return [f"{prefix}{i}" for i in range(self.width)]


def with_pivots(space: MetricSpace, pivots: list, frame: DataFrame, prefix: str = "") -> DataFrame:
    """frame (its payload under a prefix) with <prefix>pd0, <prefix>pd1, ..."""
    own = pivot_columns(space, pivots, [F.col(f"{prefix}{c}") for c in space.payload])
    return frame.select("*", *[d.alias(f"{prefix}pd{i}") for i, d in enumerate(own)])


def dealt(space: MetricSpace, pivots: list, n: int, rows: int = ROWS, ws: Workspace | None = None) -> DataFrame:
    """The space's n objects with pivot distances and cells: a partition is a band, in the order of its cells."""
    size = max(rows, -(-n // MAX_CELLS))
    bands = max(1, min(MAX_BANDS, round(math.sqrt(-(-n // size)))))
    pd = [f"pd{i}" for i in range(len(pivots))]
    o = with_pivots(space, pivots, space.slim())
    if space.metric.costly and ws is not None:
        o = ws.save(o, "distances")  # the range exchange reads its input twice, once for a sample
    o = o.repartitionByRange(bands, pd[0], "obj_id").sortWithinPartitions(*pd[1:], pd[0], "obj_id")
    return o.withColumn("cell", F.shiftleft(F.spark_partition_id().cast("long"), 32) + F.floor(row_in_partition() / size).cast("long"))


def _boxes(df: DataFrame, key: str, width: int, low: str, high: str, n) -> DataFrame:
    sides = [F.expr(x) for i in range(width) for x in (f"min({low}{i}) AS low{i}", f"max({high}{i}) AS high{i}")]
    return df.groupBy(key).agg(n.alias("n"), *sides)


def grid_of(space: MetricSpace, pivots: list, objects: DataFrame, ws: Workspace, label: str) -> Grid:
    """The grid of objects that dealt() gave, as written."""
    w = len(pivots)
    cells = _boxes(objects, "cell", w, "pd", "pd", F.count("*")).withColumn("band", F.shiftright("cell", 32).cast("int"))
    cells = ws.save(cells, f"{label}-cells")
    bands = _boxes(cells, "band", w, "low", "high", F.sum("n"))
    rows = bands.collect()  # at most MAX_BANDS
    return Grid(space, pivots, objects, cells, cells.sparkSession.createDataFrame(rows, bands.schema), max((r["band"] for r in rows), default=0))


def build_grid(space: MetricSpace, pivots: list, ws: Workspace, label: str = "grid", rows: int = ROWS) -> Grid:
    objects = ws.save(dealt(space, pivots, space.slim().count(), rows, ws), f"{label}-objects")
    return grid_of(space, pivots, objects, ws, label)


def slack_of(xi):
    """What rounding may add to a bound that is compared with a threshold."""
    return F.greatest(F.lit(1.0), F.abs(xi)) * SLACK


def _alive(bound, near: bool):
    return F.coalesce(bound <= F.col("xi") + slack_of(F.col("xi")) if near else bound >= F.col("xi") - slack_of(F.col("xi")), F.lit(True))


def _bound(g: Grid, near: bool):
    t, low, high = g.names("t_pd"), g.names("low"), g.names("high")
    return B.box_gap(t, t, low, high) if near else B.box_reach(t, high)


def _over_bands(t: DataFrame, bands: DataFrame, last: int, key: str = "band") -> DataFrame:
    """Every row of t with every band (at most MAX_BANDS), by an equi-join."""
    return t.withColumn(key, F.explode(F.sequence(F.lit(0), F.lit(last)))).join(F.broadcast(bands), key)


def _top(df: DataFrame, n: int, *order) -> DataFrame:
    return df.withColumn("_k", F.row_number().over(Window.partitionBy("target_id").orderBy(*order))).filter(F.col("_k") <= n).drop("_k")


def _heads(g: Grid, t: DataFrame, near: bool, count: int) -> DataFrame:
    """(target_id, cell): the most promising cells of the most promising bands of each target."""
    names = g.names("t_pd")
    offset = B.box_offset(names, names, g.names("low"), g.names("high")) if near else F.lit(0.0)
    slim = t.select("target_id", *names)

    def first(df: DataFrame, key: str) -> DataFrame:
        df = df.select("target_id", key, (_bound(g, near) if near else -_bound(g, near)).alias("_b"), offset.alias("_o"))
        return _top(df, count, "_b", "_o", key).select("target_id", key)

    bands = first(_over_bands(slim, g.bands, g.last), "band")
    return first(bands.join(slim, "target_id").join(g.cells, "band"), "cell")


def _paid(g: Grid, t: DataFrame, pairs: DataFrame, spec: Spec, bounded: bool, objects: DataFrame | None = None) -> DataFrame:
    """(target_id, obj_id, dist) for the (target_id, cell) pairs; bounded: only what an object's own bound leaves of xi in t."""
    o = g.objects if objects is None else objects
    o = o.select("obj_id", "cell", *g.names("pd"), *[F.col(c).alias(f"o_{c}") for c in g.space.payload])
    found = pairs.select("target_id", "cell").join(t, "target_id").join(o, "cell")
    if bounded:
        found = found.filter(_alive(B.gap(g.names("t_pd"), g.names("pd")) if spec.near else B.reach(g.names("t_pd"), g.names("pd")), spec.near))
    if spec.exclude_self:
        found = found.filter("target_id <> obj_id")
    return found.select("target_id", "obj_id", g.space.distance("t_", "o_").cast("double").alias("dist"))


def best_of(pairs: DataFrame, spec: Spec) -> DataFrame:
    """The rows that can still be answers of a ranked query: the first k of each target, with all that tie at rank k if asked."""
    by = F.col("dist") if spec.near else F.col("dist").desc()
    if spec.ties == "all":
        return pairs.withColumn("_k", F.rank().over(Window.partitionBy("target_id").orderBy(by))).filter(F.col("_k") <= spec.k).drop("_k")
    return _top(pairs, spec.k, by, "obj_id")


def thresholds(best: DataFrame, spec: Spec) -> DataFrame:
    """(target_id, xi): the k-th distance of the targets that have k."""
    # With ties at rank k the extreme still is the k-th distance.
    xi = best.groupBy("target_id").agg((F.max("dist") if spec.near else F.min("dist")).alias("xi"), F.count("*").alias("_n"))
    return xi.filter(F.col("_n") >= spec.k).select("target_id", "xi")


def _counted(paid: DataFrame, spec: Spec) -> DataFrame:
    """best_of the paid pairs, each row with how many its target paid for."""
    paid = paid.withColumn("n_paid", F.count("*").over(Window.partitionBy("target_id")))
    return best_of(paid, spec)


@dataclass(frozen=True)
class Swept:
    """pairs (target_id, obj_id, dist): every answer is among them. paid (target_id, n_paid): what each target paid for."""

    pairs: DataFrame
    paid: DataFrame


def _open(g: Grid, state: DataFrame, near: bool) -> DataFrame:
    """(target_id, cell, bound): the cells that xi leaves, without the heads that are paid for."""
    bands = _over_bands(state, g.bands, g.last).filter(_alive(_bound(g, near), near)).select("target_id", "band", "xi", "heads", *g.names("t_pd"))
    cells = bands.join(g.cells, "band").withColumn("bound", _bound(g, near)).filter(_alive(F.col("bound"), near))
    return cells.filter(~F.array_contains("heads", F.col("cell"))).select("target_id", "cell", "bound")


def _within_reach(g: Grid, state: DataFrame, near: bool) -> DataFrame:
    """The objects that any target's threshold leaves by the first pivot: a range on pd0 that reaches the Parquet scan."""
    slack = slack_of(F.col("xi"))
    t = F.col("t_pd0")
    row = state.agg(F.count("*").alias("n"), F.count("xi").alias("known"), F.min(t - F.col("xi") - slack if near else F.col("xi") - slack - t).alias("low"), F.max(t + F.col("xi") + slack).alias("high")).first()
    if not row["n"] or row["known"] < row["n"]:
        return g.objects
    low = g.objects.filter(F.col("pd0") >= row["low"])
    return low.filter(F.col("pd0") <= row["high"]) if near else low


def sweep(space: MetricSpace, targets: DataFrame, spec: Spec, *, pivots: list | None = None, count: int = 8, indexed: DataFrame | None = None, waves: bool = False, growth: int = 4, rows: int = ROWS) -> Swept:
    """Answer spec for every target by cells. indexed: the objects as sources.write_index wrote them, with its pivots.

    waves (ranked kinds): cells are paid for in the order of their bounds, 4 of each target, then `growth` times as many, and so on,
    the threshold being tightened in between; it stops when every cell left is beyond it. Otherwise one wide sweep follows the heads."""
    ws = Workspace(targets.sparkSession, "sweep")
    pivots = choose_pivots(space, count) if pivots is None else pivots
    asked = space.asked(targets, "t_")
    if not pivots:
        empty = asked.limit(0).select("target_id", F.lit(0).cast("long").alias("obj_id"), F.lit(0.0).alias("dist"))
        return Swept(empty, empty.select("target_id", F.lit(0).cast("long").alias("n_paid")))
    g = build_grid(space, pivots, ws, rows=rows) if indexed is None else grid_of(space, pivots, indexed, ws, "grid")
    t = ws.save(with_pivots(space, pivots, asked, "t_"), "targets")
    names, none = g.names("t_pd"), F.array().cast("array<long>")
    if not spec.ranked:
        state = ws.save(t.select("target_id", *names, F.lit(float(spec.eps)).alias("xi"), none.alias("heads")), "state")
        reached = t.withColumn("xi", F.lit(float(spec.eps)))
        pairs = _paid(g, reached, _open(g, state, spec.near), spec, True, _within_reach(g, state, spec.near))
        return Swept(pairs, pairs.groupBy("target_id").agg(F.count("*").alias("n_paid")))

    heads = ws.save(_heads(g, t, spec.near, max(HEADS, -(-(spec.k + 1) // rows) + 1)), "heads")
    best = ws.save(_counted(_paid(g, t, heads, spec, False), spec), "best-0")
    head_cells = heads.groupBy("target_id").agg(F.collect_list("cell").alias("heads"))
    state = t.join(thresholds(best, spec), "target_id", "left").join(head_cells, "target_id", "left").withColumn("heads", F.coalesce("heads", none))
    state = ws.save(state.select("target_id", *names, "xi", "heads"), "state")
    paid = [best.groupBy("target_id").agg(F.first("n_paid").alias("n_paid"))]
    if not waves:
        reached = t.join(state.select("target_id", "xi"), "target_id")
        pairs = _paid(g, reached, _open(g, state, spec.near), spec, True, _within_reach(g, state, spec.near))
        total = paid[0].unionByName(pairs.groupBy("target_id").agg(F.count("*").alias("n_paid")))
        return Swept(best.drop("n_paid").unionByName(pairs), total.groupBy("target_id").agg(F.sum("n_paid").alias("n_paid")))

    order = Window.partitionBy("target_id").orderBy(F.col("bound") if spec.near else F.col("bound").desc(), "cell")
    left = ws.save(_open(g, state, spec.near).withColumn("at", F.row_number().over(order)), "open-0")
    size, upto, k = 4, 4, 0
    while not left.isEmpty():
        k += 1
        reached = t.join(thresholds(best, spec), "target_id", "left")
        wave = _paid(g, reached, left.filter(F.col("at") <= upto), spec, True)
        tried = ws.save(_counted(wave, spec), f"wave-{k}")
        paid.append(tried.groupBy("target_id").agg(F.first("n_paid").alias("n_paid")))
        best = ws.save(best_of(best.drop("n_paid").unionByName(tried.drop("n_paid")), spec).withColumn("n_paid", F.lit(0).cast("long")), f"best-{k}")
        left = left.filter(F.col("at") > upto).join(thresholds(best, spec), "target_id", "left").filter(_alive(F.col("bound"), spec.near)).drop("xi")
        left = ws.save(left, f"open-{k}")
        ws.drop(f"open-{k - 1}")
        size *= growth
        upto += size
    total = reduce(DataFrame.unionByName, paid)
    return Swept(best.drop("n_paid"), total.groupBy("target_id").agg(F.sum("n_paid").alias("n_paid")))


def box_pairs(r: Grid, s: Grid, near: bool, limit: float | None = None, *, same: bool = False, heads: int | None = None) -> DataFrame:
    """(r_cell, s_cell, bound): the pairs of cells of two grids over the same pivots whose boxes allow a distance of at most (at least)
    the limit. heads: only that many of the most promising pairs of bands, and of cells. same: one grid, each pair once."""
    side = lambda df, p: df.selectExpr(*[f"{c} AS {p}{c}" for c in df.columns])
    names = [f"{p}{e}{i}" for p in ("r_", "s_") for e in ("low", "high") for i in range(r.width)]
    w = r.width
    boxes = [names[:w], names[w : 2 * w], names[2 * w : 3 * w], names[3 * w :]]
    bound = B.box_gap(*boxes) if near else B.box_reach(boxes[1], boxes[3])

    def kept(df: DataFrame, key: str) -> DataFrame:
        df = df.withColumn("bound", bound)
        if same:
            df = df.filter(F.col(f"r_{key}") <= F.col(f"s_{key}"))
        if limit is not None:
            slack = SLACK * max(1.0, abs(limit))
            df = df.filter(F.col("bound") <= limit + slack if near else F.col("bound") >= limit - slack)
        if heads is not None:
            first = [F.col("bound"), B.box_offset(*boxes)] if near else [F.col("bound").desc()]
            df = df.orderBy(*first, f"r_{key}", f"s_{key}").limit(heads)
        return df

    bands = kept(_over_bands(side(r.bands, "r_"), side(s.bands, "s_"), s.last, "s_band"), "band").select("r_band", "s_band")
    cells = bands.join(side(r.cells, "r_"), "r_band").join(side(s.cells, "s_"), "s_band")
    return kept(cells, "cell").select("r_cell", "s_cell", "bound")


def cell_join(r: Grid, s: Grid, cells: DataFrame, near: bool, limit: float | None, *, same: bool = False) -> DataFrame:
    """(r_id, s_id, dist) of the pairs of cells, after the objects' own bounds: equi-joins on the cells. same: pairs r_id < s_id."""
    part = lambda g, p: g.objects.select(F.col("obj_id").alias(f"{p}_id"), F.col("cell").alias(f"{p}_cell"), *[F.col(x).alias(f"{p}_{x}") for x in g.names("pd")], *[F.col(c).alias(f"{p}_{c}") for c in g.space.payload])
    found = cells.select("r_cell", "s_cell").join(part(r, "r"), "r_cell").join(part(s, "s"), "s_cell")
    if limit is not None:
        slack = SLACK * max(1.0, abs(limit))
        found = found.filter(B.gap(r.names("r_pd"), s.names("s_pd")) <= limit + slack if near else B.reach(r.names("r_pd"), s.names("s_pd")) >= limit - slack)
    # Both sides' payloads under their own prefixes; a payload that differs in name goes by place.
    d = r.space.metric.column([F.col(f"r_{c}") for c in r.space.payload], [F.col(f"s_{c}") for c in s.space.payload]).cast("double").alias("dist")
    if not same:
        return found.select("r_id", "s_id", d)
    once = found.filter((F.col("r_cell") < F.col("s_cell")) | (F.col("r_id") < F.col("s_id")))
    return once.select(F.least("r_id", "s_id").alias("r_id"), F.greatest("r_id", "s_id").alias("s_id"), d)
